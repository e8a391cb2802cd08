"""The shared folder of the session, as the engine's plans use it, and models and column names as this subpackage ships them."""

from __future__ import annotations

import pickle

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.plans.scratch import broadcast_if_small, discard, materialise, shared_folder

__all__ = ["broadcast_if_small", "column", "discard", "materialise", "received", "shared_folder", "shipped", "text_key", "without_texts"]


def column(name: str) -> Column:
    """A column by its whole name, dots included."""
    return F.col("`" + name.replace("`", "``") + "`")


def shipped(spark: SparkSession, model):
    """A broadcast of the model's bytes, its classes by value: executors need not have this package."""
    return spark.sparkContext.broadcast(cloudpickle.dumps(model))


def received(model):
    """The model of a broadcast made by ``shipped``; called on executors."""
    return pickle.loads(model.value)


def text_key(text: Column) -> Column:
    """What a text is told apart by where a verdict on it is applied: its hash and its bytes; null counts as empty."""
    whole = F.coalesce(text, F.lit(""))
    return F.struct(F.xxhash64(whole).alias("hash"), F.octet_length(whole).alias("bytes"))


def without_texts(docs: DataFrame, gone: DataFrame, text_col: str) -> DataFrame:
    """The rows of ``docs`` whose text is not one of ``gone(hash, bytes)``, a written table: whole rows stay in the JVM,
    and are shuffled only if ``gone`` is too long to be broadcast."""
    own = text_key(column(text_col))
    there = broadcast_if_small(gone.select(F.col("hash").alias("__hash"), F.col("bytes").alias("__bytes")).distinct())
    return docs.join(there, (own["hash"] == F.col("__hash")) & (own["bytes"] == F.col("__bytes")), "left_anti")
