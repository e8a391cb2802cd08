"""Intermediate tables in the folder that driver and executors share.

The folder is the session's ``spark.checkpoint.dir``; only where that is unset and all runs in one process (tests, local runs) a
folder of our own is used: executors of a cluster would write to their own disks.  Files are read back as ordinary Parquet, so a lost executor costs a re-read,
never a recomputation of the lineage behind them.
"""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Iterator
from weakref import WeakKeyDictionary

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_LOCAL: list[str] = []
_WRITTEN: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()
_CLEANED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_folder(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``, or one of our own if the session names none."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise ValueError(f"spark.checkpoint.dir names no shared folder, and {master} has other machines or processes than the driver's")
    if not _LOCAL:
        _LOCAL.append("file://" + tempfile.mkdtemp(prefix="pairjoin-"))
    return _LOCAL[0]


def scratch_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


@contextlib.contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Executions begun within leave no shuffle files: what they write is read from its files, never from its lineage.
    Otherwise such files stay until the driver happens to collect garbage."""
    before = spark.conf.get(_CLEANED, None)
    spark.conf.set(_CLEANED, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEANED) if before is None else spark.conf.set(_CLEANED, before)


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once to the shared folder and return a reader of what was written."""
    path = scratch_path(df.sparkSession, tag)
    with shuffles_removed(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    _WRITTEN[out] = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables that ``materialise`` returned and nothing reads any more, ahead of the session's end."""
    for table in tables:
        _remove(table.sparkSession, _WRITTEN[table])


def observed(seen: Observation) -> dict:
    """What an observation saw; nothing if the plan it was in was found to be empty, which Spark reports as a row without a schema."""
    try:
        return seen.get
    except Py4JJavaError as e:
        if "AssertionError" in str(e.java_exception):
            return {}
        raise


def materialise_counted(df: DataFrame, tag: str, **measures: Column) -> tuple[DataFrame, dict]:
    """``materialise``, and aggregates of what was written, gathered while it is written."""
    seen = Observation()
    out = materialise(df.observe(seen, *[c.alias(n) for n, c in measures.items()]), tag)
    got = observed(seen)
    if set(got) != set(measures):  # a plan found to be empty is not observed
        got = out.agg(*[c.alias(n) for n, c in measures.items()]).first().asDict()
    return out, got


def broadcast_if_small(df: DataFrame, rows: int = 2_000_000) -> DataFrame:
    """``df``, a written table of identifiers, marked for broadcast if it is counted to be within ``rows`` (some tens of MB);
    beyond that the planner shuffles it. The result of a join is the same either way."""
    return F.broadcast(df) if df.count() <= rows else df


def _remove(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):  # at exit the session may be gone already
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
