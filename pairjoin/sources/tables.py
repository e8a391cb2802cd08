"""Reading and writing tables: Parquet by name, text formats with explicit schemas, clustered layouts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.functions.geometry import in_box
from pairjoin.functions.gridding import Grid, morton, with_cells


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name == "events" and dict(df.dtypes).get("ts") == "timestamp_ntz":
        # Wall-clock times are taken as UTC, whatever the session's zone.
        df = df.withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()))
    return df.select(*columns) if columns else df


def load_text(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """CSV, JSON or ORC with a declared schema; nothing is inferred."""
    if fmt not in ("csv", "json", "orc"):
        raise ValueError("fmt is csv, json or orc")
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if fmt == "csv" else reader.json(path) if fmt == "json" else reader.orc(path)


def save(df: DataFrame, path: str, by: list[str] | None = None, mode: str = "overwrite", fmt: str = "parquet") -> None:
    """Write, partitioned by ``by``; overwriting replaces only the partitions that are written."""
    writer = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        writer = writer.option("header", True)
    if by:
        writer = writer.partitionBy(*by).option("partitionOverwriteMode", "dynamic")
    writer.save(path)


def save_clustered(points: DataFrame, path: str, grid: Grid, files: int) -> None:
    """Points sorted by Morton key, so that a box reads few row groups."""
    keyed = with_cells(points, grid).withColumn("key", morton(F.col("cx"), F.col("cy")))
    keyed.repartitionByRange(files, "key").sortWithinPartitions("key").drop("cx", "cy", "key").write.mode("overwrite").parquet(path)


def load_box(spark: SparkSession, path: str, box: tuple[int, int, int, int]) -> DataFrame:
    """Points of a box; the comparisons are pushed to the scan."""
    return spark.read.parquet(path).filter(in_box(F.col("x"), F.col("y"), box))
