"""Relational operators around the joins: range, interval and as-of joins, audits of two results, windows over events."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.plans.scratch import materialise_counted

FINER = 4  # buckets to a width of a range join: pairs looked at are 9 for 8 that hold
BUCKET_ROWS = 8_000  # rows of either side of a bucket that meet in one part
TASK_PAIRS, TASK_ROWS = 20_000_000, 200_000  # of a range join's task, on average

def range_join(left: DataFrame, right: DataFrame, on: tuple[str, str], width: int) -> DataFrame:
    """Rows with |left.on - right.on| <= width, by an equi-join of buckets, several to a width.

    Buckets are counted first. One with more than ``BUCKET_ROWS`` rows of a side is dealt out, each part of one side meeting each of the other, and tasks are
    as many as pairs and rows ask for: few crowded buckets hold little data but most of the pairs.
    """
    (l, r), step = on, max(1, width // FINER)
    reach = -(-width // step)
    spread = right.withColumn("bucket", F.explode(F.array(*[F.floor(F.col(r) / step) + i for i in range(-reach, reach + 1)])))
    keyed = left.withColumn("bucket", F.floor(F.col(l) / step))
    counts = [df.groupBy("bucket").agg(F.count(F.lit(1)).alias(n)) for df, n in ((keyed, "n_l"), (spread, "n_r"))]
    parts = lambda n: F.ceil(F.col(n) / BUCKET_ROWS).alias(n)
    sums = {"pairs": F.sum(F.col("n_l").cast("double") * F.col("n_r")), "rows": F.sum(F.col("n_l") + F.col("n_r")), "buckets": F.count(F.lit(1))}
    met, got = materialise_counted(counts[0].join(counts[1], "bucket"), "range-buckets", **sums)
    tasks = int(min(20_000, 1 + max((got["pairs"] or 0) / TASK_PAIRS, (got["rows"] or 0) / TASK_ROWS)))
    cut = met.select("bucket", parts("n_l"), parts("n_r"))
    cut = F.broadcast(cut) if got["buckets"] <= 500_000 else cut

    def dealt(df: DataFrame, names: list[str], own: str, other: str) -> DataFrame:
        hashed = [c for c in names if "map<" not in df.schema[c].dataType.simpleString()]
        at = F.pmod(F.xxhash64(*hashed), F.col(own)).alias(f"at_{own}")
        out = df.join(cut, "bucket").select("bucket", *names, at, F.explode(F.sequence(F.lit(0).cast("long"), F.col(other) - 1)).alias(f"at_{other}"))
        return out.repartition(tasks, "bucket", "at_n_l", "at_n_r")

    near = dealt(keyed, left.columns, "n_l", "n_r").join(dealt(spread, right.columns, "n_r", "n_l").hint("shuffle_hash"), ["bucket", "at_n_l", "at_n_r"])
    return near.filter(F.abs(F.col(l) - F.col(r)) <= width).drop("bucket", "at_n_l", "at_n_r")


def interval_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, gap: str) -> DataFrame:
    """Rows of one key with left_ts <= right_ts <= left_ts + gap."""
    return left.join(right, key).filter((F.col(right_ts) >= F.col(left_ts)) & (F.col(right_ts) <= F.col(left_ts) + F.expr(f"interval {gap}")))


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` of its key at or before ``on``: a union and one sort per key."""
    both = left.select(by, on, F.lit(1).alias("asks"), F.lit(None).cast(right.schema[value].dataType).alias(value)).unionByName(right.select(by, on, F.lit(0).alias("asks"), value))
    w = Window.partitionBy(by).orderBy(on, "asks").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).filter("asks = 1").drop("asks")


def theta_join(left: DataFrame, right: DataFrame, condition: Column, most: int = 1_000_000) -> DataFrame:
    """A nested loop for sides whose product is counted and small."""
    n = left.count() * right.count()
    if n > most:
        raise ValueError(f"{n} combinations are beyond {most}")
    return left.crossJoin(right).filter(condition)


def with_unmatched(a: DataFrame, b: DataFrame, pairs: DataFrame) -> DataFrame:
    """All points of both sides with their pair, null where there is none."""
    left = a.select(F.col("id").alias("a_id")).join(pairs.select("a_id", "b_id", "d2"), "a_id", "left")
    return left.join(b.select(F.col("id").alias("b_id")), "b_id", "full_outer").select("a_id", "b_id", "d2")


def methods_agree(p: DataFrame, q: DataFrame) -> DataFrame:
    return p.intersect(q)


def method_diff(p: DataFrame, q: DataFrame) -> DataFrame:
    """Rows that only one of two results has, with multiplicity; empty if they agree."""
    return p.exceptAll(q).withColumn("only_in", F.lit("first")).unionByName(q.exceptAll(p).withColumn("only_in", F.lit("second")))


def event_gaps(events: DataFrame) -> DataFrame:
    """Microseconds to the event before and after of the same user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.unix_micros("ts")
    return events.select("event_id", "user_id", (at - F.lag(at).over(w)).alias("since"), (F.lead(at).over(w) - at).alias("until"))


def x_neighbours(a: DataFrame, b: DataFrame, tile: str = "tile") -> DataFrame:
    """For each point of A the x of the nearest B to its left and right in its tile: the bounds a plane scan starts from."""
    both = a.select(tile, "id", "x", F.lit(1).alias("asks"), F.lit(None).cast("long").alias("bx")).unionByName(b.select(tile, "id", "x", F.lit(0).alias("asks"), F.col("x").alias("bx")))
    left = Window.partitionBy(tile).orderBy("x", "asks").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    right = Window.partitionBy(tile).orderBy(F.col("x").desc(), "asks").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = both.select("id", "asks", F.last("bx", ignorenulls=True).over(left).alias("left_x"), F.last("bx", ignorenulls=True).over(right).alias("right_x"))
    return out.filter("asks = 1").drop("asks")


def x_density(df: DataFrame, by: str, reach: int) -> DataFrame:
    """Points of the same ``by`` within ``reach`` in x, itself included."""
    w = Window.partitionBy(by).orderBy("x").rangeBetween(-reach, reach)
    return df.select("id", F.count(F.lit(1)).over(w).alias("near"))


def quality_cube(pairs: DataFrame, dims: list[str]) -> DataFrame:
    return pairs.cube(*dims).agg(F.count(F.lit(1)).alias("pairs"), F.sum("d2").alias("total_d2"))


def counts_by_type(events: DataFrame, types: list[str]) -> DataFrame:
    return events.groupBy("user_id").pivot("event_type", types).agg(F.count(F.lit(1))).fillna(0)
