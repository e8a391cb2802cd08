"""Measures of results: distances, audits of stability, progress of output."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.functions.geometry import d2
from pairjoin.operators.related import pairs_within
from pairjoin.plans.scratch import materialise


def _dist(c: str = "d2"):
    return F.sqrt(F.col(c).cast("double"))


def avg_distance(pairs: DataFrame) -> DataFrame:
    """``pairs, total_d2, avg_distance, max_distance`` of a result."""
    return pairs.agg(F.count(F.lit(1)).alias("pairs"), F.sum("d2").alias("total_d2"), F.round(F.avg(_dist()), 6).alias("avg_distance"), F.round(F.max(_dist()), 6).alias("max_distance"))


def gap(pairs: DataFrame, optimal: DataFrame) -> DataFrame:
    """Average distance of a result against that of the optimal matching: difference and ratio."""
    ours, best = (p.agg(F.avg(_dist()).alias(n)) for p, n in ((pairs, "ours"), (optimal, "optimal")))
    return ours.crossJoin(best).select(F.round("ours", 6).alias("avg_ours"), F.round("optimal", 6).alias("avg_optimal"), F.round(F.col("ours") - F.col("optimal"), 6).alias("difference"), F.round(F.col("ours") / F.col("optimal"), 6).alias("ratio"))


def worst_held(points: DataFrame, pairs: DataFrame, side: str) -> DataFrame:
    """``id, worst_d2, worst_other, spare`` of each point: its least welcome partner and the units it has left."""
    other = "b" if side == "a" else "a"
    held = pairs.groupBy(F.col(f"{side}_id").alias("id")).agg(F.max(F.struct("d2", F.col(f"{other}_id").alias("other"))).alias("worst"), F.sum("units").alias("used"))
    joined = points.join(held, "id", "left")
    return joined.select("id", F.col("worst.d2").alias("worst_d2"), F.col("worst.other").alias("worst_other"), (F.col("cap") - F.coalesce("used", F.lit(0))).alias("spare"))


def blocking_pairs(a: DataFrame, b: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs that both ends would rather have than what they hold; none in a right result.

    A full point only wants what is no farther than its worst partner, so it is looked up within that distance; points with units left on both
    sides want each other at any distance, and all their pairs belong to the result.
    """
    held = {}
    for s, df in (("a", a), ("b", b)):
        own = worst_held(df, pairs, s).join(df.select("id", "x", "y"), "id")
        held[s] = materialise(own.select("id", "x", "y", F.col("worst_d2").alias("d2"), F.col("worst_other").alias("other"), "spare"), "held")
    full, open_ = ({s: v.filter(cond) for s, v in held.items()} for cond in ("spare <= 0", "spare > 0"))
    keep = ("d2", "other", "spare")
    of_a = pairs_within(full["a"], held["b"], "d2", keep)
    of_b = pairs_within(full["b"], open_["a"], "d2", keep)
    turned = {f"{p}_{c}": f"{q}_{c}" for c in ("id", *keep) for p, q in ("ab", "ba")}
    of_b = of_b.select(*[F.col(c).alias(turned.get(c, c)) for c in of_b.columns])
    wants_a = (F.col("a_spare") > 0) | (F.struct(F.col("d2"), F.col("b_id")) < F.struct(F.col("a_d2"), F.col("a_other")))
    wants_b = (F.col("b_spare") > 0) | (F.struct(F.col("d2"), F.col("a_id")) < F.struct(F.col("b_d2"), F.col("b_other")))
    found = of_a.unionByName(of_b).filter(wants_a & wants_b).select("a_id", "b_id", "d2")
    left, right = (open_[s].select(F.col("id").alias(f"{s}_id"), F.col("x").alias(f"{s}x"), F.col("y").alias(f"{s}y")) for s in "ab")
    both = left.crossJoin(right).select("a_id", "b_id", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")).alias("d2"))
    return found.unionByName(both).join(pairs.select("a_id", "b_id"), ["a_id", "b_id"], "left_anti")


def unmatched(a: DataFrame, b: DataFrame, pairs: DataFrame) -> DataFrame:
    """``side, id, remaining`` of points with units left."""
    parts = [worst_held(df, pairs, s).filter("spare > 0").select(F.lit(s.upper()).alias("side"), "id", F.col("spare").cast("long").alias("remaining")) for s, df in (("a", a), ("b", b))]
    return parts[0].unionByName(parts[1])


def cardinality(a: DataFrame, b: DataFrame, pairs: DataFrame) -> DataFrame:
    """Units given against the units there are, and the number of points over their capacity."""
    over = unmatched(a, b, pairs).limit(0)
    for s, df in (("a", a), ("b", b)):
        over = over.unionByName(worst_held(df, pairs, s).filter("spare < 0").select(F.lit(s.upper()).alias("side"), "id", F.col("spare").cast("long").alias("remaining")))
    caps = [df.agg(F.coalesce(F.sum("cap"), F.lit(0)).alias(f"cap_{s}")) for s, df in (("a", a), ("b", b))]
    given = pairs.agg(F.coalesce(F.sum("units"), F.lit(0)).alias("units"))
    n_over = over.agg(F.count(F.lit(1)).alias("over"))
    return given.crossJoin(caps[0]).crossJoin(caps[1]).crossJoin(n_over).select("units", F.least("cap_a", "cap_b").alias("expected"), "over")


def output_progress(pairs: DataFrame) -> DataFrame:
    """Share of the output after each round: ``round, pairs, share``."""
    by_round = pairs.groupBy("round").agg(F.count(F.lit(1)).alias("pairs"))
    so_far = Window.orderBy("round")  # one row per round
    total = F.sum("pairs").over(Window.partitionBy())
    return by_round.select("round", "pairs", F.round(F.sum("pairs").over(so_far) / total, 6).alias("share"))


def false_hits(run) -> DataFrame:
    """Per round of a run: candidates that were not confirmed, distances evaluated as a share of all."""
    spark = run.a.sparkSession
    rows = [(r["round"], r["stage"], int(r["pairs"]), int(r.get("candidates") or 0), int(r.get("distances") or 0), float(r["seconds"])) for r in run.rounds]
    df = spark.createDataFrame(rows, "round int, stage string, pairs long, candidates long, distances long, seconds double")
    return df.withColumn("false_share", F.when(F.col("candidates") > 0, F.lit(1.0) - F.col("pairs") / F.col("candidates")))
