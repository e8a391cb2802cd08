"""Car states under a tick's events, as column expressions.

Inside a tick all parked events come first, then left, then request.  A second event of one kind cannot be legal, so counts of
each kind decide; illegal events change nothing and are counted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = {"signup": "request", "purchase": "parked", "error": "left"}
CARS = "car_id long, state string, slot_id long, d2 long, x long, y long"


def kind_of(event_type):
    """Event kind of a source type; others are position reports (null)."""
    out = F.lit(None).cast("string")
    for source, kind in KINDS.items():
        out = F.when(event_type == source, kind).otherwise(out)
    return out


def counted(events: DataFrame) -> DataFrame:
    """``car_id`` with its numbers of parked, left and request events."""
    return events.groupBy("car_id").agg(*[F.count_if(F.col("kind") == k).alias(f"n_{k}") for k in ("parked", "left", "request")])


def apply_events(cars: DataFrame, events: DataFrame) -> DataFrame:
    """``cars`` after the events ``(car_id, kind)``, with ``freed_slot`` and the number ``illegal``; unknown cars start moving."""
    joined = cars.join(counted(events), "car_id", "full_outer").fillna(0, ["n_parked", "n_left", "n_request"])
    joined = joined.withColumn("state", F.coalesce("state", F.lit("moving")))
    parks = (F.col("state") == "assigned") & (F.col("n_parked") > 0)
    s1 = F.when(parks, "parked").otherwise(F.col("state"))
    leaves = (s1 == "parked") & (F.col("n_left") > 0)
    s2 = F.when(leaves, "moving").otherwise(s1)
    asks = (s2 == "moving") & (F.col("n_request") > 0)
    legal = parks.cast("int") + leaves.cast("int") + asks.cast("int")
    gone = leaves
    return joined.select(
        "car_id",
        F.when(asks, "requesting").otherwise(s2).alias("state"),
        F.when(~gone, F.col("slot_id")).alias("slot_id"),
        F.when(~gone, F.col("d2")).alias("d2"),
        "x",
        "y",
        F.when(gone, F.col("slot_id")).alias("freed_slot"),
        (F.col("n_parked") + F.col("n_left") + F.col("n_request") - legal).cast("int").alias("illegal"),
    )
