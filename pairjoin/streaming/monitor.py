"""Continuous assignment: a tick's events, phase one, then a join of requesting cars and empty slots.

The state between ticks is a table of cars; slots are static, and a slot is empty if no car holds it.  ``step`` is a function of
DataFrames; ``start_monitor`` drives it from a stream through ``foreachBatch``, ``replay`` runs a bounded history in one task.
"""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from pairjoin.functions.geometry import d2
from pairjoin.operators.assignment import exclusive_pairs
from pairjoin.plans import kernels
from pairjoin.plans.options import JoinOptions
from pairjoin.plans.scratch import materialise
from pairjoin.sources.points import hashed
from pairjoin.streaming.fsm import CARS, apply_events
from pairjoin.streaming.phase_one import improve, phase_one

IMPROVE_FROM = ("freed", "freed+empty")
SLOTS = "slot_id long, x long, y long"


def step(cars: DataFrame, slots: DataFrame, events: DataFrame, method: str = "auto", bound: str = "levels", phase: str = "improve", opts: JoinOptions | None = None, positions: DataFrame | None = None, improve_from: str = "freed") -> tuple[DataFrame, dict]:
    """One tick. ``events(car_id, kind)``; ``positions(car_id, x, y)`` are newer positions.

    ``phase="rerun"`` joins requesting and assigned cars anew with all slots that nobody occupies, the design that can
    worsen an assigned car.  ``improve_from="freed+empty"`` lets the slots that were empty before improve cars as well, which those of
    this tick's departures alone need not: cars move, and an empty slot can have come nearer. Returns the cars after the tick and its measures.
    """
    began = time.time()
    if positions is not None:
        moved = positions.select("car_id", F.col("x").alias("nx"), F.col("y").alias("ny"))
        cars = cars.join(moved, "car_id", "full_outer").select("car_id", F.coalesce("state", F.lit("moving")).alias("state"), "slot_id", "d2", F.coalesce("nx", "x").alias("x"), F.coalesce("ny", "y").alias("y"))
        held = cars.join(slots.select("slot_id", F.col("x").alias("sx"), F.col("y").alias("sy")), "slot_id", "left")
        cars = held.select("car_id", "state", "slot_id", F.when(F.col("state") == "assigned", d2(F.col("x"), F.col("y"), F.col("sx"), F.col("sy"))).otherwise(F.col("d2")).alias("d2"), "x", "y")
    after = materialise(apply_events(cars, events), "tick-cars")
    illegal = int(after.agg(F.sum("illegal")).first()[0] or 0)
    assigned = after.filter("state = 'assigned'").select("car_id", "slot_id", "d2", "x", "y")
    taken = after.filter("slot_id is not null").select("slot_id")
    if improve_from not in IMPROVE_FROM:
        raise ValueError(f"improve_from is one of {IMPROVE_FROM}")
    if phase == "rerun":
        asking = after.filter("state in ('assigned', 'requesting')")
        parked = after.filter("state = 'parked'").select("slot_id")
        free = slots.join(parked, "slot_id", "left_anti")
        changes, cut = 0, time.time()
        kept = after.filter("state in ('moving', 'parked')")
    else:
        freed = after.filter("freed_slot is not null").select(F.col("freed_slot").alias("slot_id")).join(slots, "slot_id")
        if improve_from == "freed+empty":
            freed = slots.join(taken, "slot_id", "left_anti")
        assigned, _, changes = phase_one(assigned, freed, slots, bound)
        cut = time.time()
        asking = after.filter("state = 'requesting'")
        held = assigned.select("slot_id").unionByName(after.filter("state = 'parked'").select("slot_id"))
        free = slots.join(held, "slot_id", "left_anti")
        kept = after.filter("state in ('moving', 'parked')")
    found = exclusive_pairs(asking.select(F.col("car_id").alias("id"), "x", "y", F.lit(1).alias("cap")), free.select(F.col("slot_id").alias("id"), "x", "y", F.lit(1).alias("cap")), method, opts)
    found = found.select(F.col("a_id").alias("car_id"), F.col("b_id").alias("new_slot"), F.col("d2").alias("new_d2"))
    served = asking.join(found, "car_id", "left").select("car_id", F.when(F.col("new_slot").isNull(), "requesting").otherwise("assigned").alias("state"), F.col("new_slot").alias("slot_id"), F.col("new_d2").alias("d2"), "x", "y")
    out = kept.select("car_id", "state", "slot_id", "d2", "x", "y").unionByName(served)
    if phase != "rerun":
        out = out.unionByName(assigned.select("car_id", F.lit("assigned").alias("state"), "slot_id", "d2", "x", "y"))
    out = materialise(out, "cars")
    return out, {"illegal": illegal, "changes": changes, "phase_one_s": cut - began, "phase_two_s": time.time() - cut}


def worsened(before: DataFrame, after: DataFrame) -> DataFrame:
    """Cars assigned in both snapshots that are farther from their slot than before."""
    was = before.filter("state = 'assigned'").select("car_id", F.col("d2").alias("was"))
    now = after.filter("state in ('assigned', 'requesting')").select("car_id", F.col("d2").alias("now"))
    return was.join(now, "car_id").filter(F.col("now").isNull() | (F.col("now") > F.col("was")))


def positions_at(cars: DataFrame, tick: int) -> DataFrame:
    """Fixture positions: a hash of car and tick."""
    key = F.concat(F.col("car_id").cast("string"), F.lit(f":{tick}"))
    return cars.select("car_id", hashed(key, "uni", "Px").alias("x"), hashed(key, "uni", "Py").alias("y"))


def start_monitor(events: DataFrame, slots: DataFrame, path: str, tick_seconds: int = 86400, method: str = "auto", bound: str = "levels", checkpoint: str | None = None, **trigger) -> StreamingQuery:
    """Drive ``step`` from a stream of ``(ts, car_id, kind)``.

    A micro-batch may hold several ticks; they run in order.  Each tick writes ``path/tick=<batch>-<tick>``, replaced if the batch is
    retried, and events of a tick already written count in the batch's first new tick.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        ticked = batch.withColumn("tick", F.floor(F.unix_seconds("ts") / tick_seconds)).persist()
        try:
            ticks = sorted(r[0] for r in ticked.select("tick").distinct().collect())
            prior = [t for t in list_ticks(spark, path) if t[0] < number]
            last = prior[-1] if prior else None
            cars = spark.read.schema(CARS).parquet(f"{path}/tick={last[0]:09d}-{last[1]:012d}") if last else spark.createDataFrame([], CARS)
            fresh = [t for t in ticks if not last or t > last[1]] or [last[1] + 1 if last else 0]
            for t in fresh:
                own = ticked.filter((F.col("tick") == t) | (F.col("tick") <= (last[1] if last else -1)) if t == fresh[0] else F.col("tick") == t)
                known = cars.select("car_id").unionByName(own.select("car_id")).distinct()
                cars, _ = step(cars, slots, own.filter("kind is not null").select("car_id", "kind"), method, bound, positions=positions_at(known, t))
                cars.write.mode("overwrite").parquet(f"{path}/tick={number:09d}-{t:012d}")
        finally:
            ticked.unpersist()

    writer = events.writeStream.foreachBatch(run)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    return writer.trigger(**(trigger or {"availableNow": True})).start()


def list_ticks(spark, path: str) -> list[tuple[int, int]]:
    """(batch, tick) of the snapshots that are complete, in order."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath() for s in fs.listStatus(root)]
    full = [p.getName() for p in names if p.getName().startswith("tick=") and fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
    return sorted(tuple(map(int, n[5:].split("-"))) for n in full)


# --- a bounded history in one task

_REPLAY = "tick int, requesting int, assigned int, parked int, illegal int, changes int, checked long, phase_one_ms double, phase_two_ms double, list_bytes long, mean_distance double"
STATES = ("moving", "requesting", "assigned", "parked")


class Lot:
    """All cars and slots of one history; the sequential form of ``step``."""

    def __init__(self, slot_id, sx, sy, bound: str = "both", method: str = "one_task", improve_from: str = "freed"):
        if method not in ("one_task", "sweep"):
            raise ValueError(f"no method {method!r} within one task; step runs the others")
        self.slot_id, self.sx, self.sy = slot_id, sx, sy
        self.held = np.zeros(len(slot_id), bool)
        self.car_id = np.zeros(0, np.int64)
        self.x, self.y, self.slot, self.d2 = (np.zeros(0, np.int64) for _ in range(4))
        self.state = np.zeros(0, np.int8)
        self.bound, self.method, self.improve_from = bound, method, improve_from

    def rows_of(self, cars: np.ndarray) -> np.ndarray:
        new = np.setdiff1d(cars, self.car_id)
        if len(new):
            grown = np.concatenate([self.car_id, new])
            order = np.argsort(grown, kind="stable")
            fill = {"x": 0, "y": 0, "slot": -1, "d2": 0, "state": 0}
            for name, v in fill.items():
                own = getattr(self, name)
                setattr(self, name, np.concatenate([own, np.full(len(new), v, own.dtype)])[order])
            self.car_id = grown[order]
        return np.searchsorted(self.car_id, cars)

    def tick(self, cars: np.ndarray, kinds: np.ndarray) -> dict:
        """``kinds``: 0 parked, 1 left, 2 request. Positions are set by the caller before."""
        rows, illegal, freed = self.rows_of(cars), 0, []
        on = self.state == 2
        self.d2[on] = (self.x[on] - self.sx[self.slot[on]]) ** 2 + (self.y[on] - self.sy[self.slot[on]]) ** 2
        for kind, (need, then) in enumerate(((2, 3), (3, 0), (0, 1))):
            for r in rows[kinds == kind].tolist():
                if self.state[r] != need:
                    illegal += 1
                    continue
                self.state[r] = then
                if kind == 1:
                    freed.append(int(self.slot[r]))
                    self.held[self.slot[r]] = False
                    self.slot[r] = -1
        began = time.perf_counter()
        if self.improve_from == "freed+empty":
            freed = np.flatnonzero(~self.held).tolist()
        on = np.flatnonzero(self.state == 2)
        slot, away = self.slot[on].copy(), self.d2[on].copy()
        empty, changes, checked = improve(self.car_id[on], self.x[on], self.y[on], slot, away, self.slot_id, self.sx, self.sy, freed, self.bound)
        self.held[self.slot[on]] = False
        self.slot[on], self.d2[on] = slot, away
        self.held[slot] = True
        cut = time.perf_counter()
        ask, free = np.flatnonzero(self.state == 1), np.flatnonzero(~self.held)
        a = kernels.Side.of(self.car_id[ask], self.x[ask], self.y[ask])
        b = kernels.Side.of(self.slot_id[free], self.sx[free], self.sy[free])
        work = kernels.Work()
        found = kernels.sweep(a, b, work) if self.method == "sweep" else kernels.assign(a, b, 16, work)
        for i, j, d, _, _ in found:
            r, s = ask[i], free[j]
            self.state[r], self.slot[r], self.d2[r], self.held[s] = 2, s, d, True
        done = time.perf_counter()
        on = self.state == 2
        count = np.bincount(self.state, minlength=4)
        return {"requesting": int(count[1]), "assigned": int(count[2]), "parked": int(count[3]), "illegal": illegal, "changes": changes, "checked": checked, "phase_one_ms": (cut - began) * 1e3, "phase_two_ms": (done - cut) * 1e3, "list_bytes": work.list_bytes, "mean_distance": float(np.sqrt(self.d2[on].astype(float)).mean()) if on.any() else 0.0}


def _table(rows: list[dict], schema: str) -> pa.Table:
    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "string": pa.string()}
    cols = [c.strip().split() for c in schema.split(",")]
    return pa.Table.from_arrays([pa.array([r[n] for r in rows], kinds[k]) for n, k in cols], names=[n for n, _ in cols])


def replay(events: DataFrame, slots: DataFrame, bound: str = "both") -> DataFrame:
    """Measures per tick of a bounded history ``(tick, car_id, kind, x, y)``: position rows have a null kind.

    Within one task, in tick order; histories beyond a task belong to ``start_monitor``.
    """
    # Kinds travel as numbers: a history of some million rows is no list of strings.
    code = F.coalesce(F.when(F.col("kind") == "parked", 0).when(F.col("kind") == "left", 1).when(F.col("kind") == "request", 2), F.lit(3)).alias("kind")
    both = events.select("tick", "car_id", code, "x", "y").unionByName(slots.select(F.lit(-1).cast("long").alias("tick"), F.col("slot_id").alias("car_id"), F.lit(9).alias("kind"), "x", "y"))

    def kernel(table: pa.Table) -> pa.Table:
        tick, car, kind, x, y = (table[c].to_numpy() for c in ("tick", "car_id", "kind", "x", "y"))
        slot = np.flatnonzero(kind == 9)
        slot = slot[np.argsort(car[slot])]
        lot = Lot(car[slot], x[slot], y[slot], bound)
        out = []
        for t in np.unique(tick[kind != 9]):
            own = np.flatnonzero((tick == t) & (kind != 9))
            own = own[np.lexsort((kind[own], car[own]))]
            rows = lot.rows_of(car[own])
            lot.x[rows], lot.y[rows] = x[own], y[own]
            acts = own[kind[own] < 3]
            out.append({"tick": int(t)} | lot.tick(car[acts], kind[acts]))
        return _table(out, _REPLAY)

    return both.groupBy(F.lit(0).alias("part")).applyInArrow(kernel, _REPLAY)
