"""Phase one: freed slots improve assigned cars.

Every freed slot looks for the nearest car that would gain by it; the car changes, its old slot is free and looks in turn; a slot
that improves nobody becomes empty.  Cars hold the better offer under a strict order, so the outcome does not depend on
the order of slots and all freed slots may propose at once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.functions.geometry import d2
from pairjoin.functions.gridding import neighbours
from pairjoin.operators.related import near_edges
from pairjoin.plans.scratch import materialise

BOUNDS = ("none", "gamma", "levels", "both")  # and "cells", in one task only
MOST_PRODUCT = 50_000_000
ONE_TASK = 200_000  # cars and freed slots that one task takes through the rounds
RINGS = 8  # of the grid between a car and the farthest slot that can improve any


def improve(car_id, cx, cy, car_slot, car_d2, slot_id, sx, sy, freed: list[int], bound: str = "both", side: int = 1 << 17):
    """In one task: mutates ``car_slot`` (row of the slot) and ``car_d2``; returns (rows of slots left empty, changes, cars checked).

    All bounds give the same changes in the same order; ``cells`` does not look through all cars for each slot.
    """
    if bound == "cells" and len(cx):
        return _improve_in_cells(car_id, cx, cy, car_slot, car_d2, sx, sy, freed)
    queue, empty, changes, checked = sorted(freed), [], 0, 0
    gx, gy = cx // side, cy // side
    own_gap = np.minimum.reduce([cx - gx * side, (gx + 1) * side - cx, cy - gy * side, (gy + 1) * side - cy]) if len(cx) else np.zeros(0, np.int64)
    while queue:
        p = queue.pop()
        if not len(cx):
            empty.append(p)
            continue
        away = (cx - sx[p]) ** 2 + (cy - sy[p]) ** 2
        near = np.ones(len(cx), bool)
        if bound in ("gamma", "both"):
            near &= away <= car_d2.max()
        if bound in ("levels", "both"):
            ring = np.maximum(np.abs(gx - sx[p] // side), np.abs(gy - sy[p] // side))
            near &= (ring == 0) | (car_d2 > (own_gap + (ring - 1) * side) ** 2)
        checked += int(near.sum())
        rows = np.flatnonzero(near & (away < car_d2))
        if not len(rows):
            empty.append(p)
            continue
        c = rows[np.lexsort((car_id[rows], away[rows]))[0]]
        queue.append(int(car_slot[c]))
        car_slot[c], car_d2[c] = p, away[c]
        changes += 1
    return empty, changes, checked


class _Gainers:
    """The cars of a tick in cells, with the farthest assigned distance of each cell: what a slot can improve is looked for in cells that hold such a car at all.

    A car's distance only falls while slots improve cars, so a car that gains nothing by a slot never will, and what a slot was once found to improve
    are all cars within the distance looked at that it can ever improve.
    """

    PER_CELL, FEW, AGAIN = 4, 64, 128

    def __init__(self, car_id, cx, cy, car_d2):
        self.x0, self.y0 = int(cx.min()), int(cy.min())
        span = max(int(cx.max()) - self.x0, int(cy.max()) - self.y0) + 1
        self.wide = max(1, min(1024, int((len(cx) / self.PER_CELL) ** 0.5)))
        self.side = -(-span // self.wide)
        key = (cy - self.y0) // self.side * self.wide + (cx - self.x0) // self.side
        self.rows = np.lexsort((car_id, key))
        self.start = np.searchsorted(key[self.rows], np.arange(self.wide * self.wide + 1))
        self.x, self.y, self.ids, self.car_d2 = cx[self.rows], cy[self.rows], car_id[self.rows], car_d2
        # About a thousand blocks of cells, so that one look at all blocks is short.
        self.block = max(1, self.wide // 32)
        n = -(-self.wide // self.block)
        cell = key[self.rows]
        of = cell // self.wide // self.block * n + cell % self.wide // self.block
        self.by_block = np.argsort(of, kind="stable")
        self.blocks, self.heads = np.unique(of[self.by_block], return_index=True)
        self.ends = np.append(self.heads[1:], len(cell))
        bx, by = self.x[self.by_block], self.y[self.by_block]
        self.box = [f.reduceat(v, self.heads) for v in (bx, by) for f in (np.minimum, np.maximum)]
        self.searches = 0
        self._measure()

    def _measure(self) -> None:
        self.most = np.maximum.reduceat(self.car_d2[self.rows[self.by_block]], self.heads)

    def _sorted(self, at: np.ndarray, away: np.ndarray) -> list[tuple[int, int]]:
        order = np.lexsort((self.ids[at], away))
        return list(zip(away[order].tolist(), self.rows[at[order]].tolist(), strict=True))[::-1]

    def near(self, x: int, y: int) -> tuple[list[tuple[int, int]], int, int]:
        """Cars in the cells around that gain, farthest first, the squared distance that is looked at whole, and the cars checked."""
        w, side = self.wide, self.side
        i, j = (x - self.x0) // side, (y - self.y0) // side
        i0, i1, j0, j1 = max(i - 1, 0), min(i + 1, w - 1), max(j - 1, 0), min(j + 1, w - 1)
        if i0 > i1 or j0 > j1:
            return [], 0, 0
        at = np.concatenate([np.arange(self.start[r * w + i0], self.start[r * w + i1 + 1]) for r in range(j0, j1 + 1)])
        sure = min(x - self.x0 - (i - 1) * side, self.x0 + (i + 2) * side - x, y - self.y0 - (j - 1) * side, self.y0 + (j + 2) * side - y) ** 2
        dx, dy = self.x[at] - x, self.y[at] - y
        away = dx * dx + dy * dy
        good = (away < self.car_d2[self.rows[at]]) & (away < sure)
        return self._sorted(at[good], away[good]), sure, len(at)

    def all(self, x: int, y: int) -> tuple[list[tuple[int, int]], bool, int]:
        """The nearest cars that gain, wherever they are, farthest first; whether those are all; and the cars checked."""
        self.searches += 1
        if self.searches % self.AGAIN == 0:
            self._measure()
        x_lo, x_hi, y_lo, y_hi = self.box
        dx, dy = np.maximum(np.maximum(x_lo - x, x - x_hi), 0), np.maximum(np.maximum(y_lo - y, y - y_hi), 0)
        hit = np.flatnonzero(dx * dx + dy * dy < self.most)
        if not len(hit):
            return [], True, 0
        head, n = self.heads[hit], self.ends[hit] - self.heads[hit]
        at = self.by_block[np.repeat(head - np.cumsum(n) + n, n) + np.arange(n.sum())]
        dx, dy = self.x[at] - x, self.y[at] - y
        away = dx * dx + dy * dy
        gains = away < self.car_d2[self.rows[at]]
        looked, at, away = len(at), at[gains], away[gains]
        whole = len(at) <= self.FEW
        if not whole:
            kept = away <= np.partition(away, self.FEW)[self.FEW]
            at, away = at[kept], away[kept]
        return self._sorted(at, away), whole, looked


class _Wishes:
    """Each slot's gaining cars kept as a list, as a slot that is refused or displaced looks again where it stopped."""

    def __init__(self, car_id, cx, cy, car_d2, sx, sy):
        self.cars, self.car_d2, self.sx, self.sy = _Gainers(car_id, cx, cy, car_d2), car_d2, sx, sy
        self.lists: dict[int, tuple[list[tuple[int, int]], bool]] = {}
        self.checked = 0

    def nearest(self, p: int) -> tuple[int, int] | None:
        """Squared distance and row of the nearest car that gains by slot ``p``, ties by the car's id."""
        if p not in self.lists:
            own, _, n = self.cars.near(int(self.sx[p]), int(self.sy[p]))
            self.lists[p], self.checked = (own, False), self.checked + n
        own, whole = self.lists[p]
        while True:
            while own and own[-1][0] >= self.car_d2[own[-1][1]]:
                own.pop()
            if own or whole:
                return own[-1] if own else None
            own, whole, n = self.cars.all(int(self.sx[p]), int(self.sy[p]))
            self.lists[p], self.checked = (own, whole), self.checked + n


def _improve_in_cells(car_id, cx, cy, car_slot, car_d2, sx, sy, freed: list[int]):
    """``improve`` one slot after the other."""
    wishes = _Wishes(car_id, cx, cy, car_d2, sx, sy)
    queue, empty, changes = sorted(freed), [], 0
    held = car_slot.tolist()
    while queue:
        p = queue.pop()
        wish = wishes.nearest(p)
        if not wish:
            empty.append(p)
            continue
        away, c = wish
        queue.append(held[c])
        held[c], car_slot[c], car_d2[c] = p, p, away
        changes += 1
    return empty, changes, wishes.checked


def improve_in_rounds(car_id, cx, cy, car_slot, car_d2, slot_id, sx, sy, placed, freed: list[int]) -> tuple[list[int], int]:
    """In one task, the rounds of ``phase_one``: all freed slots propose at once, a car takes the nearest of them, ties by the slot's id.

    Mutates ``car_slot`` (row of the slot) and ``car_d2``; returns rows of slots left empty, and changes. A slot that is not ``placed`` is given up, not freed.
    """
    wishes = _Wishes(car_id, cx, cy, car_d2, sx, sy)
    now, empty, changes = list(freed), [], 0
    held, ids = car_slot.tolist(), slot_id.tolist()
    while now:
        best: dict[int, tuple[int, int, int]] = {}
        after = []
        for p in now:
            wish = wishes.nearest(p)
            if not wish:
                empty.append(p)
                continue
            away, c = wish
            offer = (away, ids[p], p)
            if c in best:
                offer, refused = min(best[c], offer), max(best[c], offer)
                after.append(refused[2])
            best[c] = offer
        for c, (away, _, p) in best.items():
            after.append(held[c])
            held[c], car_slot[c], car_d2[c] = p, p, away
        changes += len(best)
        now = [p for p in after if placed[p]]
    return empty, changes


def _offers(assigned: DataFrame, freed: DataFrame, bound: str) -> DataFrame:
    """``car_id, slot_id, d2`` of freed slots that would improve a car."""
    stats = assigned.agg(F.max("d2").alias("gamma"), F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    gamma = stats["gamma"] or 0
    cars = assigned.select(F.col("car_id").alias("id"), "x", "y", F.col("d2").alias("own"))
    slots = freed.select(F.col("slot_id").alias("id"), "x", "y", F.lit(0).cast("long").alias("own"))
    if bound == "none":
        n = cars.count() * slots.count()
        if n > MOST_PRODUCT:
            raise ValueError(f"{n} pairs are beyond the bound of {MOST_PRODUCT}; use a bounded search")
        pairs = cars.select(F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("own").alias("b_own")).crossJoin(slots.select(F.col("id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay")))
        pairs = pairs.withColumn("d2", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")))
    elif bound == "gamma":
        reach = int(gamma**0.5) + 1
        box = freed.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        extent = (min(stats[1], box[0]), min(stats[2], box[1]), max(stats[3], box[2]), max(stats[4], box[3]))
        pairs = near_edges(slots, cars, reach, extent, keep=("own",))
    elif bound == "both":
        pairs = _ring_pairs(cars, slots, gamma)
    else:
        # A car's level: cells as large as its assigned distance, so nine cells hold every slot that can improve it.
        level = F.greatest(F.lit(0), F.ceil(F.log2(F.sqrt(F.col("own").cast("double")) + 1))).cast("int")
        at = lambda c, lv: F.floor(F.col(c) / F.pow(F.lit(2.0), lv)).cast("long")
        leveled = cars.withColumn("level", level)
        leveled = leveled.withColumn("n", F.explode(neighbours(at("x", F.col("level")), at("y", F.col("level")))))
        left = leveled.select("level", F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy"), F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("own").alias("b_own"))
        used = [r[0] for r in cars.select(level.alias("l")).distinct().collect()]  # under 32 levels
        right = slots.withColumn("level", F.explode(F.array(*[F.lit(v) for v in used]) if used else F.array().cast("array<int>")))
        right = right.select("level", at("x", F.col("level")).alias("cx"), at("y", F.col("level")).alias("cy"), F.col("id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay"))
        pairs = left.join(right, ["level", "cx", "cy"]).withColumn("d2", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")))
    return pairs.filter(F.col("d2") < F.col("b_own")).select(F.col("b_id").alias("car_id"), F.col("a_id").alias("slot_id"), "d2")


def _ring_pairs(cars: DataFrame, slots: DataFrame, gamma: int) -> DataFrame:
    """One grid for all: a slot looks at rings of cells, no farther than the largest assigned distance, and in a ring
    only at cars whose own distance reaches from their cell out to it."""
    side = max(1, (int(gamma**0.5) + 1) // RINGS)
    reach = int(gamma**0.5) // side + 2
    cell = lambda c: F.floor(F.col(c) / F.lit(side)).cast("long")
    gx, gy = F.col("x") - cell("x") * side, F.col("y") - cell("y") * side
    gap = F.least(gx + 1, F.lit(side) - gx, gy + 1, F.lit(side) - gy)
    level = F.greatest(F.lit(0), F.ceil((F.sqrt(F.col("own").cast("double")) - gap) / side) + 1).cast("long")
    left = cars.select(cell("x").alias("cx"), cell("y").alias("cy"), level.alias("level"), F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("own").alias("b_own"))
    steps = F.explode(F.sequence(F.lit(-reach), F.lit(reach)))
    around = slots.withColumn("i", steps).withColumn("j", steps)
    right = around.select((cell("x") + F.col("i")).alias("cx"), (cell("y") + F.col("j")).alias("cy"), F.greatest(F.abs("i"), F.abs("j")).alias("ring"), F.col("id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    pairs = left.join(right, ["cx", "cy"]).filter(F.col("ring") <= F.col("level"))
    return pairs.withColumn("d2", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")))


def _one_task_rounds(assigned: DataFrame, freed: DataFrame, slots: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """``phase_one`` in one task: cars with their slots' places, and freed slots."""
    none = F.lit(None).cast("long")
    cars = assigned.join(slots.select("slot_id", F.col("x").alias("sx"), F.col("y").alias("sy")), "slot_id", "left").select("car_id", "slot_id", "d2", "x", "y", "sx", "sy")
    both = cars.unionByName(freed.select(none.alias("car_id"), "slot_id", none.alias("d2"), none.alias("x"), none.alias("y"), F.col("x").alias("sx"), F.col("y").alias("sy")))

    def kernel(table: pa.Table) -> pa.Table:
        is_car = table["car_id"].is_valid().to_numpy()
        slot, sx, sy = (pc.fill_null(table[c], 0).to_numpy() for c in ("slot_id", "sx", "sy"))
        placed = table["sx"].is_valid().to_numpy()
        mine = table.filter(pa.array(is_car))
        car, away, x, y = (mine[c].to_numpy().copy() for c in ("car_id", "d2", "x", "y"))
        held = np.flatnonzero(is_car)
        empty, changes = improve_in_rounds(car, x, y, held, away, slot, sx, sy, placed, np.flatnonzero(~is_car).tolist())
        # Cars, then slots left empty without a car, then the number of changes without a slot.
        n, m = len(car), len(empty)
        null = lambda v, valid: pa.array(np.concatenate([v, np.zeros(n + m + 1 - len(v), np.int64)]), pa.int64(), mask=~valid)
        at = np.arange(n + m + 1)
        slots_of = np.concatenate([slot[held], slot[np.array(empty, np.int64)]])
        cols = [null(car, at < n), null(slots_of, at < n + m), pa.array(np.concatenate([away, np.zeros(m, np.int64), [changes]]), pa.int64()), null(x, at < n), null(y, at < n)]
        return pa.Table.from_arrays(cols, names=["car_id", "slot_id", "d2", "x", "y"])

    out = materialise(both.groupBy(F.lit(0).alias("part")).applyInArrow(kernel, "car_id long, slot_id long, d2 long, x long, y long"), "improved")
    changes = out.filter("slot_id is null and car_id is null").first()["d2"]
    return out.filter("car_id is not null"), out.filter("car_id is null and slot_id is not null").select("slot_id"), changes


def phase_one(assigned: DataFrame, freed: DataFrame, slots: DataFrame, bound: str = "levels", max_rounds: int = 1000) -> tuple[DataFrame, DataFrame, int]:
    """Rounds over DataFrames: ``assigned(car_id, slot_id, d2, x, y)``, ``freed(slot_id, x, y)``.

    Returns the assigned cars after all improvements, the slots left empty, and the number of changes. Cars and slots that fit a task go through
    the same rounds there, if the bound is ``both``: where slots are few and cars far from theirs, a slot improves very many of them and the rounds are many.
    """
    if bound not in BOUNDS:
        raise ValueError(f"bound is one of {BOUNDS}")
    empty, changes = freed.limit(0).select("slot_id"), 0
    if bound == "both" and freed.take(1) and assigned.take(1):
        if assigned.count() + freed.count() <= ONE_TASK:
            return _one_task_rounds(assigned, freed, slots)
    for _ in range(max_rounds):
        if not freed.take(1) or not assigned.take(1):
            return assigned, empty.unionByName(freed.select("slot_id")), changes
        # A slot asks the nearest car that it would improve; the others are not written.
        asked = _offers(assigned, freed, bound).groupBy("slot_id").agg(F.min(F.struct("d2", "car_id")).alias("best"))
        asked = materialise(asked.select("slot_id", "best.d2", "best.car_id"), "offers")
        idle = freed.join(asked.select("slot_id"), "slot_id", "left_anti").select("slot_id")
        best = asked.groupBy("car_id").agg(F.min(F.struct("d2", "slot_id")).alias("best"))
        taken = materialise(best.select("car_id", F.col("best.slot_id").alias("new_slot"), F.col("best.d2").alias("new_d2")), "taken")
        changes += taken.count()
        empty = materialise(empty.unionByName(idle), "empty")
        moved = assigned.join(taken, "car_id")
        displaced = moved.select("slot_id")
        refused = asked.select("slot_id").join(taken.select(F.col("new_slot").alias("slot_id")), "slot_id", "left_anti")
        freed = materialise(displaced.unionByName(refused).join(slots.select("slot_id", "x", "y"), "slot_id"), "freed")
        assigned = assigned.join(taken, "car_id", "left").select("car_id", F.coalesce("new_slot", "slot_id").alias("slot_id"), F.coalesce("new_d2", "d2").alias("d2"), "x", "y")
        assigned = materialise(assigned, "assigned")
    raise RuntimeError(f"phase one did not end in {max_rounds} rounds")
