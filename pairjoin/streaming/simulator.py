"""Moving cars and a request stream: every random choice is a hash of seed, car, tick and purpose, so runs can be replayed."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.streaming.monitor import _REPLAY, Lot, _table

SIDE = 1 << 24
_RUN = f"run string, cars int, slots int, request double, unpark double, velocity double, method string, bound string, improve_from string, {_REPLAY}"


@dataclass(frozen=True)
class Parameters:
    """Probabilities per tick, velocity in thousandths of the side; the published defaults, sets scaled by the caller."""

    cars: int = 600
    slots: int = 150
    request: float = 0.02
    unpark: float = 0.02
    velocity: float = 5.27
    ticks: int = 50
    seed: int = 1
    method: str = "one_task"
    bound: str = "both"
    improve_from: str = "freed"


def draw(seed: int, key: np.ndarray, tick: int, purpose: int) -> np.ndarray:
    """Uniform numbers in [0, 1)."""
    x = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed * 1_000_003 + tick * 31 + purpose) * 0xD6E8FEB86659FD93 & (2**64 - 1))
    for shift, factor in ((32, 0xD6E8FEB86659FD93), (29, 0xBF58476D1CE4E5B9)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return (x ^ (x >> np.uint64(32))).astype(np.float64) / 2.0**64


Places = tuple[np.ndarray, np.ndarray, np.ndarray]  # identifiers in order, x, y


def drawn(p: Parameters) -> tuple[Places, Places]:
    """Cars and slots at places of their own."""
    cars, slots = np.arange(p.cars), np.arange(p.slots)
    place = lambda ids, k: (ids, *((draw(p.seed, ids, 0, k + i) * SIDE).astype(np.int64) for i in (0, 1)))
    return place(cars, 3), place(slots, 1)


def simulate(p: Parameters, places: tuple[Places, Places] | None = None) -> list[dict]:
    """Measures of each tick; cars start from, and slots are at, the given ``places``."""
    (cars, x, y), (slots, sx, sy) = places or drawn(p)
    lot = Lot(slots, sx, sy, p.bound, p.method, p.improve_from)
    lot.rows_of(cars)
    lot.x, lot.y = x.copy(), y.copy()
    heading = (draw(p.seed, cars, 0, 5) * 4).astype(int)
    pace, out = int(p.velocity * SIDE / 1000), []
    for t in range(1, p.ticks + 1):
        free = (lot.state == 0) | (lot.state == 1)
        heading = np.where(draw(p.seed, cars, t, 6) < 0.1, (heading + np.where(draw(p.seed, cars, t, 7) < 0.5, 1, 3)) % 4, heading)
        lot.x[free] = np.clip(lot.x + np.array([pace, 0, -pace, 0])[heading], 0, SIDE - 1)[free]
        lot.y[free] = np.clip(lot.y + np.array([0, pace, 0, -pace])[heading], 0, SIDE - 1)[free]
        on = np.flatnonzero(lot.state == 2)
        dx, dy = lot.sx[lot.slot[on]] - lot.x[on], lot.sy[lot.slot[on]] - lot.y[on]
        far = np.sqrt((dx * dx + dy * dy).astype(float))
        part = np.minimum(1.0, pace / np.maximum(far, 1.0))
        lot.x[on] += np.rint(dx * part).astype(np.int64)
        lot.y[on] += np.rint(dy * part).astype(np.int64)
        acts = [cars[on[far <= pace]], cars[(lot.state == 3) & (draw(p.seed, cars, t, 8) < p.unpark)], cars[(lot.state == 0) & (draw(p.seed, cars, t, 9) < p.request)]]
        out.append({"tick": t} | lot.tick(np.concatenate(acts), np.repeat([0, 1, 2], [len(a) for a in acts])))
    return out


def simulations(spark: SparkSession, runs: dict[str, Parameters], points: DataFrame | None = None) -> DataFrame:
    """One task per run: every tick's measures with the run's parameters.

    With ``points(side, id, x, y)``, cars are those of side 0 and slots those of side 1, all of them read by each run's task.
    """
    params, given = spark.createDataFrame([(k,) for k in runs], "run string"), points is not None
    if given:
        params = points.select("side", "id", "x", "y").crossJoin(F.broadcast(params))  # a handful of runs

    def kernel(table: pa.Table) -> pa.Table:
        name = table["run"][0].as_py()
        p, places = runs[name], None
        if given:
            side, ids, x, y = (table[c].to_numpy() for c in ("side", "id", "x", "y"))
            rows = [np.flatnonzero(side == s)[np.argsort(ids[side == s])] for s in (0, 1)]
            places = tuple((ids[k], x[k], y[k]) for k in rows)
            p = replace(p, cars=len(rows[0]), slots=len(rows[1]))
        head = {"run": name, "cars": p.cars, "slots": p.slots, "request": p.request, "unpark": p.unpark, "velocity": p.velocity, "method": p.method, "bound": p.bound, "improve_from": p.improve_from}
        return _table([head | row for row in simulate(p, places)], _RUN)

    return params.groupBy("run").applyInArrow(kernel, _RUN)


def averages(ticks: DataFrame) -> DataFrame:
    """Per run: mean time, work and distance of a tick, phases apart."""
    measures = ("requesting", "assigned", "parked", "changes", "checked", "phase_one_ms", "phase_two_ms", "list_bytes", "mean_distance")
    return ticks.groupBy("run", "request", "unpark", "velocity", "method", "bound", "improve_from").agg(*[F.avg(m).alias(m) for m in measures])
