"""The experiment workloads on the given tables: each returns one row per run with its measures.

Every method runs its own rounds: one task finishes a run only when ``LAST`` of its points are left, whatever their number.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.operators import assignment as asg
from pairjoin.operators import baselines
from pairjoin.plans.fixtures import available, hashed_view, order_halves
from pairjoin.plans.metrics import counted
from pairjoin.plans.options import JoinOptions
from pairjoin.plans.scratch import materialise
from pairjoin.sources.points import hashed
from pairjoin.sources.tables import load
from pairjoin.streaming import monitor
from pairjoin.streaming.fsm import CARS
from pairjoin.streaming.simulator import Parameters, averages, simulations

MEASURES = "run string, method string, n_a long, n_b long, pairs long, total_d2 decimal(38,0), rounds int, distances_share double, false_share double, list_mb double, avg_distance double, widest_tile long, seconds double, cpu_s double, shuffle_mb double, peak_mb double, rows_skew double"

# The published parameters of the experiments; a workload may add none.
DISTRIBUTIONS = ("uni", "gau", "zipf")
SIZES, TOTAL, PROGRESS_TOTAL = (15_000, 30_000, 60_000, 120_000, 240_000), 60_000, 200_000
RATIOS = (0.1, 0.3, 0.5, 0.7, 0.9, 1.0)
CELLS = (4, 8, 16, 32, 64, 128, 256, 512)
OMEGAS = (0.7, 0.8, 0.9)
PROBABILITIES = (0.005, 0.01, 0.02, 0.04, 0.08)
VELOCITIES = (1.67, 3.33, 5.27, 6.67, 13.33)
CAPACITIES, CAPACITY = (1, 2, 4, 8, 16), 16

JOINS = ("ring", "cells", "stripes", "hybrid")
EVERY = ("ring", "stripes", "hybrid", "chain", "grid_chain")
LANES = 4  # runs of a workload beside each other: a round's small jobs leave most cores idle
LAST = 0.1  # of the points, which one task finishes
MOST_CHAIN_ANEW = 20_000  # points beyond which chains that search anew at every step are left out of W2 and W4


def spread(rows: int) -> JoinOptions:
    """Doubling rings: a round of Spark jobs costs as much as the work in it at these sizes."""
    return JoinOptions(tail_rows=int(LAST * rows), growth="geometric")


def measured(spark: SparkSession, name: str, a: DataFrame, b: DataFrame, method: str, opts: JoinOptions | None = None) -> tuple:
    """One run, planning and index building included."""
    with counted(spark) as cost:
        row = _one_run(name, a, b, method, opts)
    return (*row, cost["seconds"], cost["cpu_s"], cost["shuffle_mb"], cost["peak_mb"], cost["rows_skew"])


def _one_run(name: str, a: DataFrame, b: DataFrame, method: str, opts: JoinOptions | None) -> tuple:
    rounds: list[dict] = []
    if method in ("chain", "grid_chain"):
        pairs = baselines.chain_pairs(a, b, fresh=method == "chain", cost=rounds)
        n_a, n_b = a.count(), b.count()
    elif method == "optimal":
        pairs, n_a, n_b = baselines.optimal_matching(a, b), a.count(), b.count()
    else:
        run = asg.start(a, b)
        n_a, n_b = run.n_a, run.n_b
        pairs = asg.exclusive_pairs(a, b, method, opts or spread(n_a + n_b), run)
        rounds = run.rounds
    r = pairs.agg(F.count(F.lit(1)).alias("n"), F.avg(F.sqrt(F.col("d2").cast("double"))).alias("d"), F.sum(F.col("d2").cast("decimal(38,0)")).alias("total")).first()
    total = sum(x.get("distances") or 0 for x in rounds)
    candidates, found = sum(x.get("candidates") or 0 for x in rounds), sum(x["pairs"] for x in rounds if x.get("candidates"))
    return (name, method, n_a, n_b, r["n"], r["total"], len(rounds), total / max(n_a * n_b, 1), 1 - found / candidates if candidates else None, sum(x.get("list_bytes") or 0 for x in rounds) / 1e6, r["d"], max((x.get("widest_tile") or 0 for x in rounds), default=0))


#: (name of the run, both sides, method, options) of every run of a workload.
Runs = Iterator[tuple[str, tuple[DataFrame, DataFrame], str, JoinOptions | None]]


def _fitting(total: int, methods: tuple[str, ...]) -> tuple[str, ...]:
    return tuple(m for m in methods if m != "chain" or total <= MOST_CHAIN_ANEW)


def cells_sweep(spark: SparkSession, sf: str, total: int = TOTAL, cells=CELLS, methods=JOINS) -> Runs:
    """Cells per axis."""
    total = available(spark, sf, total)
    sides = order_halves(spark, sf, total)
    for g in cells:
        for m in methods:
            yield f"cells={g}", sides, m, spread(total).but(cells_per_axis=g)


def size_sweep(spark: SparkSession, sf: str, sizes=SIZES, methods=EVERY) -> Runs:
    """Total size, up to what the table holds."""
    for n in sorted({available(spark, sf, n) for n in sizes}):
        for m in _fitting(n, methods):
            yield f"n={n}", order_halves(spark, sf, n), m, None


def distribution_sweep(spark: SparkSession, sf: str, total: int = TOTAL, methods=EVERY, pairs=tuple((p, q) for p in DISTRIBUTIONS for q in DISTRIBUTIONS)) -> Runs:
    """Nine pairs of distributions, by every method whatever the size."""
    total = available(spark, sf, total)
    for p, q in pairs:
        sides = order_halves(spark, sf, total, p, q)
        for m in methods:
            yield f"{p},{q}", sides, m, None


def ratio_sweep(spark: SparkSession, sf: str, total: int = TOTAL, ratios=RATIOS, methods=EVERY) -> Runs:
    """Cardinality ratio."""
    total = available(spark, sf, total)
    for r in ratios:
        for m in _fitting(total, methods):
            yield f"ratio={r}", order_halves(spark, sf, total, ratio=r), m, None


def omega_sweep(spark: SparkSession, sf: str, total: int = TOTAL, omegas=OMEGAS) -> Runs:
    """The hybrid's switch, with rings only and stripes only beside."""
    total = available(spark, sf, total)
    sides = order_halves(spark, sf, total)
    for w in (1.1, *omegas, 0.0):
        yield f"omega={w}", sides, "hybrid", spread(total).but(omega=w)


def capacity_sweep(spark: SparkSession, sf: str, caps=CAPACITIES, methods=EVERY) -> Runs:
    """Capacities of B."""
    for c in caps:
        for m in methods:
            yield f"cap={c}", (hashed_view(spark, sf, "customer"), hashed_view(spark, sf, "supplier", side="B", cap=lambda k, c=c: F.lit(c))), m, None


def capacity_ratio_sweep(spark: SparkSession, sf: str, cap: int = CAPACITY, methods=EVERY) -> Runs:
    """Cardinality ratio at one capacity of B: four tables of users on one of places."""
    for table in ("nation", "supplier", "customer", "part"):
        for m in methods:
            yield f"users={table}", (hashed_view(spark, sf, table), hashed_view(spark, sf, "supplier", side="B", cap=lambda k: F.lit(cap))), m, None


def optimal_comparison(spark: SparkSession, sf: str, pairs=(("uni", "uni"), ("gau", "gau"), ("uni", "zipf")), methods=("ring", "stripes", "hybrid", "optimal")) -> Runs:
    """Average distance and time against the optimal matching."""
    for p, q in pairs:
        for m in methods:
            yield f"{p},{q}", (hashed_view(spark, sf, "supplier", p, "A"), hashed_view(spark, sf, "nation", q, "B")), m, JoinOptions(tail_rows=8, cells_per_axis=4, growth="geometric")


SWEEPS: dict[str, Callable[..., Runs]] = {
    "w1_cells": cells_sweep, "w2_sizes": size_sweep, "w3_distributions": distribution_sweep, "w4_ratios": ratio_sweep, "w5_omega": omega_sweep,
    "w7_capacities": capacity_sweep, "w8_capacity_ratios": capacity_ratio_sweep, "w9_optimal": optimal_comparison,
}


def table(spark: SparkSession, runs: Runs) -> DataFrame:
    """Runs go on ``LANES`` at a time, so their seconds are comparable with each other only; all other measures are a run's own."""
    with ThreadPoolExecutor(LANES) as lanes:
        rows = list(lanes.map(lambda r: measured(spark, r[0], *r[1], *r[2:]), list(runs)))
    return spark.createDataFrame(rows, MEASURES)


_MEASURED: dict[tuple[str, str, str], DataFrame] = {}


def measures(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """A sweep's rows, measured once a session and folder and kept in the shared folder."""
    key = (spark.sparkContext.applicationId, sf, name)
    if key not in _MEASURED:
        _MEASURED[key] = materialise(table(spark, SWEEPS[name](spark, sf)), name)
    return _MEASURED[key]


def answers(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """What no method and no parameter may change: pairs of every run, and whether all exclusive methods of like runs give the same sum of squared distances.

    Runs are alike if they differ in cells or switch only.
    """
    got = measures(spark, sf, name).filter("method <> 'optimal'")
    alike = ["n_a", "n_b"] if name in ("w1_cells", "w5_omega") else ["run"]
    same = got.groupBy(*alike).agg((F.count_distinct("total_d2") == 1).alias("one_answer"))
    return got.join(same, alike).select("run", "method", "pairs", "one_answer")


def answers_sql(name: str) -> str:
    """The same for the default parameters, from the tables' counts."""
    orders = "(select least({n}, count(*)) from orders)"
    total = orders.format(n=TOTAL)
    fits = lambda n: f"(m <> 'chain' or {n} <= {MOST_CHAIN_ANEW})"
    values = lambda v: "(values " + ", ".join(f"('{x}')" for x in v) + ")"
    if name == "w1_cells":
        return f"select 'cells=' || g as run, m as method, {total} // 2 as pairs, true as one_answer from {values(CELLS)} c(g), {values(JOINS)} j(m)"
    if name == "w2_sizes":
        cross = " union ".join(f"select {orders.format(n=n)} as n" for n in SIZES)
        return f"with s as ({cross}) select 'n=' || n as run, m as method, n // 2 as pairs, true as one_answer from s, {values(EVERY)} j(m) where {fits('n')}"
    if name == "w3_distributions":
        names = [f"{p},{q}" for p in DISTRIBUTIONS for q in DISTRIBUTIONS]
        return f"select run, m as method, {total} // 2 as pairs, true as one_answer from {values(names)} p(run), {values(EVERY)} j(m)"
    if name == "w4_ratios":
        # The smaller side is A: what the larger share leaves.
        return f"select 'ratio=' || r as run, m as method, {total} - floor({total} / (1 + r::double))::bigint as pairs, true as one_answer from {values(RATIOS)} p(r), {values(EVERY)} j(m) where {fits(total)}"
    if name == "w5_omega":
        return f"select 'omega=' || w as run, 'hybrid' as method, {total} // 2 as pairs, true as one_answer from {values((1.1, *OMEGAS, 0.0))} p(w)"
    if name in ("w7_capacities", "w8_capacity_ratios"):
        runs = [(f"cap={c}", "customer", c) for c in CAPACITIES] if name == "w7_capacities" else [(f"users={t}", t, CAPACITY) for t in ("nation", "supplier", "customer", "part")]
        rows = " union all ".join(f"select '{r}' as run, least((select count(*) from {t}), {c} * (select count(*) from supplier))::bigint as pairs" for r, t, c in runs)
        return f"with r as ({rows}) select run, m as method, pairs, true as one_answer from r, {values(EVERY)} j(m)"
    return f"select run, m as method, least((select count(*) from supplier), (select count(*) from nation)) as pairs, true as one_answer from {values(('uni,uni', 'gau,gau', 'uni,zipf'))} p(run), {values(('ring', 'stripes', 'hybrid'))} j(m)"


def progress(spark: SparkSession, sf: str, total: int = PROGRESS_TOTAL, method: str = "stripes") -> DataFrame:
    """Share of the output after each round."""
    total = available(spark, sf, total)
    run = asg.start(*order_halves(spark, sf, total))
    for _ in asg.iter_exclusive_pairs(run.a, run.b, method, spread(total).but(tail_rows=total // 50), run):
        pass
    done, rows = 0, []
    for r in run.rounds:
        done += r["pairs"]
        rows.append((r["round"], r["stage"], done, done / max(run.total, 1), float(r["seconds"])))
    return spark.createDataFrame(rows, "round int, stage string, pairs long, share double, seconds double")


def stream_sweep(spark: SparkSession, sf: str, what: str, base: Parameters | None = None) -> DataFrame:
    """``request``, ``unpark``, ``velocity``, ``bound`` or ``improve_from``; averages per tick.

    Cars are the customers and slots the first quarter as many parts by key, each at the place that its key hashes to. With ``base``, sets are
    as many as it says and at places drawn by the simulator.
    """
    points = None
    if base is None:
        base, cars = Parameters(), hashed_view(spark, sf, "customer")
        slots = hashed_view(spark, sf, "part", side="B").orderBy("id").limit(max(1, cars.count() // 4))
        points = cars.select(F.lit(0).alias("side"), "id", "x", "y").unionByName(slots.select(F.lit(1).alias("side"), "id", "x", "y"))
    values = {"request": PROBABILITIES, "unpark": PROBABILITIES, "velocity": VELOCITIES, "bound": ("none", "gamma", "levels", "both"), "improve_from": ("freed", "freed+empty")}[what]
    return averages(simulations(spark, {f"{what}={v}": replace(base, **{what: v}) for v in values}, points))


def stream_methods(spark: SparkSession, sf: str, ticks: int = 3, methods=("ring", "stripes", "hybrid")) -> DataFrame:
    """Phase two by each method, through ``monitor.step``: customers as cars, suppliers' places as slots; averages per tick.

    Requests, arrivals and departures are hashes of car and tick, so every method sees the same ticks; ``assigned_d2`` is the sum over all ticks.
    """
    slots = materialise(hashed_view(spark, sf, "supplier", side="B").select(F.col("id").alias("slot_id"), "x", "y"), "slots")
    ids = load(spark, sf, "customer", ["c_custkey"]).select(F.col("c_custkey").alias("car_id"))
    opts = JoinOptions(tail_rows=20, cells_per_axis=8, growth="geometric")

    def of_tick(t: int) -> DataFrame:
        key = F.concat(F.col("car_id").cast("string"), F.lit(f":{t}"))
        return materialise(monitor.positions_at(ids, t).withColumn("share", hashed(key, "uni", "act") / F.lit(float(1 << 24))), "tick")

    def run(m: str) -> tuple:
        cars, sums = spark.createDataFrame([], CARS), {"phase_one_s": 0.0, "phase_two_s": 0.0, "changes": 0, "illegal": 0, "seconds": 0.0, "assigned_d2": 0}
        for t, now in enumerate(seen, 1):
            share = F.col("share")
            known = now.select("car_id", "share").join(cars.select("car_id", "state"), "car_id", "left")
            kind = F.when((F.col("state") == "assigned") & (share < 0.3), "parked").when((F.col("state") == "parked") & (share < 0.3), "left").when(F.coalesce("state", F.lit("moving")).isin("moving") & (share < 0.05), "request")
            events = known.select("car_id", kind.alias("kind")).filter("kind is not null")
            began = time.time()
            cars, info = monitor.step(cars, slots, materialise(events, "tick-events"), m, "both", opts=opts, positions=now.select("car_id", "x", "y"))
            info |= {"seconds": time.time() - began, "assigned_d2": cars.filter("state = 'assigned'").agg(F.coalesce(F.sum("d2"), F.lit(0))).first()[0]}
            sums = {k: v + info[k] for k, v in sums.items()}
        states = {r["state"]: r["n"] for r in cars.groupBy("state").agg(F.count(F.lit(1)).alias("n")).collect()}
        return (m, states.get("requesting", 0), states.get("assigned", 0), states.get("parked", 0), int(sums["changes"]), int(sums["assigned_d2"]), sums["phase_one_s"] / ticks, sums["phase_two_s"] / ticks, sums["seconds"] / ticks)

    with ThreadPoolExecutor(LANES) as lanes:  # methods do not read each other's cars
        seen = list(lanes.map(of_tick, range(1, ticks + 1)))  # hashed once for all methods
        rows = list(lanes.map(run, methods))
    return spark.createDataFrame(rows, "method string, requesting long, assigned long, parked long, changes long, assigned_d2 long, phase_one_s double, phase_two_s double, seconds double")
