"""All registered queries of the engine with their DuckDB answers, under one name each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.functions import geometry, gridding, scalars, udfs
from pairjoin.operators import assignment as asg
from pairjoin.operators import baselines, quality, related, relational
from pairjoin.plans import fixtures as fx
from pairjoin.plans import oracles as orc
from pairjoin.plans import workloads as wl
from pairjoin.plans.options import JoinOptions
from pairjoin.plans.scratch import materialise, scratch_path
from pairjoin.sources import tables as src
from pairjoin.sources.points import account_lines, array_points, hashed, order_time
from pairjoin.streaming import monitor, simulator, windows
from pairjoin.streaming.fsm import CARS, apply_events, kind_of
from pairjoin.streaming.phase_one import phase_one

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

SPREAD = JoinOptions(tail_rows=0, cells_per_axis=8)
PAIR = ("a_id", "b_id", "d2")


def register(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise KeyError(name)
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def named(f: Query) -> Query:
        register(f.__name__, f, sql)
        return f

    return named


# --- assignment on strongly unequal uniform sets, all methods

A_UU, B_UU = fx.hashed_sql("customer"), fx.hashed_sql("supplier", side="B")
UU_SQL = orc.recursive_pairs(A_UU, B_UU) + "select * from pairs"


def uu(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    return fx.hashed_view(spark, sf, "customer"), fx.hashed_view(spark, sf, "supplier", side="B")


def _method(method: str, opts: JoinOptions | None = None, views=uu) -> Query:
    return lambda spark, sf: asg.exclusive_pairs(*views(spark, sf), method, opts).select(*PAIR)


for _name, _m, _o in (
    ("pairs_auto", "auto", None),
    ("pairs_ring", "ring", SPREAD.but(growth="linear")),
    ("pairs_ring_geometric", "ring", SPREAD.but(cells_per_axis=32)),
    ("pairs_sweep", "sweep", SPREAD),
    ("pairs_sweep_norefine", "sweep", SPREAD.but(refine=False)),
    ("pairs_cells_basic", "cells", SPREAD.but(bound="basic")),
    ("pairs_cells_tight", "cells", SPREAD),
    ("pairs_stripes_stripe", "stripes", SPREAD.but(border="stripe")),
    ("pairs_stripes_cell", "stripes", SPREAD),
    ("pairs_hybrid", "hybrid", SPREAD),
    ("pairs_hybrid_yield", "hybrid", SPREAD.but(switch="yield")),
    ("pairs_kdeep", "kdeep", SPREAD.but(k=8)),
    ("pairs_one_task", "one_task", None),
):
    register(_name, _method(_m, _o), UU_SQL)



@query(UU_SQL)
def pairs_file_ring(spark: SparkSession, sf: str) -> DataFrame:
    """Rings around a clustered file that stays on disk."""
    a, b = uu(spark, sf)
    path = scratch_path(spark, "clustered-points")
    src.save_clustered(b, path, gridding.Grid(0, 0, 1 << 18, 64), 4)
    return asg.file_ring_pairs(a, path, SPREAD.but(cells_per_axis=16, growth="geometric")).select(*PAIR)


register("pairs_greedy", lambda s, d: baselines.greedy_pairs(*uu(s, d)).select(*PAIR), UU_SQL)
register("pairs_marriage_a", lambda s, d: baselines.stable_marriage(*uu(s, d), proposer="a").select(*PAIR), UU_SQL)
register("pairs_marriage_b", lambda s, d: baselines.stable_marriage(*uu(s, d), proposer="b").select(*PAIR), UU_SQL)
register("pairs_incremental_lists", lambda s, d: baselines.stable_marriage(*uu(s, d), lists="incremental", proposer="b").select(*PAIR), UU_SQL)
register("pairs_chain", lambda s, d: baselines.chain_pairs(*uu(s, d), fresh=True).select(*PAIR), UU_SQL)
register("pairs_grid_chain", lambda s, d: baselines.chain_pairs(*uu(s, d), fresh=False).select(*PAIR), UU_SQL)
register("pairs_transposed", lambda s, d: asg.transpose(asg.exclusive_pairs(*reversed(uu(s, d)))).select(*PAIR), UU_SQL)


@query(orc.recursive_pairs(A_UU, B_UU) + "select a_id, b_id, d2, 1 as units from pairs")
def pairs_progressive(spark: SparkSession, sf: str) -> DataFrame:
    """The union of rounds, each taken as it is confirmed."""
    out = None
    for part in asg.iter_exclusive_pairs(*uu(spark, sf), "stripes", SPREAD):
        out = part if out is None else out.unionByName(part)
    return out.select(*PAIR, F.col("units").cast("int").alias("units"))


@query(orc.recursive_pairs(A_UU, B_UU) + "select * from pairs where false")
def pairs_empty_side(spark: SparkSession, sf: str) -> DataFrame:
    a, b = uu(spark, sf)
    return asg.exclusive_pairs(a, b.limit(0)).select(*PAIR)


# --- nine pairs of distributions


def _pair(p: str, q: str):
    return lambda spark, sf: (fx.hashed_view(spark, sf, "customer", p, "A"), fx.hashed_view(spark, sf, "supplier", q, "B"))


for _p in wl.DISTRIBUTIONS:
    for _q in wl.DISTRIBUTIONS:
        _sql = orc.recursive_pairs(fx.hashed_sql("customer", _p, "A"), fx.hashed_sql("supplier", _q, "B")) + "select * from pairs"
        register(f"pairs_{_p}_{_q}", _method("hybrid", JoinOptions(tail_rows=200, cells_per_axis=4), _pair(_p, _q)), _sql)

# --- ties and natural coordinates


def natural(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    return fx.balances(spark, sf, "customer"), fx.balances(spark, sf, "supplier")


register("pairs_natural", _method("hybrid", SPREAD, natural), orc.recursive_pairs(fx.balances_sql("customer"), fx.balances_sql("supplier")) + "select * from pairs")


def _embedded(side: str) -> str:
    rest = "0" if side == "A" else "1"
    return f"select vec_id as id, round(embedding[1]::double * 1000000)::bigint as x, round(embedding[2]::double * 1000000)::bigint as y from embeddings where vec_id % 2 = {rest}"


def embedded(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """Even vectors are one side, odd ones the other."""
    points = array_points(src.load(spark, sf, "embeddings"), "vec_id", "embedding", 0, 1)
    return points.filter("id % 2 = 0"), points.filter("id % 2 = 1")


register("pairs_emb2", _method("cells", SPREAD, embedded), orc.recursive_pairs(_embedded("A"), _embedded("B")) + "select * from pairs")

# --- capacities

CAP_A, CAP_B = fx.hashed_sql("customer"), fx.hashed_sql("supplier", side="B", cap="1 + s_suppkey % 16")
CAP_A2 = fx.hashed_sql("customer", cap="1 + c_custkey % 3")


def capped(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    return fx.hashed_view(spark, sf, "customer"), fx.hashed_view(spark, sf, "supplier", side="B", cap=lambda k: 1 + k % 16)


def capped_both(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    return fx.hashed_view(spark, sf, "customer", cap=lambda k: 1 + k % 3), capped(spark, sf)[1]


_CAP_SQL = orc.recursive_units(CAP_A, CAP_B) + "select * from pairs"
for _m in ("replicate", "ring", "sweep", "cells", "stripes", "hybrid", "kdeep"):
    register(f"cap_{_m}", lambda s, d, m=_m: asg.capacity_pairs(*capped(s, d), m, SPREAD.but(tail_rows=500, cells_per_axis=4)), _CAP_SQL)
register("cap_chain", lambda s, d: baselines.chain_pairs(*capped(s, d), fresh=True), _CAP_SQL)
register("cap_grid_chain", lambda s, d: baselines.chain_pairs(*capped(s, d), fresh=False), _CAP_SQL)
register("cap_both_sides", lambda s, d: asg.capacity_pairs(*capped_both(s, d), "hybrid", SPREAD.but(tail_rows=500, cells_per_axis=4)), orc.recursive_units(CAP_A2, CAP_B) + "select * from pairs")

# --- other joins

EPS = 1_000_000
_ALL = orc.all_pairs(A_UU, B_UU)
register("distance_join", lambda s, d: related.distance_join(*uu(s, d), EPS), _ALL + f"select * from e where d2 <= {EPS}::bigint * {EPS}")
register("distance_join_in_cells", lambda s, d: related.distance_join_in_cells(*uu(s, d), EPS), _ALL + f"select * from e where d2 <= {EPS}::bigint * {EPS}")
register("knn_join", lambda s, d: related.knn_join(*uu(s, d), 5), _ALL + "select a_id, b_id, d2, rank from (select *, row_number() over (partition by a_id order by d2, b_id)::int as rank from e) where rank <= 5")
register("all_nn", lambda s, d: related.all_nearest(*uu(s, d)), _ALL + "select a_id, b_id, d2 from e qualify row_number() over (partition by a_id order by d2, b_id) = 1")
register("reverse_nn", lambda s, d: related.reverse_nearest(*uu(s, d)), _ALL + "select a_id, list_sort(list(b_id)) as b_ids from (select * from e qualify row_number() over (partition by b_id order by d2, a_id) = 1) group by a_id")
register("closest_pairs", lambda s, d: related.closest_pairs(*uu(s, d), 50), _ALL + "select * from e order by d2, a_id, b_id limit 50")
register("closest_pair", lambda s, d: related.closest_pairs(*uu(s, d), 1), _ALL + "select * from e order by d2, a_id, b_id limit 1")
register(
    "mutual_nn",
    lambda s, d: related.mutual_nearest(*uu(s, d)),
    _ALL + "select a_id, b_id, d2 from e qualify row_number() over (partition by a_id order by d2, b_id) = 1 and row_number() over (partition by b_id order by d2, a_id) = 1",
)

# --- joins within keys


def _keyed(spark: SparkSession, sf: str, by: str) -> tuple[DataFrame, DataFrame]:
    c, s = src.load(spark, sf, "customer"), src.load(spark, sf, "supplier")
    c = c.select(F.col("c_custkey").alias("id"), hashed(F.col("c_custkey"), "uni", "Ax").alias("x"), hashed(F.col("c_custkey"), "uni", "Ay").alias("y"), F.lit(1).alias("cap"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    s = s.select(F.col("s_suppkey").alias("id"), hashed(F.col("s_suppkey"), "uni", "Bx").alias("x"), hashed(F.col("s_suppkey"), "uni", "By").alias("y"), F.lit(1).alias("cap"), F.col("s_nationkey").alias("nation"))
    if by == "segment":
        s = s.withColumn("segment", F.element_at(F.array(*[F.lit(v) for v in SEGMENTS]), (F.col("id") % 5 + 1).cast("int")))
    return c, s


SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
_C_SQL = "select c_custkey as id, {x} as x, {y} as y, c_nationkey as nation, c_mktsegment as segment from customer".format(x=fx.coordinate_sql("c_custkey", "uni", "Ax"), y=fx.coordinate_sql("c_custkey", "uni", "Ay"))
_S_SQL = "select s_suppkey as id, {x} as x, {y} as y, s_nationkey as nation, {seg}[(s_suppkey % 5 + 1)::int] as segment from supplier".format(x=fx.coordinate_sql("s_suppkey", "uni", "Bx"), y=fx.coordinate_sql("s_suppkey", "uni", "By"), seg=list(SEGMENTS))
for _by in ("nation", "segment"):
    register(
        f"pairs_by_{_by}",
        lambda s, d, by=_by: asg.partitioned_pairs(*_keyed(s, d, by), by).select(by, *PAIR),
        orc.recursive_pairs(_C_SQL, _S_SQL, _by) + f"select {_by}, a_id, b_id, d2 from pairs",
    )

# --- least total distance


def few(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """Suppliers and nations: the solvers are cubic."""
    return fx.hashed_view(spark, sf, "supplier", side="A"), fx.hashed_view(spark, sf, "nation", side="B")


_LEAST = orc.all_pairs(fx.hashed_sql("region"), fx.hashed_sql("nation", side="B")) + """, c as (select a_id, b_id, sqrt(d2::double) as c from e)
select round(min(c0.c + c1.c + c2.c + c3.c + c4.c), 4) as total from c c0, c c1, c c2, c c3, c c4
where c0.a_id = 0 and c1.a_id = 1 and c2.a_id = 2 and c3.a_id = 3 and c4.a_id = 4
  and c1.b_id <> c0.b_id and c2.b_id not in (c0.b_id, c1.b_id) and c3.b_id not in (c0.b_id, c1.b_id, c2.b_id) and c4.b_id not in (c0.b_id, c1.b_id, c2.b_id, c3.b_id)"""


def _least_total(solver: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        pairs = baselines.optimal_matching(fx.hashed_view(s, d, "region"), fx.hashed_view(s, d, "nation", side="B"), solver)
        return pairs.agg(F.round(F.sum(F.sqrt(F.col("d2").cast("double"))), 4).alias("total"))

    return run


for _s in ("ssp", "hungarian", "auction"):
    register(f"optimal_{_s}", _least_total(_s), _LEAST)
register("optimal_pairs", lambda s, d: baselines.optimal_matching(*few(s, d)))
register("quality_gap", lambda s, d: quality.gap(asg.exclusive_pairs(*few(s, d)), baselines.optimal_matching(*few(s, d))))

# --- measures

_PAIRS = orc.recursive_pairs(A_UU, B_UU)
register("avg_distance", lambda s, d: quality.avg_distance(asg.exclusive_pairs(*uu(s, d))), _PAIRS + "select count(*) as pairs, sum(d2)::bigint as total_d2, round(avg(sqrt(d2::double)), 6) as avg_distance, round(max(sqrt(d2::double)), 6) as max_distance from pairs")
register("blocking_pairs", lambda s, d: quality.blocking_pairs(*uu(s, d), asg.exclusive_pairs(*uu(s, d))), _PAIRS + "select * from pairs where false")
register(
    "unmatched",
    lambda s, d: quality.unmatched(*uu(s, d), asg.exclusive_pairs(*uu(s, d))),
    _PAIRS + "select 'A' as side, id, 1::bigint as remaining from a where id not in (select a_id from pairs) union all select 'B', id, 1 from b where id not in (select b_id from pairs)",
)
register("cardinality", lambda s, d: quality.cardinality(*capped_both(s, d), asg.capacity_pairs(*capped_both(s, d))), f"with a as ({CAP_A2}), b as ({CAP_B}) select least((select sum(cap) from a), (select sum(cap) from b))::bigint as units, least((select sum(cap) from a), (select sum(cap) from b))::bigint as expected, 0::bigint as over")


@query()
def output_progress(spark: SparkSession, sf: str) -> DataFrame:
    return quality.output_progress(asg.exclusive_pairs(*uu(spark, sf), "stripes", SPREAD))


@query()
def false_hits(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates, false share and distances per round of the loose and the tight bound."""
    out = None
    for bound in ("basic", "tight"):
        run = asg.start(*uu(spark, sf))
        for _ in asg.iter_exclusive_pairs(run.a, run.b, "cells", SPREAD.but(bound=bound), run):
            pass
        part = quality.false_hits(run).withColumn("bound", F.lit(bound))
        out = part if out is None else out.unionByName(part)
    return out


# --- workloads: whole tables, at the published sizes where the tables hold as many points

for _name, _sweep in wl.SWEEPS.items():
    register(_name, lambda s, d, n=_name: wl.measures(s, d, n))
    register(f"{_name}_answers", lambda s, d, n=_name: wl.answers(s, d, n), wl.answers_sql(_name))
register("w6_progress", wl.progress)
for _k, _what in ((10, "request"), (11, "unpark"), (12, "velocity"), (14, "bound")):
    register(f"w{_k}_stream_{_what}", lambda s, d, what=_what: wl.stream_sweep(s, d, what))
register("w13_stream_method", wl.stream_methods)
register("w14_improve_from", lambda s, d: wl.stream_sweep(s, d, "improve_from"))

# --- monitoring


def ticked(spark: SparkSession, sf: str) -> DataFrame:
    e = src.load(spark, sf, "events", ["event_id", "ts", "user_id", "event_type"])
    return e.select("event_id", scalars.tick_of(F.col("ts"), 86400).alias("tick"), F.col("user_id").alias("car_id"), kind_of(F.col("event_type")).alias("kind"))


@query(
    """with e as (select user_id as car_id, count(*) filter (event_type = 'signup') as rq, count(*) filter (event_type = 'purchase') as pk, count(*) filter (event_type = 'error') as lf from events group by user_id)
select car_id, case when rq > 0 then 'requesting' else 'moving' end as state, (pk + lf + greatest(rq - 1, 0))::int as illegal from e"""
)
def fsm_states(spark: SparkSession, sf: str) -> DataFrame:
    """All events as one tick from cars that only move."""
    cars = spark.createDataFrame([], CARS)
    return apply_events(cars, ticked(spark, sf).select("car_id", "kind")).select("car_id", "state", "illegal")


@query()
def phase_one_step(spark: SparkSession, sf: str) -> DataFrame:
    """Cars that hold suppliers' places; the nations' places are freed and improve them."""
    cars, held = uu(spark, sf)
    freed = fx.hashed_view(spark, sf, "nation", side="B").withColumn("id", F.col("id") + 1_000_000_000)
    first = asg.exclusive_pairs(cars, held).select(F.col("a_id").alias("car_id"), F.col("b_id").alias("slot_id"), "d2")
    assigned = first.join(cars.select(F.col("id").alias("car_id"), "x", "y"), "car_id")
    named = held.unionByName(freed).select(F.col("id").alias("slot_id"), "x", "y")
    after, _, _ = phase_one(materialise(assigned, "held"), freed.select(F.col("id").alias("slot_id"), "x", "y"), named)
    return after.select("car_id", "slot_id", "d2")


@query()
def monitor_replay(spark: SparkSession, sf: str) -> DataFrame:
    """All days of the event table; positions are hashes of car and day."""
    e = ticked(spark, sf)
    key = F.concat(F.col("car_id").cast("string"), F.lit(":"), F.col("tick").cast("string"))
    moved = e.withColumns({"x": hashed(key, "uni", "Px"), "y": hashed(key, "uni", "Py")})
    slots = fx.hashed_view(spark, sf, "part", side="B").select(F.col("id").alias("slot_id"), "x", "y")
    return monitor.replay(moved, slots, "cells").select("tick", "requesting", "assigned", "parked", "illegal", "changes")


@query()
def phase_rerun(spark: SparkSession, sf: str) -> DataFrame:
    """Cars worsened by improving in place and by the rejected design, which runs the whole join again. Two market segments ask first."""
    cars, slots = uu(spark, sf)
    slots = slots.select(F.col("id").alias("slot_id"), "x", "y")
    points = cars.select(F.col("id").alias("car_id"), "x", "y")
    early = src.load(spark, sf, "customer").select(F.col("c_custkey").alias("car_id"), F.col("c_mktsegment").isin("BUILDING", "MACHINERY").alias("early"))
    asks = lambda now: early.filter(F.col("early") == now).select("car_id", F.lit("request").alias("kind"))
    state, _ = monitor.step(spark.createDataFrame([], CARS), slots, asks(True), positions=points)
    out = []
    for phase in ("improve", "rerun"):
        after, _ = monitor.step(state, slots, asks(False), phase=phase)
        out.append((phase, monitor.worsened(state, after).count()))
    return spark.createDataFrame(out, "phase string, worsened long")


# --- streams against their batch form


def _stream(spark: SparkSession, sf: str) -> DataFrame:
    folder = scratch_path(spark, "events-in")
    src.load(spark, sf, "events").write.parquet(folder)
    return windows.read_events(spark, folder, 1_000)  # in one batch, so that no file is late to another


def _micros(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.unix_micros(c) for c in ("start", "end") if c in df.columns})


_ASKED = "from events where event_type = 'signup'"
_DAY = 86_400_000_000


def _to_table(stream: DataFrame, mode: str = "complete") -> DataFrame:
    return windows.run_to_table(stream, mode)


def _with_state(stream: DataFrame, mode: str) -> DataFrame:
    """``_to_table`` with state on the executors' disks; the store is read when the query starts."""
    spark, key = stream.sparkSession, "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return _to_table(stream, mode)
    finally:
        spark.conf.set(key, before)


register("stream_tumbling", lambda s, d: _micros(_to_table(windows.demand(_stream(s, d)))), f"select epoch_us(ts) // {_DAY} * {_DAY} as start, epoch_us(ts) // {_DAY} * {_DAY} + {_DAY} as \"end\", count(*) as requests {_ASKED} group by 1, 2")
register(
    "stream_sliding",
    lambda s, d: _micros(_to_table(windows.demand(_stream(s, d), "sliding"))),
    f"select (epoch_us(ts) // {_DAY} - k) * {_DAY} as start, (epoch_us(ts) // {_DAY} - k + 2) * {_DAY} as \"end\", count(*) as requests from events, (values (0), (1)) v(k) where event_type = 'signup' group by 1, 2",
)
register(
    "session_demand",
    lambda s, d: _micros(windows.demand(src.load(s, d, "events"), "session")),
    f"""with e as (select user_id, epoch_us(ts) as t {_ASKED}), m as (select *, case when t - lag(t) over (partition by user_id order by t) < {_DAY} then 0 else 1 end as fresh from e),
g as (select *, sum(fresh) over (partition by user_id order by t rows unbounded preceding) as g from m) select min(t) as start, max(t) + {_DAY} as "end", user_id, count(*) as requests from g group by user_id, g""",
)
register("stream_dedup", lambda s, d: _with_state(windows.dedup(_stream(s, d).union(_stream(s, d))).select("event_id", "user_id"), "append"), "select event_id, user_id from events")
register(
    "stream_static_join",
    lambda s, d: _to_table(windows.requests_with_slots(_stream(s, d), fx.hashed_view(s, d, "part", side="B").select(F.col("id").alias("slot_id"), "x", "y")), "append"),
    f"with b as ({fx.hashed_sql('part', side='B')}) select event_id, user_id, user_id as slot_id, x, y from events join b on id = user_id where event_type = 'signup'",
)
register(
    "stream_stream_join",
    lambda s, d: _to_table(windows.request_to_park(_stream(s, d).filter("event_type = 'signup'"), _stream(s, d).filter("event_type = 'purchase'")), "append"),
    "select r.event_id as request_id, p.event_id as park_id, p.user_id from events r join events p on r.user_id = p.user_id and p.ts >= r.ts and p.ts <= r.ts + interval 2 days where r.event_type = 'signup' and p.event_type = 'purchase'",
)
register("late_counts", lambda s, d: ticked(s, d).withColumn("late", F.col("event_id") % 97 == 0).groupBy((F.col("tick") + F.col("late").cast("long")).alias("tick")).agg(F.count(F.lit(1)).alias("events"), F.count_if("late").alias("late")), "select epoch_us(ts) // 86400000000 + (event_id % 97 = 0)::bigint as tick, count(*) as events, count(*) filter (event_id % 97 = 0) as late from events group by 1")



@query(
    """with e as (select user_id, event_type = 'signup' as asks, row_number() over (partition by user_id order by ts, event_id) as n from events where event_type in ('signup', 'error')),
f as (select *, lag(asks) over (partition by user_id order by n) as before from e)
select user_id, sum(case when coalesce(before, false) = asks then 0 else 1 end)::bigint as legal, sum(case when coalesce(before, false) = asks then 1 else 0 end)::bigint as illegal,
  (sum(case when coalesce(before, false) = asks then 0 else 1 end) % 2)::int as waiting from f group by user_id"""
)
def stream_stateful(spark: SparkSession, sf: str) -> DataFrame:
    """The request machine of each car, kept in the only state store with this operator's state types."""
    return _with_state(windows.car_machine(_stream(spark, sf)), "update").select("user_id", "waiting", "legal", "illegal")


# --- relational operators

_T = src.load
register("scan_parquet", lambda s, d: _T(s, d, "supplier", ["s_suppkey", "s_nationkey"]), "select s_suppkey, s_nationkey from supplier")


@query(f"with p as ({fx.PARTS_NATURAL_SQL}) select id, x, y from p where x between 10000 and 20000 and y between 92000 and 95000")
def scan_pruned_box(spark: SparkSession, sf: str) -> DataFrame:
    path = scratch_path(spark, "clustered")
    src.save_clustered(fx.parts_natural(spark, sf), path, gridding.Grid(0, 0, 4096, 32), 4)
    return src.load_box(spark, path, (10_000, 92_000, 20_000, 95_000)).select("id", "x", "y")


@query("select fmt, n_nationkey, n_name, n_regionkey from nation, (values ('csv'), ('json'), ('orc')) v(fmt)")
def scan_csv_json_orc(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for fmt in ("csv", "json", "orc"):
        path = scratch_path(spark, f"nation-{fmt}")
        src.save(_T(spark, sf, "nation"), path, fmt=fmt)
        part = src.load_text(spark, path, fmt, "n_nationkey int, n_name string, n_regionkey int").withColumn("fmt", F.lit(fmt))
        out = part if out is None else out.unionByName(part)
    return out


@query("select n_regionkey, count(*) as nations from nation group by n_regionkey")
def sink_partitioned(spark: SparkSession, sf: str) -> DataFrame:
    path = scratch_path(spark, "by-region")
    src.save(_T(spark, sf, "nation"), path, by=["n_regionkey"])
    return spark.read.parquet(path).groupBy("n_regionkey").agg(F.count(F.lit(1)).alias("nations"))


for _table in ("customer", "part", "orders"):
    for _p in wl.DISTRIBUTIONS:
        register(f"points_{_table}_{_p}", lambda s, d, t=_table, p=_p: fx.hashed_view(s, d, t, p), fx.hashed_sql(_table, _p))
register("points_columns", fx.parts_natural, fx.PARTS_NATURAL_SQL)
register("points_orders", lambda s, d: order_time(_T(s, d, "orders")), "select o_orderkey as id, date_diff('day', date '1992-01-01', o_orderdate::date) * 5000 as x, round(o_totalprice)::bigint as y, 1 as cap from orders")
register("points_accounts", lambda s, d: account_lines(_T(s, d, "customer"), "c_custkey", "c_acctbal", "c_nationkey"), "select c_custkey as id, round(c_acctbal * 100)::bigint as x, c_nationkey::bigint * 40000 as y, 1 as cap from customer")
register("filter_box", lambda s, d: uu(s, d)[0].filter(geometry.in_box(F.col("x"), F.col("y"), (1 << 20, 1 << 20, 1 << 23, 1 << 23))).select("id"), f"with a as ({A_UU}) select id from a where x between 1048576 and 8388608 and y between 1048576 and 8388608")
register("filter_radius", lambda s, d: uu(s, d)[0].filter(geometry.within(F.col("x"), F.col("y"), 1 << 23, 1 << 23, 1 << 22)).select("id"), f"with a as ({A_UU}) select id from a where (x - 8388608) * (x - 8388608) + (y - 8388608) * (y - 8388608) <= 4194304::bigint * 4194304")
register("project_cells", lambda s, d: gridding.with_cells(uu(s, d)[0], gridding.Grid(-100, -100, 1 << 20, 17)).select("id", "cx", "cy"), f"with a as ({A_UU}) select id, (x + 100) // 1048576 as cx, (y + 100) // 1048576 as cy from a")
register("join_broadcast_hash", lambda s, d: _T(s, d, "supplier").join(F.broadcast(_T(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(_T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name"), "select s_suppkey, n_name, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey")  # 25 and 5 rows by the tables' definition


def _cell_join(hint: str) -> Query:
    grid = gridding.Grid(0, 0, 1 << 22, 4)

    def run(s: SparkSession, d: str) -> DataFrame:
        a, b = (gridding.with_cells(v, grid) for v in uu(s, d))
        return a.join(b.select(F.col("id").alias("b_id"), "cx", "cy").hint(hint), ["cx", "cy"]).select(F.col("id").alias("a_id"), "b_id")

    return run


_CELL_SQL = f"with a as ({A_UU}), b as ({B_UU}) select a.id as a_id, b.id as b_id from a join b on a.x // 4194304 = b.x // 4194304 and a.y // 4194304 = b.y // 4194304"
register("join_sort_merge", _cell_join("merge"), _CELL_SQL)
register("join_shuffle_hash", _cell_join("shuffle_hash"), _CELL_SQL)
register("join_nested_loop", lambda s, d: relational.theta_join(_T(s, d, "region"), _T(s, d, "nation"), F.col("r_regionkey") < F.col("n_regionkey")).select("r_regionkey", "n_nationkey"), "select r_regionkey, n_nationkey from region, nation where r_regionkey < n_regionkey")
register(
    "join_range",
    lambda s, d: relational.range_join(fx.parts_natural(s, d).select(F.col("id").alias("p"), F.col("y").alias("u")), uu(s, d)[0].select(F.col("id").alias("c"), (F.col("x") % 100000).alias("v")), ("u", "v"), 500).select("p", "c"),
    f"with p as ({fx.PARTS_NATURAL_SQL}), a as ({A_UU}) select p.id as p, a.id as c from p, a where abs(p.y - a.x % 100000) <= 500",
)


def _side_events(s: SparkSession, d: str, kind: str, names: tuple[str, str]) -> DataFrame:
    return _T(s, d, "events").filter(F.col("event_type") == kind).select("user_id", F.col("ts").alias(names[0]), F.col("event_id").alias(names[1]))


register("join_interval", lambda s, d: relational.interval_join(_side_events(s, d, "signup", ("s_ts", "s_id")), _side_events(s, d, "purchase", ("p_ts", "p_id")), "user_id", "s_ts", "p_ts", "1 day").select("s_id", "p_id"), "select s.event_id as s_id, p.event_id as p_id from events s join events p using (user_id) where s.event_type = 'signup' and p.event_type = 'purchase' and p.ts between s.ts and s.ts + interval 1 day")
register("join_asof", lambda s, d: relational.asof_join(_side_events(s, d, "purchase", ("ts", "p_id")).select("user_id", "ts"), _side_events(s, d, "view", ("ts", "v_id")), "user_id", "ts", "v_id").select("user_id", F.unix_micros("ts").alias("at"), "v_id"), "select p.user_id, epoch_us(p.ts) as at, v.event_id as v_id from (select * from events where event_type = 'purchase') p asof left join (select * from events where event_type = 'view') v on p.user_id = v.user_id and p.ts >= v.ts")
register("join_semi", lambda s, d: _T(s, d, "customer").join(_T(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "select c_custkey from customer where c_custkey in (select o_custkey from orders)")
register("join_anti", lambda s, d: _T(s, d, "customer").join(_T(s, d, "orders").filter("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_totalprice > 100000)")
register("join_outer", lambda s, d: relational.with_unmatched(*uu(s, d), asg.exclusive_pairs(*uu(s, d))), _PAIRS + "select a.id as a_id, p.b_id, p.d2 from a left join pairs p on a.id = p.a_id union all select null, id, null from b where id not in (select b_id from pairs)")
register("join_self", lambda s, d: related.mutual_nearest(uu(s, d)[1], fx.hashed_view(s, d, "part", side="A")).select(*PAIR), orc.all_pairs(B_UU, fx.hashed_sql("part", side="A")) + "select a_id, b_id, d2 from e qualify row_number() over (partition by a_id order by d2, b_id) = 1 and row_number() over (partition by b_id order by d2, a_id) = 1")


def named_pairs(s: SparkSession, d: str) -> DataFrame:
    """Pairs with the customer's region, nation and segment."""
    c = _T(s, d, "customer").join(F.broadcast(_T(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    c = c.select(F.col("c_custkey").alias("a_id"), F.col("n_regionkey").alias("region"), F.col("n_name").alias("nation"), F.col("c_mktsegment").alias("segment"))
    return asg.exclusive_pairs(*uu(s, d)).join(c, "a_id")


_NAMED = _PAIRS + ", named as (select pairs.*, n_regionkey as region, n_name as nation, c_mktsegment as segment from pairs join customer on a_id = c_custkey join nation on c_nationkey = n_nationkey)\n"
register("agg_hash", lambda s, d: named_pairs(s, d).groupBy("nation").agg(F.count(F.lit(1)).alias("pairs"), F.sum("d2").alias("total_d2"), F.min("d2").alias("least"), F.max("d2").alias("most")), _NAMED + "select nation, count(*) as pairs, sum(d2)::bigint as total_d2, min(d2) as least, max(d2) as most from named group by nation")
register("agg_distinct", lambda s, d: gridding.with_cells(uu(s, d)[0], gridding.Grid(0, 0, 1 << 21, 8)).agg(F.count_distinct("cx", "cy").alias("cells")), f"with a as ({A_UU}) select count(distinct (x // 2097152, y // 2097152)) as cells from a")
register("agg_approx_distinct", lambda s, d: gridding.with_cells(uu(s, d)[0], gridding.Grid(0, 0, 1 << 21, 8)).agg(F.approx_count_distinct(F.struct("cx", "cy")).alias("cells")))
register("agg_min_by", lambda s, d: related.distance_join(*uu(s, d), EPS).groupBy("a_id").agg(F.min_by("b_id", F.struct("d2", "b_id")).alias("b_id"), F.min("d2").alias("d2")), _ALL + f"select a_id, b_id, d2 from e where d2 <= {EPS}::bigint * {EPS} qualify row_number() over (partition by a_id order by d2, b_id) = 1")
register("agg_collect", lambda s, d: related.distance_join(*uu(s, d), EPS).groupBy("a_id").agg(F.transform(scalars.k_list(F.col("d2"), F.col("b_id"), 3), lambda r: r["id"]).alias("nearest")), _ALL + f", k as (select *, row_number() over (partition by a_id order by d2, b_id) as r from e where d2 <= {EPS}::bigint * {EPS}) select a_id, list(b_id order by r) as nearest from k where r <= 3 group by a_id")
register("agg_filter_pivot", lambda s, d: relational.counts_by_type(_T(s, d, "events"), ["signup", "purchase", "error"]), "select user_id, count(*) filter (event_type = 'signup') as signup, count(*) filter (event_type = 'purchase') as purchase, count(*) filter (event_type = 'error') as error from events group by user_id")


@query(_NAMED + "select region, segment, count(*) as pairs, sum(d2)::bigint as total_d2 from named group by grouping sets ((region), (segment), ())")
def agg_grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    return spark.sql("select region, segment, count(*) as pairs, sum(d2) as total_d2 from {p} group by grouping sets ((region), (segment), ())", p=named_pairs(spark, sf))


register("agg_cube", lambda s, d: relational.quality_cube(named_pairs(s, d), ["region", "segment"]), _NAMED + "select region, segment, count(*) as pairs, sum(d2)::bigint as total_d2 from named group by cube (region, segment)")
register("agg_rollup", lambda s, d: named_pairs(s, d).rollup("region", "nation").agg(F.count(F.lit(1)).alias("pairs")), _NAMED + "select region, nation, count(*) as pairs from named group by rollup (region, nation)")
register("agg_percentile", lambda s, d: asg.exclusive_pairs(*uu(s, d)).agg(*[F.round(F.percentile("d2", F.lit(q)), 3).alias(f"p{int(q * 100)}") for q in (0.5, 0.9)]), _PAIRS + "select round(quantile_cont(d2, 0.5), 3) as p50, round(quantile_cont(d2, 0.9), 3) as p90 from pairs")
register("win_rank", lambda s, d: _T(s, d, "orders").select("o_orderkey", F.row_number().over(w := Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")).alias("r"), F.rank().over(w).alias("k"), F.dense_rank().over(w).alias("dk"), F.ntile(4).over(w).alias("q")), "select o_orderkey, row_number() over w::int as r, rank() over w::int as k, dense_rank() over w::int as dk, ntile(4) over w::int as q from orders window w as (partition by o_orderpriority order by o_totalprice, o_orderkey)")
register("win_analytic", lambda s, d: relational.event_gaps(_T(s, d, "events")), "select event_id, user_id, epoch_us(ts) - lag(epoch_us(ts)) over w as since, lead(epoch_us(ts)) over w - epoch_us(ts) as until from events window w as (partition by user_id order by ts, event_id)")
register(
    "win_fill",
    lambda s, d: relational.x_neighbours(*(v.select(F.floor(F.col("y") / (1 << 22)).alias("tile"), "id", "x") for v in uu(s, d))),
    f"with a as ({A_UU}), b as ({B_UU}) select a.id, (select max(b.x) from b where b.y // 4194304 = a.y // 4194304 and b.x <= a.x) as left_x, (select min(b.x) from b where b.y // 4194304 = a.y // 4194304 and b.x >= a.x) as right_x from a",
)
register("win_rows", lambda s, d: asg.exclusive_pairs(*uu(s, d)).select("a_id", F.sum("d2").over(Window.partitionBy(F.col("b_id") % 4).orderBy("d2", "a_id").rowsBetween(Window.unboundedPreceding, 0)).alias("upto")), _PAIRS + "select a_id, sum(d2) over (partition by b_id % 4 order by d2, a_id rows unbounded preceding)::bigint as upto from pairs")
register("win_range", lambda s, d: relational.x_density(fx.parts_natural(s, d).withColumn("k", F.col("y") % 10), "k", 3000), f"with p as ({fx.PARTS_NATURAL_SQL}) select id, count(*) over (partition by y % 10 order by x range between 3000 preceding and 3000 following) as near from p")
register("win_cume", lambda s, d: asg.exclusive_pairs(*uu(s, d)).select("a_id", F.round(F.cume_dist().over(w := Window.partitionBy(F.col("b_id") % 4).orderBy("d2", "a_id")), 6).alias("share"), F.round(F.percent_rank().over(w), 6).alias("place")), _PAIRS + "select a_id, round(cume_dist() over w, 6) as share, round(percent_rank() over w, 6) as place from pairs window w as (partition by b_id % 4 order by d2, a_id)")
register("sort_total", lambda s, d: _T(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy("o_totalprice", "o_orderkey"), "select o_orderkey, o_totalprice from orders order by o_totalprice, o_orderkey")
register("sort_local", lambda s, d: _T(s, d, "orders", ["o_orderkey", "o_custkey"]).repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey"), "select o_orderkey, o_custkey from orders")
register("topk", lambda s, d: _T(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_extendedprice"]).orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber").limit(25), "select l_orderkey, l_linenumber, l_extendedprice from lineitem order by l_extendedprice desc, l_orderkey, l_linenumber limit 25")
register("topk_group", lambda s, d: _T(s, d, "orders").withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).filter("r <= 2").select("o_custkey", "o_orderkey", "r"), "select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey)::int as r from orders qualify r <= 2")
register("set_union", lambda s, d: _T(s, d, "customer").select(F.col("c_nationkey").alias("n")).unionByName(_T(s, d, "supplier").select(F.col("s_nationkey").alias("n"))).distinct(), "select c_nationkey as n from customer union select s_nationkey from supplier")
register("set_intersect", lambda s, d: relational.methods_agree(_method("auto")(s, d), _method("sweep", SPREAD)(s, d)), UU_SQL)
register("set_except", lambda s, d: relational.method_diff(_method("auto")(s, d), _method("cells", SPREAD)(s, d)), _PAIRS + "select a_id, b_id, d2, '' as only_in from pairs where false")
register("set_all", lambda s, d: _T(s, d, "customer").select(F.col("c_nationkey").alias("n")).exceptAll(_T(s, d, "supplier").select(F.col("s_nationkey").alias("n"))), "select c_nationkey as n from customer except all select s_nationkey from supplier")
register("fn_string", lambda s, d: _T(s, d, "supplier").select("s_suppkey", scalars.key_of_name(F.col("s_name")).alias("number"), F.upper(F.substring("s_name", 1, 4)).alias("head"), F.length("s_name").alias("size")), "select s_suppkey, nullif(regexp_extract(s_name, '#0*(\\d+)$', 1), '')::bigint as number, upper(substr(s_name, 1, 4)) as head, length(s_name)::int as size from supplier")
register("fn_date", lambda s, d: _T(s, d, "events").select("event_id", scalars.tick_of(F.col("ts"), 3600).alias("hour"), scalars.days_since(F.col("ts"), "2024-01-01").alias("days")), "select event_id, epoch_us(ts) // 3600000000 as hour, date_diff('day', date '2024-01-01', ts::date)::int as days from events")
register("fn_math", lambda s, d: gridding.with_cells(uu(s, d)[0], gridding.Grid(0, 0, 1 << 12, 1 << 12)).select("id", gridding.morton(F.col("cx"), F.col("cy"), 4).alias("z"), geometry.min_d2_to_rect(F.col("x"), F.col("y"), *[F.lit(v) for v in (1 << 22, 1 << 22, 1 << 23, 1 << 23)]).alias("d2")), "with a as (" + A_UU + "), c as (select id, x, y, x // 4096 as cx, y // 4096 as cy from a) select id, " + " + ".join(f"(((cx >> {k}) & 1) << {2 * k}) + (((cy >> {k}) & 1) << {2 * k + 1})" for k in range(4)) + " as z, (greatest(4194304 - x, x - 8388608, 0) ** 2 + greatest(4194304 - y, y - 8388608, 0) ** 2)::bigint as d2 from c")
register("fn_array", lambda s, d: gridding.with_cells(uu(s, d)[1], gridding.Grid(0, 0, 1 << 22, 4)).select("id", F.explode(gridding.neighbours(F.col("cx"), F.col("cy"))).alias("n")).select("id", "n.nx", "n.ny"), f"with b as ({B_UU}) select id, x // 4194304 + i as nx, y // 4194304 + j as ny from b, (values (-1), (0), (1)) u(i), (values (-1), (0), (1)) v(j)")
register("fn_copies", lambda s, d: capped(s, d)[1].select("id", F.explode(scalars.copies(F.col("cap"))).alias("copy")), f"with b as ({CAP_B}) select id, unnest(generate_series(0, cap - 1))::int as copy from b")
register("fn_map", lambda s, d: _T(s, d, "events").select("event_id", scalars.props_map(F.col("props"))["k"].alias("k"), F.array_join(F.map_keys(scalars.props_map(F.col("props"))), ",").alias("names")), "select event_id, (props::json->>'k')::bigint as k, array_to_string(json_keys(props::json), ',') as names from events")
register("fn_json", lambda s, d: _T(s, d, "events").groupBy(scalars.props_k(F.col("props")).alias("k")).agg(F.count(F.lit(1)).alias("events")), "select (props::json->>'k')::bigint as k, count(*) as events from events group by 1")
register("udf_arrow", lambda s, d: asg.exclusive_pairs(*uu(s, d)).select("a_id", udfs.root_distance("d2").alias("dist")), _PAIRS + "select a_id, round(sqrt(d2::double), 6) as dist from pairs")
register("udaf_arrow", lambda s, d: named_pairs(s, d).groupBy("nation").agg(F.round(udfs.mean_distance("d2"), 4).alias("mean")), _NAMED + "select nation, round(avg(sqrt(d2::double)), 4) as mean from named group by nation")


@query(
    f"with recursive t as (select c_nationkey as tile, a.* from ({A_UU}) a join customer on id = c_custkey), "
    + orc.recursive_pairs("select * from t", f"select s_nationkey as tile, b.* from ({B_UU}) b join supplier on id = s_suppkey", "tile").removeprefix("with recursive ")
    + "select tile::bigint as tile, a_id, b_id, d2 from pairs"
)
def udtf_local_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """The SQL surface: an independent join per nation through a table function."""
    udfs.register(spark)
    a, b = uu(spark, sf)
    c = _T(spark, sf, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").cast("long").alias("tile"))
    s = _T(spark, sf, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_nationkey").cast("long").alias("tile"))
    points = a.join(c, "id").select("tile", F.lit(0).alias("side"), "id", "x", "y").unionByName(b.join(s, "id").select("tile", F.lit(1).alias("side"), "id", "x", "y"))
    points.createOrReplaceTempView("pairjoin_points")
    return spark.sql("select * from exclusive_pairs_local(table(select * from pairjoin_points) partition by tile)")


@query(
    orc.recursive_pairs(
        "select d.doc_id as id, d.n_chars as x, 0 as y, lang from documents d join labels l using (doc_id) where quality = 0",
        "select d.doc_id as id, d.n_chars as x, 0 as y, lang from documents d join labels l using (doc_id) where quality = 1",
        "lang",
    )
    + "select lang, a_id, b_id, d2 from pairs"
)
def matched_groups(spark: SparkSession, sf: str) -> DataFrame:
    """Low-quality documents each with its own good document of nearest length, within a language."""
    d = _T(spark, sf, "documents", ["doc_id", "n_chars", "lang"]).join(_T(spark, sf, "labels"), "doc_id")
    a, b = (df.select(F.col("doc_id").alias("id"), F.col("n_chars").alias("x"), F.lit(0).cast("long").alias("y"), F.lit(1).alias("cap"), "lang") for df in (d.filter("quality = 0"), d.filter("quality = 1")))
    return asg.partitioned_pairs(a, b, "lang").select("lang", *PAIR)
