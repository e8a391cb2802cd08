"""What the second review found, each at a size that failed before."""

import pytest
from brute import greedy, rows

from pairjoin.operators import assignment as asg
from pairjoin.operators import baselines as base
from pairjoin.sources.points import SCHEMA

COLS = ("a_id", "b_id", "d2", "units")


def test_streams_leave_nothing_on_the_driver(spark, tmp_path):
    from pairjoin.streaming import windows

    spark.range(50).selectExpr("id as event_id", "timestamp_seconds(1000000 + id) as ts", "id % 7 as user_id", "'signup' as event_type", "0d as value", "'' as props").write.parquet(f"{tmp_path}/in")
    once = windows.run_to_table(windows.dedup(windows.read_events(spark, f"{tmp_path}/in")).select("event_id"), "append")
    total = windows.run_to_table(windows.read_events(spark, f"{tmp_path}/in").groupBy("user_id").count(), "complete")
    assert once.inputFiles() and total.inputFiles()  # files, not rows of a driver's table
    assert sorted(r[0] for r in once.collect()) == list(range(50)) and sum(r["count"] for r in total.collect()) == 50


def test_optimal_matching_of_few_and_many(spark, monkeypatch):
    few = spark.range(7).selectExpr("id", "id * 31 % 17 as x", "id * 12 % 19 as y", "1 as cap")
    many = spark.range(150).selectExpr("id", "id * 57 % 101 as x", "id * 91 % 103 as y", "1 as cap")
    cost = lambda pairs: sum(r["d2"] ** 0.5 for r in pairs.collect())
    want = cost(base.optimal_matching(few, many))
    monkeypatch.setattr(base, "MOST_OPTIMAL", 20)  # fewer than 7 * 150 squared, so only the near ones are solved
    for solver in ("ssp", "hungarian"):
        for sides in ((few, many), (many, few)):
            got = base.optimal_matching(*sides, solver)
            assert got.count() == 7 and cost(got) == pytest.approx(want)
    big = spark.range(base.MOST_OPTIMAL + 1).selectExpr("id", "id as x", "id as y", "1 as cap")
    with pytest.raises(ValueError):
        base.optimal_matching(big, big)


def _points(spark, seed, n, width, cap):
    import random

    rng = random.Random(seed)
    rows_ = [(i * 3, rng.randrange(width), rng.randrange(width), rng.randint(1, cap)) for i in range(n)]
    return rows_, spark.createDataFrame(rows_, SCHEMA)


@pytest.mark.parametrize("run", [base.greedy_pairs, lambda a, b: base.stable_marriage(a, b, proposer="a"), lambda a, b: base.stable_marriage(a, b, proposer="b")])
def test_baselines_read_products_beyond_a_task_by_layers(spark, monkeypatch, run):
    (a, left), (b, right) = _points(spark, 5, 70, 60, 3), _points(spark, 6, 30, 60, 2)
    monkeypatch.setattr(base, "MOST_PRODUCT", 500)
    monkeypatch.setattr(base, "ONE_TASK_EDGES", 120)
    assert rows(run(left, right), *COLS) == greedy(a, b)
    assert run(left, right.limit(0)).count() == 0


def test_blocking_pairs_without_a_product(spark, monkeypatch):
    from pairjoin.operators import quality

    (a, left), (b, right) = _points(spark, 7, 60, 50, 3), _points(spark, 8, 40, 50, 2)
    monkeypatch.setattr(base, "MOST_PRODUCT", 100)
    right_one = asg.exclusive_pairs(left, right)
    assert quality.blocking_pairs(left, right, right_one).count() == 0
    full = {(i, j): d for i, j, d, _ in greedy(a, b)}
    cut = right_one.filter("(a_id + b_id) % 4 > 0")
    held = rows(cut, *COLS)
    pos = {s: {p[0]: p for p in side} for s, side in (("a", a), ("b", b))}
    spare = {s: {i: p[3] - sum(h[3] for h in held if h[k] == i) for i, p in pos[s].items()} for k, s in enumerate("ab")}
    worst = {s: {i: max([(h[2], h[1 - k]) for h in held if h[k] == i], default=None) for i in pos[s]} for k, s in enumerate("ab")}
    want = []
    for i, p in pos["a"].items():
        for j, q in pos["b"].items():
            d = (p[1] - q[1]) ** 2 + (p[2] - q[2]) ** 2
            wants = [spare[s][u] > 0 or (d, v) < worst[s][u] for s, u, v in (("a", i, j), ("b", j, i))]
            if all(wants) and (i, j) not in {h[:2] for h in held}:
                want.append((i, j, d))
    assert full and want and rows(quality.blocking_pairs(left, right, cut), "a_id", "b_id", "d2") == sorted(want)


@pytest.mark.parametrize("width", [25, 100_000])
def test_chains_over_a_grid_give_the_same_pairs(monkeypatch, width):
    import numpy as np

    from pairjoin.plans import kernels

    rng = np.random.default_rng(width)
    sides = [[rng.permutation(n) * 2, rng.integers(0, width, n), rng.integers(0, width, n), rng.integers(1, 4, n)] for n in (900, 400)]
    sides[1][1][:300] //= 50  # a dense strip
    key = lambda out, a, b: sorted((int(a.ids[i]), int(b.ids[j]), d, u) for i, j, d, u, _ in out)
    want = greedy(*[list(zip(*(v.tolist() for v in s), strict=True)) for s in sides])
    monkeypatch.setattr(kernels, "MOST_SCANNED", 100)
    monkeypatch.setattr(kernels, "MOST_LISTED", 100)
    monkeypatch.setattr(kernels.Anew, "PER_CELL", 2)
    for fresh in (True, False):
        a, b = (kernels.Side.of(*s) for s in sides)
        assert key(kernels.chain(a, b, fresh), a, b) == want
    assert base.MOST_CHAIN >= 2_260_000  # 1,200,000 and 900,000 points with their places at 60 x sf0.1


def test_runs_beside_each_other_count_their_own_work(spark, monkeypatch):
    import threading

    from pairjoin.plans import workloads as wl
    from pairjoin.plans.metrics import counted

    def work(n, out):
        with counted(spark) as cost:
            for _ in range(n):
                spark.range(1000).repartition(3).count()
        out[n] = cost["stages"]

    got, alone = {}, {}
    for n in (1, 6):
        work(n, alone)
    pair = [threading.Thread(target=work, args=(n, got)) for n in (1, 6)]
    [t.start() for t in pair], [t.join() for t in pair]
    assert got == alone

    at_once, most, lock, true = [0], [0], threading.Lock(), wl._one_run

    def seen(*args):
        with lock:
            at_once[0] += 1
            most[0] = max(most[0], at_once[0])
        try:
            return true(*args)
        finally:
            at_once[0] -= 1

    monkeypatch.setattr(wl, "_one_run", seen)
    rows_ = wl.table(spark, wl.size_sweep(spark, "/root/testdata/sf0.001", (300,), ("ring", "hybrid", "chain"))).collect()
    assert [r["method"] for r in rows_] == ["ring", "hybrid", "chain"] and most[0] > 1 and len({r["total_d2"] for r in rows_}) == 1


def test_simulations_start_from_the_tables(spark):
    from pairjoin.plans import workloads as wl

    sf = "/root/testdata/sf0.001"
    got = wl.stream_sweep(spark, sf, "improve_from")
    plan = got._jdf.queryExecution().toString()
    assert "c_custkey" in plan and "p_partkey" in plan
    assert {r["run"] for r in got.collect()} == {"improve_from=freed", "improve_from=freed+empty"}
    moved = spark.createDataFrame([(0, 5, 10, 10), (0, 9, 90, 90), (1, 2, 20, 20)], "side int, id long, x long, y long")
    from pairjoin.streaming.simulator import Parameters, simulations

    ticks = simulations(spark, {"all": Parameters(request=1.0, ticks=2)}, moved).orderBy("tick").collect()
    assert ticks[0]["cars"] == 2 and ticks[0]["slots"] == 1 and ticks[0]["assigned"] == 1 and ticks[0]["requesting"] == 1


def test_few_links_are_contracted_in_one_task(spark, monkeypatch):
    import random

    from pairjoin.plans import components as comp

    rng, written = random.Random(4), []
    true = comp.materialise
    monkeypatch.setattr(comp, "materialise", lambda df, tag: written.append(tag) or true(df, tag))
    pairs = [(rng.randrange(400) * 7, rng.randrange(400) * 7) for _ in range(260)] + [(k, k + 1) for k in range(5000, 5300)] + [(3, None), (9, 9)]
    links = spark.createDataFrame(pairs, "a long, b long")
    one = {tuple(r) for r in comp.components(links).collect()}
    assert len(written) == 2  # the links and their roots, no rounds
    monkeypatch.setattr(comp, "ONE_TASK_LINKS", 0)
    assert one == {tuple(r) for r in comp.components(links).collect()} and len(written) > 4
    assert comp.components(links.limit(0)).count() == 0


def test_written_steps_leave_no_shuffle_files(spark):
    import time

    from pairjoin.plans.scratch import materialise

    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    there = lambda: {n for n in (disk.getAllFiles().apply(i).getName() for i in range(disk.getAllFiles().size())) if n.startswith("shuffle_")}
    before = there()
    out = materialise(spark.range(20_000).selectExpr("id", "id * 7919 % 10007 as k").repartitionByRange(4, "k").sortWithinPartitions("k"), "sorted")
    for _ in range(50):
        if not there() - before:
            break
        time.sleep(0.1)
    assert not there() - before and out.count() == 20_000


def test_lists_name_only_points_that_the_smaller_side_lists(spark):
    (a, left), (b, right) = _points(spark, 9, 3000, 2000, 1), _points(spark, 10, 30, 2000, 4)
    for sides, flipped in (((left, right), False), ((right, left), True)):
        run = asg.start(*sides)
        out = asg.exclusive_pairs(*sides, "kdeep", asg.JoinOptions(tail_rows=0, k=4), run)
        want = greedy(b, a) if flipped else greedy(a, b)
        assert rows(out, *COLS) == want
        # Before, all 3000 looked through the cells of 4 opponents each: 64,242 distances in the first round.
        assert run.rounds[0]["distances"] < 20_000


def test_improving_in_cells_is_the_same_without_looking_at_all_cars(monkeypatch):
    import numpy as np

    from pairjoin.streaming import phase_one as one

    monkeypatch.setattr(one._Gainers, "FEW", 5)
    for seed in range(40):
        rng = np.random.default_rng(seed)
        width, n, m = (40, 100_000)[seed % 2], int(rng.integers(1, 300)), 400
        cx, cy, sx, sy = (rng.integers(-width, width, k) for k in (n, n, m, m))
        slot = rng.permutation(m)[:n]
        away = (cx - sx[slot]) ** 2 + (cy - sy[slot]) ** 2
        freed = np.setdiff1d(np.arange(m), slot)[: int(rng.integers(0, 100))].tolist()
        got = {}
        for bound in ("both", "cells"):
            s, d = slot.copy(), away.copy()
            got[bound] = (one.improve(np.arange(n)[::-1], cx, cy, s, d, np.arange(m), sx, sy, freed, bound), s.tolist(), d.tolist())
        assert got["both"][0][:2] == got["cells"][0][:2] and got["both"][1:] == got["cells"][1:]
    n = 20_000
    cx, cy, sx, sy = (rng.integers(0, 1 << 24, k) for k in (n, n, n + 50, n + 50))
    slot = np.arange(n)
    _, changes, checked = one.improve(np.arange(n), cx, cy, slot, (cx - sx[slot]) ** 2 + (cy - sy[slot]) ** 2, np.arange(n + 50), sx, sy, list(range(n, n + 50)), "cells")
    assert changes > n / 2 and checked < changes * n / 8  # without a bound each search looks at all cars


@pytest.mark.parametrize("width", [0, 1, 7, 500])
def test_range_join_deals_out_crowded_buckets(spark, monkeypatch, width):
    from pairjoin.operators import relational

    monkeypatch.setattr(relational, "BUCKET_ROWS", 20)
    monkeypatch.setattr(relational, "TASK_PAIRS", 1000)
    us, vs = [k * 37 % 90 - 40 for k in range(300)] + [5_000, None], [k * 53 % 110 - 50 for k in range(150)] + [5_400, None]
    left = spark.createDataFrame(list(enumerate(us)), "p long, u long")
    right = spark.createDataFrame(list(enumerate(vs)), "c long, v long")
    got = relational.range_join(left, right, ("u", "v"), width)
    want = sorted((p, u, c, v) for p, u in enumerate(us) for c, v in enumerate(vs) if None not in (u, v) and abs(u - v) <= width)
    assert sorted(map(tuple, got.collect())) == want and got.columns == ["p", "u", "c", "v"]
    assert got.rdd.getNumPartitions() > len(want) / 4000  # a crowded bucket is no single task
    if width == 500:
        sizes = got.rdd.glom().map(len).collect()
        assert max(sizes) < len(want) / 3


def test_sweeps_over_many_points_walk_in_bands(monkeypatch):
    import numpy as np

    from pairjoin.plans import kernels

    rng = np.random.default_rng(12)
    for width in (30, 5_000):
        q, t = (kernels.Side.of(rng.permutation(n), *rng.integers(-width, width, (2, n))) for n in (900, 2500))
        q.y[:50] += 3 * width  # beyond all targets
        order = np.lexsort((t.ids, t.x))[::2][::-1]
        order = order[np.lexsort((t.ids[order], t.x[order]))]
        flat, bands = kernels.Work(), kernels.Work()
        for u, v in zip(kernels.plane_scan(q, t, order, flat), kernels.banded_scan(q, t, order, bands), strict=True):
            assert u.tolist() == v.tolist()
    spots = rng.integers(0, 1 << 20, (2, 300)).repeat(5, 1)  # five copies each
    sides = [(np.arange(4000), *rng.integers(0, 1 << 20, (2, 4000))), (np.arange(1500), *spots)]
    got, looked = [], []
    for most in (10_000, 100):
        monkeypatch.setattr(kernels, "MOST_SCANNED", most)
        work = kernels.Work()
        got.append(kernels.sweep(*(kernels.Side.of(*s) for s in sides), work))
        looked.append(work.distances)
    assert got[0] == got[1] and looked[1] < looked[0] / 2
