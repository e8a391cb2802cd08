import random

import pytest
from brute import greedy, rows

from pairjoin.operators import assignment as asg
from pairjoin.plans.options import JoinOptions
from pairjoin.sources.points import SCHEMA

COLS = ("a_id", "b_id", "d2", "units")


def points(seed, n, width, cap=1):
    rng = random.Random(seed)
    return [(i * 3 + 1, rng.randrange(width) - width // 3, rng.randrange(width) - width // 3, rng.randint(1, cap)) for i in range(n)]


CASES = {
    "ties": (points(1, 40, 6), points(2, 30, 6)),
    "wide": (points(3, 25, 1 << 20), points(4, 45, 1 << 20)),
    "caps": (points(5, 20, 40, 3), points(6, 15, 40, 4)),
}
SMALL = JoinOptions(tail_rows=0, cells_per_axis=4, k=2)
RUNS = [
    ("auto", JoinOptions()),
    ("sweep", SMALL),
    ("sweep", SMALL.but(refine=False, axis="y")),
    ("cells", SMALL),
    ("cells", SMALL.but(bound="basic")),
    ("stripes", SMALL),
    ("stripes", SMALL.but(border="stripe")),
    ("ring", SMALL),
    ("kdeep", SMALL),
    ("hybrid", SMALL),
    ("hybrid", SMALL.but(switch="yield")),
    ("ring", SMALL.but(growth="geometric")),
    ("sweep", SMALL.but(x_prune=False)),
    ("cells", SMALL.but(tile_rows=6)),
    ("stripes", SMALL.but(tile_rows=6)),
    ("stripes", SMALL.but(tile_rows=6, border="stripe")),
]


@pytest.mark.parametrize("method,opts", RUNS, ids=lambda v: v if isinstance(v, str) else "")
@pytest.mark.parametrize("case", CASES)
def test_methods_equal_greedy(spark, case, method, opts):
    a, b = CASES[case]
    got = asg.exclusive_pairs(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA), method, opts)
    assert rows(got, *COLS) == greedy(a, b)


def test_replicated_copies(spark):
    a, b = CASES["caps"]
    got = asg.capacity_pairs(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA), "replicate")
    assert rows(got, *COLS) == greedy(a, b)


@pytest.mark.parametrize(
    "a,b,expected",
    [
        ([(1, 0, 0, 1), (2, 3, 0, 1)], [(1, 2, 0, 1), (2, 10, 0, 1)], [(1, 2, 100, 1), (2, 1, 1, 1)]),
        ([(1, 0, 0, 1), (2, 2, 0, 1)], [(1, 1, 0, 1), (2, 1, 1, 1)], [(1, 1, 1, 1), (2, 2, 2, 1)]),
        ([(i, 5, 5, 1) for i in (1, 2, 3)], [(i, 5, 5, 1) for i in (1, 2)], [(1, 1, 0, 1), (2, 2, 0, 1)]),
        ([(1, 0, 0, 2), (2, 5, 0, 1)], [(1, 1, 0, 2), (2, 20, 0, 3)], [(1, 1, 1, 2), (2, 2, 225, 1)]),
    ],
    ids=["steal", "tie", "same", "capacity"],
)
def test_worked_examples(spark, a, b, expected):
    got = asg.exclusive_pairs(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA))
    assert rows(got, *COLS) == expected


def test_empty_side_keeps_schema(spark):
    a = spark.createDataFrame(CASES["ties"][0], SCHEMA)
    got = asg.exclusive_pairs(a, a.limit(0))
    assert got.columns == ["a_id", "b_id", "d2", "units", "round", "stage"] and got.count() == 0


def test_alternating_line_needs_one_round_per_pair(spark):
    from pairjoin.plans import kernels

    n, at, a, b = 6, 0, [], []
    for i in range(n):
        a.append((i, at, 0))
        at += 2 * i + 1
        b.append((i, at, 0))
        at += 2 * i + 2
    sides = [kernels.Side.of(*zip(*s, strict=True)) for s in (a, b)]
    work = kernels.Work()
    found = kernels.sweep(*sides, work)
    assert [f[:2] for f in found] == [(i, i) for i in range(n)]


def test_tight_bound_confirms_where_basic_cannot(spark):
    a, b = [(1, 0, 0, 1), (2, 10, 0, 1)], [(1, 4, 0, 1), (2, 6, 0, 1)]
    da, db = spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA)
    grid = asg.Grid(-15, -10, 20, 2)
    held = {}
    for bound in ("loose", "tight"):
        run = asg.start(da, db)
        tiles = [asg._bounded(x, y, grid, "cells", bound) for x, y in ((run.a, run.b), (run.b, run.a))]
        held[bound] = asg._tiles(run, *tiles, "cells", SMALL).count()
    assert held == {"loose": 0, "tight": 2}


def test_bad_points_are_refused(spark):
    good = spark.createDataFrame([(1, 0, 0, 1)], SCHEMA)
    for bad in ([(1, None, 0, 1)], [(1, 0, 0, 0)], [(1, 1 << 30, 0, 1)]):
        with pytest.raises(ValueError):
            asg.exclusive_pairs(good, spark.createDataFrame(bad, SCHEMA))


@pytest.mark.parametrize("method", ["ring", "kdeep", "hybrid"])
def test_edges_beyond_a_task_are_chosen_in_rounds(spark, monkeypatch, method):
    monkeypatch.setattr(asg, "ONE_TASK_EDGES", 20)
    monkeypatch.setattr(asg, "EDGES_A_ROW", 1)
    monkeypatch.setattr(asg, "INNER_ROUNDS", 2)
    a, b = CASES["caps"]
    got = asg.exclusive_pairs(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA), method, SMALL.but(tile_rows=10))
    assert rows(got, *COLS) == greedy(a, b)


@pytest.mark.parametrize("layout", ["cells", "stripes"])
def test_no_tile_is_too_full(spark, layout):
    """A third of all points in a corner: tiles are halved until they hold 40 points, and bounds stay below every outside distance."""
    rng = random.Random(3)
    a = [(i, rng.randrange(1000) if i % 3 else rng.randrange(12), rng.randrange(1000) if i % 3 else rng.randrange(12), 1) for i in range(300)]
    b = [(i, rng.randrange(1000) if i % 3 else rng.randrange(12), rng.randrange(1000) if i % 3 else rng.randrange(12), 1) for i in range(300)]
    run = asg.start(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA))
    grid = asg.Grid.over(run.extent, 2)
    sides = asg._split([asg._bounded(x, y, grid, layout, "tight") for x, y in ((run.a, run.b), (run.b, run.a))], grid, layout, 40)
    got = [{r["id"]: r for r in df.collect()} for df in sides]
    sizes = {}
    for side in got:
        assert len(side) == 300
        for r in side.values():
            sizes[r["tile"]] = sizes.get(r["tile"], 0) + 1
    assert max(sizes.values()) <= 40
    for mine, other in (got, got[::-1]):
        for r in mine.values():
            outside = [(r["x"] - o["x"]) ** 2 + (r["y"] - o["y"]) ** 2 for o in other.values() if o["tile"] != r["tile"]]
            assert min(outside) >= r["bound"]


def test_large_keys_get_a_join_of_their_own(spark):
    a, b = CASES["wide"]
    schema = f"{SCHEMA}, k string"
    sides = [spark.createDataFrame([(*r, ("x", "y", None)[i % 3] if i > 8 else "x") for i, r in enumerate(p)], schema) for p in (a, b)]
    one, two = (rows(asg.partitioned_pairs(*sides, "k", JoinOptions(tile_rows=n)).na.fill("?"), "k", *COLS) for n in (1_000, 12))
    assert one == two and len(one) > 10


def test_every_round_counts_its_distances(spark):
    a, b = CASES["wide"]
    for method in ("ring", "kdeep", "cells", "stripes", "hybrid"):
        run = asg.start(spark.createDataFrame(a, SCHEMA), spark.createDataFrame(b, SCHEMA))
        for _ in asg.iter_exclusive_pairs(run.a, run.b, method, SMALL, run):
            pass
        assert all(r["distances"] >= r["pairs"] for r in run.rounds), method


@pytest.mark.parametrize("patience", [1, 20, 10_000])
def test_finish_changes_kernels_without_changing_pairs(monkeypatch, patience):
    import numpy as np

    from pairjoin.plans import kernels

    monkeypatch.setattr(kernels, "PATIENCE", patience)
    rng = np.random.default_rng(4)
    for case in range(12):
        n_a, n_b = rng.integers(1, 80, 2)
        width = (6, 50, 100_000)[case % 3]
        a = [(i * 2, int(rng.integers(width)), int(rng.integers(width)), int(rng.integers(1, 4))) for i in range(n_a)]
        b = [(i * 3, int(rng.integers(width) ** 2 // width), int(rng.integers(width)), int(rng.integers(1, 3))) for i in range(n_b)]
        sides = [kernels.Side.of(*zip(*s, strict=True)) for s in (a, b)]
        found = kernels.finish(*sides, k=4)
        assert sorted((a[i][0], b[j][0], d, u) for i, j, d, u, _ in found) == greedy(a, b)
