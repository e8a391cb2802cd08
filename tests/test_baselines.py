import itertools
import random

import numpy as np
import pytest
from brute import greedy, rows

from pairjoin.operators import assignment as asg
from pairjoin.operators import baselines as base
from pairjoin.operators import quality, related
from pairjoin.sources.points import SCHEMA

COLS = ("a_id", "b_id", "d2", "units")


def points(seed, n, width, cap=1):
    rng = random.Random(seed)
    return [(i * 2, rng.randrange(width), rng.randrange(width), rng.randint(1, cap)) for i in range(n)]


A, B = points(1, 22, 30, 3), points(2, 17, 30, 2)


@pytest.fixture(scope="module")
def sides(spark):
    return spark.createDataFrame(A, SCHEMA), spark.createDataFrame(B, SCHEMA)


def test_independent_algorithms_agree(sides):
    want = greedy(A, B)
    assert rows(base.greedy_pairs(*sides), *COLS) == want
    for proposer in "ab":
        assert rows(base.stable_marriage(*sides, proposer=proposer), *COLS) == want
    assert rows(base.stable_marriage(*sides, lists="incremental", proposer="b", k=2), *COLS) == want
    for fresh in (True, False):
        assert rows(base.chain_pairs(*sides, fresh=fresh), *COLS) == want


def test_optimal_solvers_agree_and_are_least():
    rng = np.random.default_rng(4)
    for n, m in ((4, 4), (3, 6), (6, 6)):
        cost = np.rint(rng.random((n, m)) * 1000) / 1000
        best = min(sum(cost[i, p[i]] for i in range(n)) for p in itertools.permutations(range(m), n))
        for solve in base.SOLVERS.values():
            mate = solve(cost)
            assert len(set(mate.tolist())) == n and abs(cost[np.arange(n), mate].sum() - best) < 1e-6
    cost = rng.random((60, 80))
    totals = [cost[np.arange(60), s(cost)].sum() for s in base.SOLVERS.values()]
    assert max(totals) - min(totals) < 60 / 1000


def test_optimal_total_is_not_above_ours(sides):
    one = [df.withColumn("cap", df["cap"] * 0 + 1) for df in sides]
    gap = quality.gap(asg.exclusive_pairs(*one), base.optimal_matching(*one)).first()
    assert gap["difference"] >= -1e-9 and gap["ratio"] >= 1 - 1e-9


def test_audits(sides):
    pairs = asg.exclusive_pairs(*sides)
    assert quality.blocking_pairs(*sides, pairs).count() == 0
    cut = pairs.filter("d2 > 1")
    assert quality.blocking_pairs(*sides, cut).count() > 0
    total = quality.cardinality(*sides, pairs).first()
    assert total["units"] == total["expected"] == min(sum(p[3] for p in A), sum(p[3] for p in B)) and total["over"] == 0


def test_related_joins(sides):
    d = {(p[0], q[0]): (p[1] - q[1]) ** 2 + (p[2] - q[2]) ** 2 for p in A for q in B}
    assert rows(related.distance_join(*sides, 7), "a_id", "b_id", "d2") == sorted((*k, v) for k, v in d.items() if v <= 49)
    knn = []
    for p in A:
        near = sorted((d[p[0], q[0]], q[0]) for q in B)[:4]
        knn += [(p[0], j, v, r + 1) for r, (v, j) in enumerate(near)]
    assert rows(related.knn_join(*sides, 4), "a_id", "b_id", "d2", "rank") == sorted(knn)
    top = sorted((v, *k) for k, v in d.items())[:9]
    assert rows(related.closest_pairs(*sides, 9), "d2", "a_id", "b_id") == top


def test_bounds_are_enforced(spark):
    big = spark.range(base.MOST_OPTIMAL + 1).selectExpr("id", "id as x", "id as y", "1 as cap")
    with pytest.raises(ValueError):
        base.optimal_matching(big, big)
    with pytest.raises(ValueError):
        base.all_edges(big, big, most=1000)


def test_no_product_in_the_methods(sides):
    for plan in (related.near_edges(sides[0], sides[1], 5, (0, 0, 30, 30)), related.distance_join(*sides, 5)):
        text = plan._jdf.queryExecution().toString()
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
