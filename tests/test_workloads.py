"""The workloads reproduce what is reported: equal results, and how each measure moves."""

import pytest

from pairjoin.plans import workloads as wl
from pairjoin.plans.options import JoinOptions
from pairjoin.streaming.simulator import Parameters

SF = "/root/testdata/sf0.01"


def test_methods_give_one_answer_and_costs_are_counted(spark):
    rows = wl.table(spark, wl.size_sweep(spark, SF, (1_500,), ("ring", "stripes", "hybrid", "chain", "grid_chain"))).collect()
    assert {r["pairs"] for r in rows} == {750} and len({r["total_d2"] for r in rows}) == 1
    assert all(r["cpu_s"] > 0 and r["shuffle_mb"] > 0 and r["distances_share"] > 0 and r["peak_mb"] > 0 and r["rows_skew"] >= 1 for r in rows)
    share = {r["method"]: r["distances_share"] for r in rows}
    assert share["ring"] < 0.5 and share["hybrid"] < 0.5 and share["chain"] > share["grid_chain"]


def test_registered_parameters_run_the_methods_own_rounds(spark):
    """At the registered options of the smallest and the largest grid, methods and grids differ in rounds and distances."""
    runs = wl.cells_sweep(spark, SF, 3_000, (4, 64), ("ring", "stripes", "hybrid"))
    rows = wl.table(spark, runs).collect()
    assert len({r["total_d2"] for r in rows}) == 1 and min(r["rounds"] for r in rows) > 1
    assert len({(r["rounds"], r["distances_share"]) for r in rows}) == len(rows)


def test_the_switch_moves_the_hybrid(spark):
    rows = {r["run"]: r for r in wl.table(spark, wl.omega_sweep(spark, SF, 3_000, (0.3,))).collect()}
    assert len({r["total_d2"] for r in rows.values()}) == 1
    assert len({(r["rounds"], r["distances_share"]) for r in rows.values()}) >= 2


def test_tight_bounds_have_fewer_false_hits(spark):
    from pairjoin.plans.fixtures import order_halves

    a, b = order_halves(spark, SF, 3_000)
    share = {bound: wl.measured(spark, bound, a, b, "cells", JoinOptions(tail_rows=0, cells_per_axis=8, bound=bound)) for bound in ("basic", "tight")}
    assert share["tight"][8] <= share["basic"][8] and share["tight"][5] == share["basic"][5]


def test_the_last_pairs_take_most_rounds(spark):
    rows = wl.progress(spark, SF, 4_000).collect()
    assert rows[-1]["share"] == pytest.approx(1.0) and rows[0]["share"] > 0.5


def test_assignment_is_close_to_the_optimum(spark):
    rows = {(r["run"], r["method"]): r["avg_distance"] for r in wl.table(spark, wl.optimal_comparison(spark, SF, methods=("hybrid", "optimal"))).collect()}
    for run in ("uni,uni", "gau,gau", "uni,zipf"):
        assert 1 - 1e-9 <= rows[run, "hybrid"] / rows[run, "optimal"] < 1.6


def test_bounded_search_checks_fewer_cars(spark):
    base = Parameters(cars=900, slots=300, request=0.08, unpark=0.08, ticks=40)
    checked = {r["bound"]: r["checked"] for r in wl.stream_sweep(spark, SF, "bound", base).collect()}
    assert checked["both"] <= checked["gamma"] < checked["none"] and checked["both"] <= checked["levels"] < checked["none"]


def test_more_requests_wait_longer(spark):
    rows = {r["request"]: r["requesting"] for r in wl.stream_sweep(spark, SF, "request", Parameters()).collect()}
    assert rows[0.005] < rows[0.02] < rows[0.08]


def test_empty_slots_can_improve_cars_too(spark):
    rows = {r["improve_from"]: r for r in wl.stream_sweep(spark, SF, "improve_from", Parameters(cars=400, slots=200, request=0.05)).collect()}
    assert rows["freed+empty"]["checked"] > rows["freed"]["checked"]
