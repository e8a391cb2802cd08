import random

import numpy as np
import pytest
from brute import greedy

from pairjoin.sources.tables import load
from pairjoin.streaming import monitor, simulator, windows
from pairjoin.streaming.fsm import CARS, kind_of
from pairjoin.streaming.phase_one import BOUNDS, improve, phase_one


def sequential_step(cars, slots, events):
    """One tick in plain Python. ``cars``: id -> [state, slot, d2, x, y]; ``slots``: id -> (x, y)."""
    freed, illegal = [], 0
    order = {"parked": 0, "left": 1, "request": 2}
    for car, kind in sorted(events, key=lambda e: order[e[1]]):
        c = cars.setdefault(car, ["moving", None, None, 0, 0])
        need, then = {"parked": ("assigned", "parked"), "left": ("parked", "moving"), "request": ("moving", "requesting")}[kind]
        if c[0] != need:
            illegal += 1
            continue
        c[0] = then
        if kind == "left":
            freed.append(c[1])
            c[1] = c[2] = None
    while freed:
        s = freed.pop(0)
        x, y = slots[s]
        gain = sorted(((c[3] - x) ** 2 + (c[4] - y) ** 2, i) for i, c in cars.items() if c[0] == "assigned" and (c[3] - x) ** 2 + (c[4] - y) ** 2 < c[2])
        if gain:
            d, i = gain[0]
            freed.append(cars[i][1])
            cars[i][1], cars[i][2] = s, d
    held = {c[1] for c in cars.values() if c[1] is not None}
    asking = [(i, c[3], c[4], 1) for i, c in cars.items() if c[0] == "requesting"]
    for i, s, d, _ in greedy(asking, [(s, *p, 1) for s, p in slots.items() if s not in held]):
        cars[i][:3] = ["assigned", s, d]
    return illegal


def frame(spark, cars):
    return spark.createDataFrame([(i, *c[:5]) for i, c in cars.items()], CARS)


def test_step_equals_sequential(spark):
    rng = random.Random(3)
    slots = {s: (rng.randrange(300), rng.randrange(300)) for s in range(14)}
    places = {i: (rng.randrange(300), rng.randrange(300)) for i in range(30)}
    cars = {i: ["moving", None, None, *p] for i, p in places.items()}
    slot_df = spark.createDataFrame([(s, *p) for s, p in slots.items()], monitor.SLOTS)
    state = frame(spark, cars)
    for _ in range(4):
        events = [(rng.randrange(30), rng.choice(["request", "request", "parked", "left"])) for _ in range(30)]
        illegal = sequential_step(cars, slots, events)
        state, info = monitor.step(state, slot_df, spark.createDataFrame(events, "car_id long, kind string"))
        got = {r["car_id"]: [r["state"], r["slot_id"], r["d2"]] for r in state.collect()}
        assert got == {i: c[:3] for i, c in cars.items()} and info["illegal"] == illegal


@pytest.mark.parametrize("bound", BOUNDS)
def test_freed_slot_improves_a_chain_of_cars(spark, bound):
    assigned = spark.createDataFrame([(1, 1, 100, 0, 0), (2, 2, 64, 12, 0)], "car_id long, slot_id long, d2 long, x long, y long")
    slots = spark.createDataFrame([(1, 10, 0), (2, 20, 0), (3, 3, 0)], monitor.SLOTS)
    after, empty, changes = phase_one(assigned, slots.filter("slot_id = 3"), slots, bound)
    assert {(r["car_id"], r["slot_id"], r["d2"]) for r in after.collect()} == {(1, 3, 9), (2, 1, 4)}
    assert [r["slot_id"] for r in empty.collect()] == [2] and changes == 2


def test_bounds_prune_but_change_nothing():
    rng = np.random.default_rng(5)
    cx, cy, sx, sy = (rng.integers(0, 1 << 20, n) for n in (60, 60, 90, 90))
    slot, ids = np.arange(60), np.arange(60)
    d2 = (cx - sx[:60]) ** 2 + (cy - sy[:60]) ** 2
    out, checked = [], []
    for bound in BOUNDS:
        s, d = slot.copy(), d2.copy()
        empty, changes, seen = improve(ids, cx, cy, s, d, np.arange(90), sx, sy, list(range(60, 90)), bound, side=1 << 14)
        out.append((s.tolist(), sorted(empty), changes))
        checked.append(seen)
    assert all(o == out[0] for o in out) and checked[-1] < checked[0]


def test_an_assigned_car_is_never_worsened_but_a_rerun_would(spark):
    cars = frame(spark, {1: ["assigned", 1, 16, 0, 0], 2: ["requesting", None, None, 3, 0]})
    slots = spark.createDataFrame([(1, 4, 0), (2, 50, 0)], monitor.SLOTS)
    events = spark.createDataFrame([], "car_id long, kind string")
    kept, _ = monitor.step(cars, slots, events)
    assert {(r["car_id"], r["slot_id"]) for r in kept.collect()} == {(1, 1), (2, 2)}
    assert monitor.worsened(cars, kept).count() == 0
    again, _ = monitor.step(cars, slots, events, phase="rerun")
    assert monitor.worsened(cars, again).count() == 1


def test_stream_equals_batches_and_restarts(spark, sf_dir, tmp_path):
    events = load(spark, sf_dir, "events").orderBy("ts").limit(120)
    half = [events.filter("event_id < 60"), events.filter("event_id >= 60")]
    slots = spark.createDataFrame([(i, i * 400_000, i * 250_000) for i in range(6)], monitor.SLOTS)
    source, out, mark = (f"file://{tmp_path}/{n}" for n in ("in", "out", "mark"))
    for part in half:  # the second run starts from the checkpoint
        part.coalesce(1).write.mode("append").parquet(source)
        stream = windows.read_events(spark, source)
        stream = stream.select("ts", stream["user_id"].alias("car_id"), kind_of(stream["event_type"]).alias("kind"))
        monitor.start_monitor(stream, slots, out, checkpoint=mark).awaitTermination()
    ticks = monitor.list_ticks(spark, out)
    assert len(ticks) == len(set(t for _, t in ticks)) >= 2 and {b for b, _ in ticks} == {0, 1}
    last = spark.read.parquet(f"{out}/tick={ticks[-1][0]:09d}-{ticks[-1][1]:012d}")
    held = [r["slot_id"] for r in last.filter("slot_id is not null").collect()]
    assert last.count() == events.select("user_id").distinct().count() and len(held) == len(set(held))


def test_simulation_repeats_and_methods_agree():
    base = simulator.Parameters(cars=120, slots=40, ticks=15)
    keys = ("requesting", "assigned", "parked", "changes")
    runs = [[{k: r[k] for k in keys} for r in simulator.simulate(simulator.Parameters(**{**base.__dict__, "method": m, "bound": b}))] for m, b in (("one_task", "both"), ("one_task", "both"), ("sweep", "none"))]
    assert runs[0] == runs[1] == runs[2]


def test_more_requests_mean_more_work():
    few, many = (simulator.simulate(simulator.Parameters(request=q)) for q in (0.005, 0.08))
    assert sum(r["requesting"] for r in few) < sum(r["requesting"] for r in many)


def test_a_lot_refuses_methods_it_does_not_run():
    import numpy as np
    import pytest

    from pairjoin.streaming.monitor import Lot

    none = np.zeros(0, np.int64)
    for method in ("ring", "stripes", "hybrid"):
        with pytest.raises(ValueError, match=method):
            Lot(none, none, none, method=method)


@pytest.mark.parametrize("bound", ["gamma", "levels", "both"])
def test_rounds_over_frames_equal_one_slot_after_another(spark, bound):
    rng = np.random.default_rng(11)
    cx, cy, sx, sy = (rng.integers(0, 1 << 20, n) for n in (40, 40, 60, 60))
    slot = np.arange(40)
    d2 = (cx - sx[:40]) ** 2 + (cy - sy[:40]) ** 2
    cars = spark.createDataFrame([(i, i, int(d2[i]), int(cx[i]), int(cy[i])) for i in range(40)], "car_id long, slot_id long, d2 long, x long, y long")
    slots = spark.createDataFrame([(i, int(sx[i]), int(sy[i])) for i in range(60)], monitor.SLOTS)
    empty, changes, _ = improve(np.arange(40), cx, cy, slot, d2, np.arange(60), sx, sy, list(range(40, 60)), "none")
    after, left, n = phase_one(cars, slots.filter("slot_id >= 40"), slots, bound)
    assert {(r["car_id"], r["slot_id"], r["d2"]) for r in after.collect()} == {(i, int(slot[i]), int(d2[i])) for i in range(40)}
    assert {r["slot_id"] for r in left.collect()} == set(empty) and changes > 0 and n > 0


def test_products_are_refused_beyond_a_bound(spark, monkeypatch):
    from pairjoin.streaming import phase_one as one

    monkeypatch.setattr(one, "MOST_PRODUCT", 1)
    assigned = spark.createDataFrame([(1, 1, 100, 0, 0), (2, 2, 64, 12, 0)], "car_id long, slot_id long, d2 long, x long, y long")
    slots = spark.createDataFrame([(1, 10, 0), (2, 20, 0), (3, 3, 0)], monitor.SLOTS)
    with pytest.raises(ValueError, match="bound"):
        phase_one(assigned, slots.filter("slot_id = 3"), slots, "none")


def test_an_empty_slot_that_came_nearer_improves_a_car_if_asked_to(spark):
    cars = frame(spark, {1: ["assigned", 1, 100, 0, 0]})
    slots = spark.createDataFrame([(1, 10, 0), (2, 3, 0)], monitor.SLOTS)
    none = spark.createDataFrame([], "car_id long, kind string")
    for source, slot in (("freed", 1), ("freed+empty", 2)):
        after, info = monitor.step(cars, slots, none, improve_from=source)
        assert [r["slot_id"] for r in after.collect()] == [slot] and info["changes"] == slot - 1
    with pytest.raises(ValueError, match="improve_from"):
        monitor.step(cars, slots, none, improve_from="all")


def test_phase_two_gives_one_answer_by_every_method(spark):
    from pairjoin.plans import workloads

    rows = workloads.stream_methods(spark, "/root/testdata/sf0.001", ticks=2).collect()
    assert {r["method"] for r in rows} == {"ring", "stripes", "hybrid"}
    assert len({(r["requesting"], r["assigned"], r["parked"], r["changes"], r["assigned_d2"]) for r in rows}) == 1 and rows[0]["assigned"] > 0
