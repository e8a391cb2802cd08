"""What the third review found, each at a size that failed before."""

from pairjoin.plans import workloads as wl


def test_distributions_are_swept_by_every_method_whatever_the_size(spark, monkeypatch):
    import duckdb

    sf = "/root/testdata/sf0.001"
    monkeypatch.setattr(wl, "MOST_CHAIN_ANEW", 100)  # below the table's orders, as 60,000 are beyond the true one
    names = [(run, method) for run, _, method, _ in wl.distribution_sweep(spark, sf)]
    assert len(names) == 45 and len({run for run, method in names if method == "chain"}) == 9
    duckdb.sql(f"create or replace view orders as select * from '{sf}/orders.parquet'")
    assert sorted(duckdb.sql(wl.answers_sql("w3_distributions")).project("run, method").fetchall()) == sorted(names)
    one = wl.table(spark, wl.distribution_sweep(spark, sf, pairs=(("uni", "gau"),), methods=("chain", "grid_chain"))).collect()
    assert [r["method"] for r in one] == ["chain", "grid_chain"] and len({r["total_d2"] for r in one}) == 1


def test_a_slot_that_improves_very_many_cars_asks_one_of_them(spark, monkeypatch):
    import random

    from pairjoin.streaming import phase_one as one

    rng = random.Random(3)
    place = [(rng.randrange(1000), rng.randrange(1000)) for _ in range(340)]
    slots = spark.createDataFrame([(k, *p) for k, p in enumerate(place)], "slot_id long, x long, y long")
    held = [(1000 + k, k, rng.randrange(1000), rng.randrange(1000)) for k in range(300)]
    cars = spark.createDataFrame([(c, k, (x - place[k][0]) ** 2 + (y - place[k][1]) ** 2, x, y) for c, k, x, y in held], "car_id long, slot_id long, d2 long, x long, y long")
    offered, materialise = [], one.materialise

    def seen(df, tag):
        out = materialise(df, tag)
        if tag == "offers":
            offered.append(out.count())
        return out

    def outcome(most):
        monkeypatch.setattr(one, "ONE_TASK", most)
        after, empty, changes = one.phase_one(cars, slots.filter("slot_id >= 300"), slots, "both")
        return sorted(map(tuple, after.select("car_id", "slot_id", "d2", "x", "y").collect())), sorted(r[0] for r in empty.collect()), changes

    monkeypatch.setattr(one, "materialise", seen)
    by_rounds = outcome(0)
    assert len(offered) > 3 and max(offered) <= 40  # freed slots, not the thousands of pairs that gain
    assert outcome(1000) == by_rounds and len(by_rounds[0]) == 300 and len(by_rounds[1]) == 40 and by_rounds[2] > 100


def test_ticks_are_hashed_once_for_all_methods(spark, monkeypatch):
    tags, materialise = [], wl.materialise
    monkeypatch.setattr(wl, "materialise", lambda df, tag: tags.append(tag) or materialise(df, tag))
    rows = wl.stream_methods(spark, "/root/testdata/sf0.001", 2, ("ring", "hybrid")).collect()
    assert tags.count("tick") == 2 and tags.count("slots") == 1
    assert len({tuple(r)[1:6] for r in rows}) == 1 and [r["method"] for r in rows] == ["ring", "hybrid"]
