import random

from pyspark.sql import functions as F

from pairjoin.llm import mixing


def targets(words):
    """Iterative resharing by weight until no target is above three times its source."""
    total, weight = sum(words), [(5, 2, 1)[i % 3] for i in range(len(words))]
    out, free, left = [0.0] * len(words), set(range(len(words))), float(total)
    while True:
        share = sum(weight[i] for i in free)
        for i in free:
            out[i] = left * weight[i] / share
        over = [i for i in free if out[i] > 3 * words[i]]
        if not over:
            return out
        for i in over:
            out[i] = 3.0 * words[i]
            left -= out[i]
            free.discard(i)


def rows(seed=3):
    rng = random.Random(seed)
    sizes = {"a": 30, "b": 400, "z": 900, None: 200}
    out, n = [], 0
    for source, count in sizes.items():
        for _ in range(count):
            out.append((n, " ".join(["w"] * rng.randint(0, 80)), source))
            n += 1
    return out + [(n, None, "z"), (n + 1, "x y", "z"), (n + 1, "x y", "z")]


def test_targets_and_totals(make_docs):
    data = rows()
    got = mixing.mix(make_docs(data)).collect()
    assert len(got) == len(data)
    words = [sum(len((t or "").split()) for _, t, s in data if s == k) for k in ("a", "b", "z", None)]
    for k, w, t in zip(("a", "b", "z", None), words, targets(words), strict=True):
        own = [r for r in got if r["source"] == k]
        assert {r["source_size"] for r in own} == {w}
        assert abs(own[0]["target"] - t) < 1e-6
        assert abs(sum(r["taken"] for r in own) - t) <= max(0.01 * t, 80)
    assert all(r["taken"] <= 3 * r["size"] and (r["size"] == 0 or r["taken"] % r["size"] == 0) for r in got)


def test_reruns_and_layouts_agree(make_docs):
    docs = make_docs(rows())
    one = sorted((r["doc_id"], r["taken"]) for r in mixing.mix(docs).collect())
    assert one == sorted((r["doc_id"], r["taken"]) for r in mixing.mix(docs.repartition(7)).collect())


def test_documents_are_repeated_as_decided(make_docs):
    docs = make_docs(rows())
    want = {r["doc_id"]: r["copies"] for r in mixing.mix(docs).filter("size > 0 and copies > 0").collect()}
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns
    got = {r["doc_id"]: r["n"] for r in mixed.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    repeated = rows()[-1][0]  # the identifier with two rows
    assert got.pop(repeated, 0) == 2 * want.pop(repeated, 0)
    assert got == want


def test_inclusion_odds_follow_the_words(make_docs):
    """Over many seeds a document is sampled as often as its words over the source's scale; those above the scale always."""
    data = [(i, "w " * (1 + i % 9 if i % 50 != 1 else 60), "s" if i % 4 else "t") for i in range(1200)] + [(2000 + i, "w " * 900, "u") for i in range(8)]
    docs = make_docs(data, extra=False)
    sizes = mixing._sizes(docs, "doc_id", "text", "source", 0)
    targets = mixing.source_targets(sizes.select(mixing._KEY, "source", "size"))
    plan = {r["source"]: r for r in mixing.inclusion_scales(sizes, targets).collect()}
    for name, r in plan.items():  # the scale is the one at which expected words are the rest of the target
        own = [len(t.split()) for _, t, s in data if s == name]
        assert abs(sum(w * min(1.0, w / r["scale"]) for w in own) - r["rest"]) < 1e-6 * max(1.0, r["rest"])
    seeds, taken, want = 16, {}, {}
    for seed in range(seeds):
        for r in mixing.mix(docs, seed=seed, passes=1).filter("size > 0").collect():
            p = plan[r["source"]]
            key = (r["source"], r["size"])
            taken.setdefault(key, []).append(r["copies"] - p["copies"])
            want[key] = min(1.0, r["size"] / p["scale"])
    assert any(w == 1.0 for w in want.values()) and len({round(w, 6) for w in want.values()}) > 4
    for key, hits in taken.items():
        share = sum(hits) / len(hits)
        if want[key] == 1.0:
            assert share == 1.0
        else:  # five standard errors, and what cutting at a number of words shifts
            assert abs(share - want[key]) <= 5 * (want[key] * (1 - want[key]) / len(hits)) ** 0.5 + 0.03


def test_finer_bins_give_the_same(make_docs):
    docs = make_docs(rows())
    assert mixing._depth(10, 4096) == 1 and mixing._depth(1500, 1) == 2 and mixing._depth(10**10, 4096) == 3
    one = sorted((r["doc_id"], r["taken"]) for r in mixing.mix(docs).collect())
    assert one == sorted((r["doc_id"], r["taken"]) for r in mixing.mix(docs, bin_rows=1).collect())


def test_very_long_texts_and_column_names(make_docs):
    docs = make_docs([(i, "w " * (50_000 if i == 7 else 20), "a") for i in range(400)] + [(1000 + i, "w " * 30, "b") for i in range(900)]).withColumnRenamed("id", "odd.name")
    got = mixing.mix(docs).groupBy("source", "target").agg(F.sum("taken").alias("t")).collect()
    assert all(abs(r["t"] - r["target"]) <= max(0.01 * r["target"], 60) for r in got)
    assert mixing.mixed_documents(docs).columns == docs.columns


def test_empty_and_blank(make_docs):
    assert mixing.mix(make_docs([(1, "x")]).limit(0)).count() == 0
    blank = mixing.mix(make_docs([(1, None), (2, " ")])).collect()
    assert [(r["size"], r["target"], r["taken"]) for r in blank] == [(0, 0.0, 0)] * 2
