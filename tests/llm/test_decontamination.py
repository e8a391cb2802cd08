import random

import numpy as np

from pairjoin.llm import decontamination as dec

rng = random.Random(8)
VOCAB = [f"{a}{b}{c}" for a in "bdfgk" for b in ("a", "e", "io") for c in ("nt", "st", "r", "mm", "l", "p")]
COMMON = ["the", "of", "and", "to", "is"]


def sentence(n):
    return [rng.choice(COMMON) if rng.random() < 0.3 else rng.choice(VOCAB) + rng.choice(VOCAB) for _ in range(n)]


def world(spark, make_docs):
    items = [(i, " ".join(sentence(rng.randint(16, 60)))) for i in range(30)] + [(90, None), (91, " ")]
    docs, truth = [], set()
    for d in range(300):
        w = sentence(rng.randint(5, 400))
        if d % 5 == 0:
            item = rng.choice(items[:30])
            own = item[1].upper().split()
            if d % 10 == 0:  # a paraphrase: some words changed or dropped, not in the last quarter
                own = [x for k, x in enumerate(own) if k % 6 or k >= len(own) * 3 // 4]
            at = rng.randint(0, len(w))
            w = w[:at] + own + w[at:]
            truth.add((d, item[0]))
        docs.append((d, ", ".join(w)))
    docs += [(500, None), (501, ""), (None, items[0][1]), (0, docs[0][1])]
    return make_docs(docs), spark.createDataFrame(items, "item_id long, text string"), truth


def test_planted_items_are_found_and_nothing_else(spark, make_docs):
    docs, items, truth = world(spark, make_docs)
    got = {(r["doc_id"], r["item_id"]) for r in dec.contaminated(docs, items).collect()}
    assert got == truth | {(None, 0)}
    clean = dec.clean_documents(docs, items)
    assert clean.columns == docs.columns
    assert {r["doc_id"] for r in clean.select("doc_id").collect()} == {*range(300), 500, 501} - {d for d, _ in truth}


def test_candidates_hold_nine_tenths_of_brute_force(spark, make_docs):
    """Recall of the latent search against comparing every document with every item."""
    docs, items, _ = world(spark, make_docs)
    known = {r["item_id"]: dec._hashes([r["text"]])[0] for r in items.filter("trim(text) <> ''").collect()}
    exact = set()
    for r in docs.filter("doc_id is not null").collect():
        w = dec._hashes([r["text"]])[0]
        for i, own in known.items():
            for a in range(0, max(1, len(w)), 8):
                if dec.common_words(own, w[a : a + len(own) + 8]) >= dec.STRICT * len(own):
                    exact.add((r["doc_id"], i))
                    break
    got = {(r["doc_id"], r["item_id"]) for r in dec.contaminated(docs, items).collect()}
    assert len(exact & got) >= 0.9 * len(exact) > 0


def test_empty_sides(spark, make_docs):
    docs, items, _ = world(spark, make_docs)
    assert dec.contaminated(docs.limit(0), items).count() == 0
    assert dec.contaminated(docs, items.limit(0)).count() == 0


def test_blocks_of_items_give_the_same(spark, make_docs, monkeypatch):
    docs, items, truth = world(spark, make_docs)
    monkeypatch.setattr(dec, "BLOCK_ITEMS", 12)
    got = {(r["doc_id"], r["item_id"]) for r in dec.contaminated(docs, items).collect()}
    assert got >= truth


def test_longest_common_subsequence():
    r = np.random.default_rng(1)
    for _ in range(200):
        a, b = (r.integers(0, 5, r.integers(1, 20)).astype(np.uint64) for _ in range(2))
        t = np.zeros((len(a) + 1, len(b) + 1), int)
        for i, j in np.ndindex(len(a), len(b)):
            t[i + 1, j + 1] = t[i, j] + 1 if a[i] == b[j] else max(t[i, j + 1], t[i + 1, j])
        assert dec.common_words(a, b) == t[-1, -1]


def test_paraphrases_among_other_weighing_words_are_candidates(spark, make_docs):
    """Three fifths of an item's words and its answer, mixed with the words of two other items: confirmed, so it has to be a candidate."""
    items = [[f"w{i}x{k}" for k in range(50)] for i in range(30)]
    rows, truth = [], set()
    for d in range(10):
        own = items[d]
        kept = [w for k, w in enumerate(own) if k >= 37 or k % 2 == 0]  # 32 of 50, the last quarter whole
        others = items[10 + d] + items[20 + d][:35]
        text = [w for _, w in sorted([(k / len(part), w) for part in (kept, others) for k, w in enumerate(part)], key=lambda x: x[0])]
        rows.append((d, " ".join(["plain"] * 80 + text + ["plain"] * 80)))
        truth.add((d, d))
    rows += [(1000 + k, "plain text") for k in range(1500)]  # or the words of a few documents would weigh nothing
    benchmark = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    got = {(x["doc_id"], x["item_id"]) for x in dec.contaminated(make_docs(rows), benchmark).collect()}
    assert truth <= got


def test_all_documents_shape_the_latent_space(spark, monkeypatch):
    items = dec.read_items([(i, f"a{i} b{i} c{i}", None) for i in range(100)])
    texts = spark.range(6000).selectExpr("id", "concat('a', id % 100, ' b', id * 7 % 100, ' plain') as text").repartition(5)
    summed, seen = dec._summed, []

    def counted(docs, terms, basis):
        out = summed(docs, terms, basis)
        seen.append((docs.count(), terms, basis, out.copy()))
        return out

    monkeypatch.setattr(dec, "_summed", counted)
    dec.fit(texts, items, rank=8)
    ((n, terms, start, reach),) = seen
    assert n == 6000
    place = {int(h): k for k, h in enumerate(terms)}
    a = np.zeros((6000, len(terms)))
    for i in range(6000):
        for h in dec._hashes([f"a{i % 100} b{i * 7 % 100} plain"])[0].tolist():
            if h in place:
                a[i, place[h]] += 1
    assert np.allclose(reach, a.T @ (a @ start))


def test_singular_vectors_are_those_of_the_matrix():
    rng = np.random.default_rng(3)
    q, _ = np.linalg.qr(rng.standard_normal((300, 300)))
    values = 1.0 / np.arange(1, 301) ** 2
    gram = (q * values) @ q.T
    start = rng.standard_normal((300, 40))
    got = dec.singular_vectors(start, gram @ start)[:, :10]
    assert np.allclose(got.T @ got, np.eye(10), atol=1e-8)
    assert np.trace(got.T @ gram @ got) > 0.99 * values[:10].sum()
    flat = dec.singular_vectors(start[:, :5], np.outer(q[:, 0], q[:, 0]) @ start[:, :5])  # of rank one
    assert np.abs(flat[:, 0] @ q[:, 0]) > 1 - 1e-6


def test_items_of_three_and_a_thousand_words(spark, make_docs):
    r = random.Random(17)
    pool = [f"v{k}" for k in range(3000)]
    items = [" ".join(r.sample(pool, n)) for n in (1, 2, 3, 3, 5, 7, 700, 1000, 1000, 1500)]
    rows = [(d, " ".join(r.choices(pool, k=200) + items[d].upper().split() + r.choices(pool, k=200))) for d in range(len(items))]
    rows += [(100 + k, "plain text") for k in range(1500)]
    benchmark = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = {(x["doc_id"], x["item_id"]) for x in dec.contaminated(make_docs(rows), benchmark).collect()}
    assert {(d, d) for d in range(len(items))} <= got


def test_every_item_has_windows_of_about_twice_its_words():
    scales = dec.scales_for(5000)
    for n in range(1, 5000):
        width = next(w for w, s in scales if w - s >= n)
        assert width <= max(2 * n + 2, dec.LEAST_WINDOW)
