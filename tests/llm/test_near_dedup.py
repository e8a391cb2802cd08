import random
import re

import numpy as np

from pairjoin.llm import near_dedup, words
from pairjoin.plans.components import components

TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingle_set(text):
    w = TOKEN.findall((text or "").translate(LOW))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute(rows):
    sets = [(i, shingle_set(t)) for i, t in rows]
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for n, (i, s) in enumerate(sets):
        for j, t in sets[:n]:
            if s and t and 100 * len(s & t) >= 75 * len(s | t):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return sorted((i, len(s), find(i), find(i) == i) for i, s in sets)


def family(rng, base, n, edits):
    out = []
    for _ in range(n):
        w = base[:]
        for _ in range(rng.randint(0, edits)):
            w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def test_components_equal_brute_force(make_docs):
    rng = random.Random(4)
    texts = []
    for f in range(6):
        texts += family(rng, [f"w{rng.randrange(400)}" for _ in range(rng.choice([8, 60, 150]))], 40, 6)
    rows = list(enumerate(texts)) + [(900, None), (901, "  \n"), (902, "One two"), (903, "one TWO"), (904, "one two three four five"), (905, "x" * 50_000), (906, texts[0]), (0, texts[0])]
    got = near_dedup.near_groups(make_docs(rows)).select("doc_id", "n_shingles", "component_id", "kept").collect()
    assert sorted(map(tuple, got)) == brute(rows)


def test_repeated_rows_keep_links_that_no_star_has(make_docs):
    """Every band of the pair has a lesser, dissimilar member, and a third of the repeated row's shingles are rare."""
    often, rare = [f"f{k}" for k in range(74)], [f"r{k}" for k in range(24)]
    own = lambda name, n: [f"{name}x{k}" for k in range(n)]
    rows = [(i, " ".join(often + own(f"b{i}", 10) + rare + own(f"c{i}", 10))) for i in range(60)]
    rows += [(100 + i, " ".join(own(f"d{i}", 30) + often + own(f"e{i}", 30))) for i in range(20)]
    rows += [(500, " ".join(often + own("g", 6) + rare))] * 2 + [(501, " ".join(often + own("h", 6) + rare))]
    got = near_dedup.near_groups(make_docs(rows)).select("doc_id", "n_shingles", "component_id", "kept").collect()
    assert sorted(map(tuple, got)) == brute(rows)
    assert {r["component_id"] for r in got if r["doc_id"] == 501} == {500}


def test_one_document_of_each_group_stays(make_docs):
    docs = make_docs([(5, "a b c d e f"), (3, "A B c d e f"), (9, "other words in this one here"), (None, "null id")])
    kept = near_dedup.deduplicate(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {3, 9, None}


def test_empty_table(make_docs):
    assert near_dedup.near_groups(make_docs([(1, "x")]).limit(0)).count() == 0


def test_signature_agreement_estimates_similarity():
    rng = np.random.default_rng(1)
    pool = rng.integers(0, 2**63, 3000).astype(np.uint64)
    table, close = near_dedup.ring_table(), []
    for _ in range(40):
        picked = rng.permutation(pool)[:400]
        both = np.concatenate([picked[:300], picked[100:400]])
        sig = near_dedup.signatures(both, np.array([0, 300, 600]), table)
        close.append((sig[0] == sig[1]).mean())
    assert abs(np.mean(close) - 0.5) < 0.02  # 200 shared of 400


def test_shifted_windows_are_the_second_permutation():
    table = near_dedup.ring_table()
    assert len(np.unique(table[: near_dedup.RING])) == near_dedup.RING
    sig = near_dedup.signatures(np.array([77], np.uint64), np.array([0, 1]), table)
    at = near_dedup.slots(np.array([77], np.uint64))[0]
    assert sig[0].tolist() == [table[(at + k) % near_dedup.RING] for k in range(near_dedup.COORDS)]


def test_word_classes_ignore_spacing_and_case():
    import pyarrow as pa

    column = pa.array(["A  b\tc", "a b c", "a b", "", None])
    hashes = [h for p in words.pieces(column, words.white_space_words()) for h in near_dedup.class_hashes(p)[0].tolist()]
    assert hashes[0] == hashes[1] != hashes[2] and hashes[3] == hashes[4]


def test_components_of_a_long_path(spark):
    n = 60
    links = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(200, 201), (7, 7)], "a long, b long")
    got = {r["id"]: r["root"] for r in components(links).collect()}
    assert got == {**{i: 0 for i in range(1, n + 1)}, 201: 200}
