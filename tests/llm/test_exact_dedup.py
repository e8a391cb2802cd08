import hashlib

from pairjoin.llm import exact_dedup

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(rows, keep):
    groups = {}
    for r in rows:
        groups.setdefault((r[1] or "").translate(LOW), []).append(r[0])
    out = []
    for t, ids in groups.items():
        real = [i for i in ids if i is not None]
        best = keep(real) if real else None
        out += [(i, best, len(ids), i == best, hashlib.sha256(t.encode()).hexdigest()) for i in ids]
    return sorted(out, key=str)


ROWS = [(1, "A b"), (2, "a B"), (3, "a b "), (4, ""), (5, None), (6, "É"), (7, "é"), (8, "long " * 30_000), (9, "LONG " * 30_000), (2, "a b"), (None, "a b"), (None, "lonely")] + [(100 + i, "hot") for i in range(400)]


def test_groups_equal_brute_force(make_docs):
    for keep, pick in (("largest", max), ("smallest", min)):
        got = exact_dedup.exact_groups(make_docs(ROWS), keep=keep).select("doc_id", "keep_id", "group_size", "kept", "text_sha256").collect()
        assert sorted(map(tuple, got), key=str) == brute(ROWS, pick)


def test_deduplicate_keeps_rows_and_columns(make_docs):
    docs = make_docs(ROWS)
    kept = exact_dedup.deduplicate(docs, keep="smallest")
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {1, 3, 4, 6, 7, 8, 100, None}


def test_empty_table(make_docs):
    assert exact_dedup.exact_groups(make_docs([(1, "x")]).limit(0)).count() == 0
