from pairjoin.llm import line_dedup


def test_lines_of_many_sites_go(make_docs):
    rows = [(i, f"own line {i}\nCookie notice\n\n  spread \t", f"site{i}") for i in range(8)]
    rows += [(20 + i, f"Near the bound\nown {i}", f"site{i}") for i in range(5)] + [(30 + i, f"Below\nown {i}", f"site{i}") for i in range(4)]
    rows += [(40, "same site\nx", "one"), (41, "same site\ny", "one"), (42, None, "one"), (43, "", None), (44, "spread", None)]
    got = {r["doc_id"]: (r["n_lines"], r["n_removed"], r["text"]) for r in line_dedup.line_report(make_docs(rows), min_sites=5).collect()}
    assert got[0] == (3, 2, "own line 0\n")
    assert got[20] == (2, 1, "own 0") and got[30] == (2, 0, "Below\nown 0") and got[40] == (2, 0, "same site\nx")
    assert got[42] == (0, 0, None) and got[43] == (0, 0, "") and got[44] == (1, 1, "")


def test_large_spread_is_decided_by_sketch(make_docs):
    rows = [(i, "everywhere", f"site{i}") for i in range(300)]
    each = line_dedup.lines(make_docs(rows), "doc_id", "text", "source")
    found = line_dedup.boilerplate(each, 5).collect()
    assert len(found) == 1 and abs(found[0]["sites"] - 300) < 30


def test_empty_table(make_docs):
    assert line_dedup.line_report(make_docs([(1, "x")]).limit(0)).count() == 0
