"""Cross-site boilerplate lines by distinct-site spread.

Every non-blank line, trimmed, is known by a 64-bit hash.  A HyperLogLog sketch per line hash gathers the sites the line
occurs on; sketches merge by aggregation, so a line of any frequency costs each task one sketch.  A line whose
estimate lies well above or below the threshold is decided by it; lines near the threshold get an exact distinct
count.  Lines of at least ``min_sites`` sites are removed from every document, wherever they stand.

Defined cases: null text has no line and stays null; blank lines are neither counted nor removed; a null site is a site of its own;
lines equal after trimming blanks and tabs are one line; repeated rows with one identifier keep their own texts and share the set of removed line
hashes; an empty table gives an empty result; only the named columns are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairjoin.llm.scratch import column, materialise

MIN_SITES = 5
LG_K = 11
NEAR = 0.25  # of the threshold: ten standard errors of a sketch of 2^11 registers


def _trimmed(line: Column) -> Column:
    return F.btrim(line, F.lit(" \t\r"))


def _site(site: Column) -> Column:
    return F.when(site.isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), site.cast("string")))


def lines(docs: DataFrame, id_col: str, text_col: str, site_col: str) -> DataFrame:
    """``id, site, line_hash`` of each non-blank line."""
    each = docs.select(column(id_col).alias("id"), _site(column(site_col)).alias("site"), F.explode(F.split(column(text_col), "\n")).alias("line"))
    each = each.withColumn("line", _trimmed(F.col("line"))).filter("line <> ''")
    return each.select("id", "site", F.xxhash64("line").alias("line_hash"))


def boilerplate(each: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """``line_hash, sites`` of the lines on at least ``min_sites`` sites; ``sites`` is exact near the threshold."""
    spread = each.groupBy("line_hash").agg(F.hll_sketch_agg("site", F.lit(LG_K)).alias("sketch"))
    spread = materialise(spread.select("line_hash", F.hll_sketch_estimate("sketch").alias("sites")).filter(F.col("sites") >= min_sites * (1 - NEAR) - 1), "line-spread")
    sure = spread.filter(F.col("sites") > min_sites * (1 + NEAR) + 1)
    near = spread.filter(F.col("sites") <= min_sites * (1 + NEAR) + 1).select("line_hash")
    exact = each.join(near, "line_hash", "left_semi").groupBy("line_hash").agg(F.count_distinct("site").alias("sites"))
    return sure.unionByName(exact.filter(F.col("sites") >= min_sites))


def line_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", site_col: str = "source", min_sites: int = MIN_SITES) -> DataFrame:
    """``doc_id, n_lines, n_removed, text`` of each row; ``text`` without its boilerplate lines."""
    each = materialise(lines(docs, id_col, text_col, site_col), "lines")
    bad = materialise(boilerplate(each, min_sites).select("line_hash"), "boilerplate")
    gone = each.join(bad, "line_hash").filter("id is not null").select("id", "line_hash").distinct().groupBy("id").agg(F.collect_list("line_hash").alias("gone"))
    rows = docs.select(column(id_col).alias("id"), column(text_col).alias("text")).join(gone, "id", "left")
    parts = F.split("text", "\n")
    removed = F.col("gone").isNotNull()
    stays = lambda line: (_trimmed(line) == "") | ~F.array_contains("gone", F.xxhash64(_trimmed(line)))
    kept = F.when(removed, F.filter(parts, stays))
    full = lambda a: F.size(F.filter(a, lambda line: _trimmed(line) != ""))
    rows = rows.select("id", "text", kept.alias("kept"), F.coalesce(full(parts), F.lit(0)).alias("n_lines"))
    return rows.select(
        F.col("id").alias("doc_id"),
        "n_lines",
        F.when(F.col("kept").isNull(), F.lit(0)).otherwise(F.col("n_lines") - full(F.col("kept"))).alias("n_removed"),
        F.when(F.col("kept").isNull(), F.col("text")).otherwise(F.array_join("kept", "\n")).alias("text"),
    )


ORACLE = f"""with each as (
  select doc_id, coalesce('+' || source, '-') as site, trim(unnest(string_split(text, chr(10))), chr(32) || chr(9) || chr(13)) as line from documents),
bad as (select line from each where line <> '' group by line having count(distinct site) >= {MIN_SITES}),
parts as (select doc_id, text, string_split(text, chr(10)) as a from documents),
marks as (select p.doc_id, p.text, p.a, list_filter(p.a, lambda x: trim(x, chr(32) || chr(9) || chr(13)) = '' or not list_contains(b.l, trim(x, chr(32) || chr(9) || chr(13)))) as k
  from parts p, (select coalesce(list(line), []) as l from bad) b)
select doc_id, coalesce(len(list_filter(a, lambda x: trim(x, chr(32) || chr(9) || chr(13)) <> '')), 0)::int as n_lines,
  coalesce(len(a) - len(k), 0)::int as n_removed, array_to_string(k, chr(10)) as text
from marks"""
