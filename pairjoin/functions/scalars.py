"""String, date, array, map and JSON helpers for feeding and reading the joins."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def key_of_name(name: Column) -> Column:
    """The number in names like ``Supplier#000000012``; null if there is none."""
    digits = F.regexp_extract(name, r"#0*(\d+)$", 1)
    return F.when(digits != "", digits.cast("long"))


def tick_of(ts: Column, seconds: int) -> Column:
    return F.floor(F.unix_seconds(ts) / seconds).cast("long")


def days_since(date: Column, origin: str) -> Column:
    return F.datediff(date, F.lit(origin).cast("date"))


def props_k(props: Column) -> Column:
    """The field ``k`` of a JSON object, typed."""
    return F.from_json(props, "k bigint")["k"]


def props_map(props: Column) -> Column:
    return F.from_json(props, "map<string,bigint>")


def copies(cap: Column) -> Column:
    """Copy numbers 0 .. cap - 1."""
    return F.when(cap >= 1, F.sequence(F.lit(0), cap - 1))


def k_list(d2: Column, other: Column, k: int) -> Column:
    """Aggregate: the ``k`` nearest as an array of (d2, id)."""
    return F.slice(F.array_sort(F.collect_list(F.struct(d2.alias("d2"), other.alias("id")))), 1, k)
