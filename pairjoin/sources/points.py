"""Point views over tables: the one schema every method takes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LIMIT = 1 << 25
SCHEMA = "id long, x long, y long, cap int"


def _hex(key: Column, salt: str, group: int, digits: int) -> Column:
    digest = F.md5(F.concat(key.cast("string"), F.lit(f":{salt}")))
    return F.conv(F.substring(digest, 1 + group * digits, digits), 16, 10).cast("long")


def hashed(key: Column, dist: str, salt: str) -> Column:
    """A coordinate in about 0 .. 2^24 from a key: ``uni``, ``gau`` (sum of twelve uniforms) or ``zipf`` (u^5)."""
    if dist == "uni":
        return _hex(key, salt, 0, 6)
    if dist == "gau":
        total = sum((_hex(key, salt + half, g, 3) for half in ("", "'") for g in range(6)), F.lit(0).cast("long"))
        return (total - 24576) * 1024 + F.lit(1 << 23)
    if dist == "zipf":
        u = F.shiftright(_hex(key, salt, 0, 6), 12)
        return F.shiftright(u * u * u * u * u, 36)
    raise ValueError(f"no distribution {dist!r}")


def hash_points(df: DataFrame, key: str, dist: str = "uni", side: str = "A", cap: Column | None = None) -> DataFrame:
    k = F.col(key)
    return points_from(df, k, hashed(k, dist, f"{side}x"), hashed(k, dist, f"{side}y"), cap)


def points_from(df: DataFrame, key: Column, x: Column, y: Column, cap: Column | None = None) -> DataFrame:
    return df.select(key.cast("long").alias("id"), x.cast("long").alias("x"), y.cast("long").alias("y"), (F.lit(1) if cap is None else cap).cast("int").alias("cap"))


def array_points(df: DataFrame, key: str, array: str, i: int, j: int, scale: int = 1_000_000) -> DataFrame:
    """Two elements (from 0) of an array column, scaled and rounded."""
    at = lambda k: F.round(F.element_at(array, k + 1).cast("double") * scale)
    return points_from(df, F.col(key), at(i), at(j))


def part_natural(part: DataFrame) -> DataFrame:
    return points_from(part, F.col("p_partkey"), F.col("p_size") * 1000, F.round(F.col("p_retailprice") * 100))


def order_time(orders: DataFrame) -> DataFrame:
    days = F.datediff("o_orderdate", F.lit("1992-01-01").cast("date"))
    return points_from(orders, F.col("o_orderkey"), days.cast("long") * 5000, F.round("o_totalprice"))


def account_lines(df: DataFrame, key: str, balance: str, nation: str) -> DataFrame:
    """Balances on one horizontal line per nation."""
    return points_from(df, F.col(key), F.round(F.col(balance) * 100), F.col(nation).cast("long") * 40_000)


@dataclass(frozen=True)
class Summary:
    """Rows, units and extent (None if empty) of a point view."""

    rows: int
    units: int
    extent: tuple[int, int, int, int] | None


def _checks() -> list[Column]:
    bad = F.col("id").isNull() | F.col("x").isNull() | F.col("y").isNull() | F.col("cap").isNull() | (F.col("cap") < 1) | (F.abs("x") > LIMIT) | (F.abs("y") > LIMIT)
    return [F.count(F.lit(1)).alias("n"), F.count_if(bad).alias("bad"), F.sum("cap").alias("units"), F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1")]


def summaries(*sides: tuple[DataFrame, str]) -> list[Summary]:
    """Check point views, all in one job."""
    both = None
    for k, (df, name) in enumerate(sides):
        missing = {"id", "x", "y", "cap"} - set(df.columns)
        if missing:
            raise ValueError(f"{name} lacks {sorted(missing)}")
        part = df.agg(*_checks()).withColumn("side", F.lit(k))
        both = part if both is None else both.unionByName(part)
    out = []
    for r, (_, name) in zip(sorted(both.collect(), key=lambda r: r["side"]), sides, strict=True):
        if r["bad"]:
            raise ValueError(f"{name} has {r['bad']} rows with a null, a capacity below 1 or a coordinate beyond {LIMIT}")
        out.append(Summary(r["n"], int(r["units"] or 0), (r["x0"], r["y0"], r["x1"], r["y1"]) if r["n"] else None))
    return out


def validate(df: DataFrame, name: str) -> tuple[int, tuple[int, int, int, int] | None]:
    """Check one point view; its row count and extent."""
    (own,) = summaries((df, name))
    return own.rows, own.extent
