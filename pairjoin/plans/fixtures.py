"""Point sets of the workloads, as views of the given tables, with the SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.sources.points import account_lines, hash_points, part_natural
from pairjoin.sources.tables import load

_KEYS = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey"}


def hashed_view(spark: SparkSession, sf: str, table: str, dist: str = "uni", side: str = "A", cap=None) -> DataFrame:
    key = _KEYS[table]
    df = load(spark, sf, table, [key])
    return hash_points(df, key, dist, side, None if cap is None else cap(F.col(key)))


def _hex(key: str, salt: str, group: int, digits: int) -> str:
    return f"('0x' || substr(md5({key} || ':{salt}'), {1 + group * digits}, {digits}))::bigint"


def coordinate_sql(key: str, dist: str, salt: str) -> str:
    if dist == "uni":
        return _hex(key, salt, 0, 6)
    if dist == "zipf":
        u = f"({_hex(key, salt, 0, 6)} >> 12)"
        return f"(({u} * {u} * {u} * {u} * {u}) >> 36)"
    total = " + ".join(_hex(key, (salt + half).replace("'", "''"), g, 3) for half in ("", "'") for g in range(6))
    return f"(({total}) - 24576) * 1024 + 8388608"


def hashed_sql(table: str, dist: str = "uni", side: str = "A", cap: str = "1") -> str:
    key = _KEYS[table]
    return f"select {key} as id, {coordinate_sql(key, dist, side + 'x')} as x, {coordinate_sql(key, dist, side + 'y')} as y, {cap} as cap from {table}"


def parts_natural(spark: SparkSession, sf: str) -> DataFrame:
    return part_natural(load(spark, sf, "part", ["p_partkey", "p_size", "p_retailprice"]))


PARTS_NATURAL_SQL = "select p_partkey as id, p_size::bigint * 1000 as x, round(p_retailprice * 100)::bigint as y, 1 as cap from part"


def balances(spark: SparkSession, sf: str, table: str) -> DataFrame:
    """Accounts of customers or suppliers by balance, on one line per nation."""
    head = table[0]
    return account_lines(load(spark, sf, table), f"{head}_{table[:4]}key", f"{head}_acctbal", f"{head}_nationkey")


def balances_sql(table: str) -> str:
    head = table[0]
    return f"select {head}_{table[:4]}key as id, round({head}_acctbal * 100)::bigint as x, {head}_nationkey::bigint * 40000 as y, 1 as cap from {table}"


def available(spark: SparkSession, sf: str, total: int) -> int:
    """``total``, or the number of orders if there are fewer."""
    return min(total, load(spark, sf, "orders", ["o_orderkey"]).count())


def order_halves(spark: SparkSession, sf: str, total: int, dist_a: str = "uni", dist_b: str = "uni", ratio: float = 1.0) -> tuple[DataFrame, DataFrame]:
    """``total`` points from orders: even keys are A, odd keys B, |A| = ratio |B|."""
    n_b = int(total / (1 + ratio))
    n_a = total - n_b
    df = load(spark, sf, "orders", ["o_orderkey"])
    a = hash_points(df.filter((F.col("o_orderkey") % 2 == 0) & (F.col("o_orderkey") < 2 * n_a)), "o_orderkey", dist_a, "A")
    b = hash_points(df.filter((F.col("o_orderkey") % 2 == 1) & (F.col("o_orderkey") < 2 * n_b)), "o_orderkey", dist_b, "B")
    return a, b
