"""Connected components of a link table, by alternating large-star and small-star contraction.

Both steps are a minimum per node and an equi-join, so links never leave the executors and no list of a
node's neighbours is built; a node with very many links is a skewed join key, which the adaptive planner splits.
Rounds are written to the shared folder and grow with the logarithm of the longest path.  Links that fit a task (``ONE_TASK_LINKS``)
are contracted in one by the same minima, as there a round of Spark jobs outweighs the work in it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.plans.scratch import materialise

ONE_TASK_LINKS = 200_000


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``id, root`` for every node of ``links(a, b)`` but the roots; root is the smallest node reachable.

    Self-links and links with a null end are ignored; no links give an empty table.
    """
    now = materialise(links.filter("a <> b").select(F.greatest("a", "b").cast("long").alias("u"), F.least("a", "b").cast("long").alias("v")), "links")
    if now.count() <= ONE_TASK_LINKS:
        return materialise(now.coalesce(1).mapInArrow(_contract, "id long, root long"), "roots")
    now = materialise(now.distinct(), "links")
    mark = _mark(now)
    for _ in range(max_rounds):
        now = materialise(_small_star(_large_star(now)), "links")
        before, mark = mark, _mark(now)
        if mark == before:
            return now.select(F.col("u").alias("id"), F.col("v").alias("root"))
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All nodes of the links ``u[i], v[i]``, and the smallest node that each reaches."""
    nodes, back = np.unique(np.concatenate([u, v]), return_inverse=True)
    u, v, root = back[: len(u)], back[len(u) :], np.arange(len(nodes))
    while True:
        x, y = root[u], root[v]
        if (x == y).all():
            return nodes, nodes[root]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    got = [[c.to_numpy() for c in b.columns] for b in batches if b.num_rows]
    if got:
        nodes, roots = least_reachable(*(np.concatenate(c) for c in zip(*got, strict=True)))
        moved = nodes != roots
        yield pa.RecordBatch.from_arrays([pa.array(nodes[moved]), pa.array(roots[moved])], names=["id", "root"])


def _mark(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())


def _large_star(links: DataFrame) -> DataFrame:
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min(F.least("u", "v")).alias("m"))
    return both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m"))
    moved = links.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()
