"""Joins over two point sets that are not exclusive: by distance, by rank, by mutual choice."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.functions.geometry import d2
from pairjoin.functions.gridding import Grid, border_gap, neighbours, with_cells
from pairjoin.plans.scratch import materialise, observed
from pairjoin.sources.points import summaries, validate

Extent = tuple[int, int, int, int]


def joint_extent(*extents: Extent | None) -> Extent | None:
    real = [e for e in extents if e]
    if not real:
        return None
    return (min(e[0] for e in real), min(e[1] for e in real), max(e[2] for e in real), max(e[3] for e in real))


def near_edges(a: DataFrame, b: DataFrame, radius: int, extent: Extent, above: int = -1, keep: tuple[str, ...] = (), seen: Observation | None = None) -> DataFrame:
    """``a_id, b_id, d2`` of pairs with ``above`` < d2 <= radius^2, by an equi-join of cells of that side.

    The first argument is copied to its nine neighbour cells, so give the smaller one first; ``keep`` columns come along as a_*, b_*.
    ``seen`` gets the number of distances evaluated.
    """
    grid = Grid.with_side(extent, radius)
    spread = with_cells(a, grid).withColumn("n", F.explode(neighbours(F.col("cx"), F.col("cy"))))
    left = spread.select(F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy"), *[F.col(c).alias(f"a_{c}") for c in ("id", "x", "y", *keep)])
    right = with_cells(b, grid).select("cx", "cy", *[F.col(c).alias(f"b_{c}") for c in ("id", "x", "y", *keep)])
    pairs = left.join(right, ["cx", "cy"]).withColumn("d2", d2(F.col("a_x"), F.col("a_y"), F.col("b_x"), F.col("b_y")))
    if seen:
        pairs = pairs.observe(seen, F.count(F.lit(1)).alias("distances"))
    pairs = pairs.filter((F.col("d2") <= radius * radius) & (F.col("d2") > above))
    return pairs.select("a_id", "b_id", "d2", *[f"{s}_{c}" for s in "ab" for c in keep])


def pairs_within(own: DataFrame, others: DataFrame, reach_d2: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """``a_id, b_id, d2`` of pairs with d2 <= the ``reach_d2`` of the point of ``own`` (a), which differs by point.

    A point is looked up in the nine cells around it at the level whose cells are as large as its reach; ``keep`` columns come along as a_*, b_*.
    """
    level = F.greatest(F.lit(0), F.ceil(F.log2(F.sqrt(F.col(reach_d2).cast("double")) + 1))).cast("int")
    at = lambda c: F.floor(F.col(c) / F.pow(F.lit(2.0), F.col("level"))).cast("long")
    named = lambda s: [F.col(c).alias(f"{s}_{c}") for c in dict.fromkeys(("id", "x", "y", *keep))]
    left = own.filter(F.col(reach_d2).isNotNull()).withColumns({"level": level, "reach": F.col(reach_d2)})
    left = left.withColumn("n", F.explode(neighbours(at("x"), at("y")))).select("level", F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy"), "reach", *named("a"))
    used = [r[0] for r in own.filter(F.col(reach_d2).isNotNull()).select(level.alias("l")).distinct().collect()]  # under 32 levels
    right = others.withColumn("level", F.explode(F.array(*[F.lit(v) for v in used]) if used else F.array().cast("array<int>")))
    right = right.select("level", at("x").alias("cx"), at("y").alias("cy"), *named("b"))
    pairs = left.join(right, ["level", "cx", "cy"]).withColumn("d2", d2(F.col("a_x"), F.col("a_y"), F.col("b_x"), F.col("b_y")))
    return pairs.filter(F.col("d2") <= F.col("reach")).select("a_id", "b_id", "d2", *[f"{s}_{c}" for s in "ab" for c in keep])


def near_pairs_bound(a: DataFrame, b: DataFrame, radius: int, extent: Extent) -> int:
    """How many distances ``near_edges`` would evaluate, from counts by cell."""
    grid = Grid.with_side(extent, radius)
    counts = [with_cells(df, grid).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias(n)) for df, n in ((a, "n_a"), (b, "n_b"))]
    around = counts[0].select(F.explode(neighbours(F.col("cx"), F.col("cy"))).alias("c"), "n_a").groupBy(F.col("c.nx").alias("cx"), F.col("c.ny").alias("cy")).agg(F.sum("n_a").alias("n_a"))
    return int(around.join(counts[1], ["cx", "cy"]).agg(F.sum(F.col("n_a").cast("double") * F.col("n_b"))).first()[0] or 0)


def distance_join(a: DataFrame, b: DataFrame, eps: int) -> DataFrame:
    """All pairs at most ``eps`` apart."""
    extent = joint_extent(validate(a, "A")[1], validate(b, "B")[1]) or (0, 0, 0, 0)
    return near_edges(a, b, eps, extent)


def _swept_pairs(eps: int):
    """Pairs of one cell at most ``eps`` apart, from x-sorted opponents; only those within ``eps`` in x are looked at."""

    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        (ai, ax, ay), (bi, bx, by) = ([t[c].to_numpy() for c in ("id", "x", "y")] for t in (left, right))
        order = np.argsort(bx, kind="stable")
        bi, bx, by = bi[order], bx[order], by[order]
        lo, hi = np.searchsorted(bx, ax - eps), np.searchsorted(bx, ax + eps, "right")
        out: list[list[np.ndarray]] = [[], [], []]
        done, most = 0, 1_000_000
        while done < len(ai):
            upto = max(done + 1, done + int(np.searchsorted(np.cumsum(hi[done:] - lo[done:]), most)))
            n = hi[done:upto] - lo[done:upto]
            i = np.repeat(np.arange(done, min(upto, len(ai))), n)
            j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + lo[i]
            away = (ax[i] - bx[j]) ** 2 + (ay[i] - by[j]) ** 2
            near = away <= eps * eps
            for column, v in zip(out, (ai[i[near]], bi[j[near]], away[near]), strict=True):
                column.append(v)
            done = upto
        return pa.Table.from_arrays([pa.array(np.concatenate(v) if v else np.zeros(0, np.int64), pa.int64()) for v in out], names=["a_id", "b_id", "d2"])

    return kernel


def distance_join_in_cells(a: DataFrame, b: DataFrame, eps: int) -> DataFrame:
    """The same pairs as ``distance_join``, each cell's two groups in one kernel: for many more pairs in a cell than are near each other."""
    extent = joint_extent(*[x.extent for x in summaries((a, "A"), (b, "B"))]) or (0, 0, 0, 0)
    grid = Grid.with_side(extent, eps)
    spread = with_cells(a, grid).select("id", "x", "y", F.explode(neighbours(F.col("cx"), F.col("cy"))).alias("n"))
    left = spread.select(F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy"), "id", "x", "y").groupBy("cx", "cy")
    right = with_cells(b, grid).select("cx", "cy", "id", "x", "y").groupBy("cx", "cy")
    return left.cogroup(right).applyInArrow(_swept_pairs(eps), "a_id long, b_id long, d2 long")


def knn_join(a: DataFrame, b: DataFrame, k: int, extent: Extent | None = None, n_b: int | None = None, work: dict | None = None, reach: str | None = None) -> DataFrame:
    """``a_id, b_id, d2, rank``: the ``k`` nearest opponents of each point, ties by id.

    Levels of ever coarser cells: a point is answered at the finest level whose 3 x 3 cells hold ``k`` opponents and whose
    k-th is nearer than anything outside of them can be. Dense regions are thus read at fine levels only, and a level
    handles what the finer ones left open.  ``work["distances"]`` is raised by the distances evaluated.
    ``reach`` names a column of ``a`` with a squared distance for each point: opponents beyond it are left out before they are ranked, and a
    point is also answered where nothing outside of its cells is within it.
    """
    if n_b is None:
        n_b, eb = validate(b, "B")
        extent = joint_extent(validate(a, "A")[1], eb)
    if not n_b or not extent:
        return a.sparkSession.createDataFrame([], "a_id long, b_id long, d2 long, rank int")
    k_all = min(k, n_b)
    width = max(extent[2] - extent[0], extent[3] - extent[1]) + 1
    side = max(1, int(width / max(1.0, (n_b / (2 if reach else max(k_all, 2))) ** 0.5)))
    open_a, done, own = a.select("id", "x", "y", *([reach] if reach else [])), [], [reach] if reach else []
    while True:
        grid = Grid.with_side(extent, side)
        last = side >= width
        cells = with_cells(open_a, grid)
        full = with_cells(b, grid).groupBy("cx", "cy").agg(F.count(F.lit(1)).alias("n"))
        if not last:
            around = full.select(F.explode(neighbours(F.col("cx"), F.col("cy"))).alias("c"), "n").groupBy(F.col("c.nx").alias("cx"), F.col("c.ny").alias("cy")).agg(F.sum("n").alias("n"))
            around = around.filter(F.col("n") >= k_all)
            cells = cells.join(around, ["cx", "cy"], "left").filter(F.col("n").isNotNull() | (F.col(reach) < side * side)).drop("n") if reach else cells.join(around, ["cx", "cy"])
        spread = cells.withColumn("gap", border_gap(F.col("x"), F.col("y"), F.col("cx"), F.col("cy"), grid) + grid.side).withColumn("n", F.explode(neighbours(F.col("cx"), F.col("cy"))))
        left = spread.select(F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy"), F.col("id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay"), "gap", *own)
        right = with_cells(b, grid).select("cx", "cy", F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"))
        pairs = left.join(right, ["cx", "cy"]).select("a_id", "b_id", "gap", *own, d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")).alias("d2"))
        seen = Observation() if work is not None else None
        if seen:
            pairs = pairs.observe(seen, F.count(F.lit(1)).alias("distances"))
        if reach:
            pairs = pairs.filter(F.col("d2") <= F.col(reach))
        ranked = pairs.withColumn("rank", F.row_number().over(Window.partitionBy("a_id").orderBy("d2", "b_id"))).filter(F.col("rank") <= k_all)
        if not last or seen:
            ranked = materialise(ranked, "knn-level")
        if seen:
            work["distances"] = work.get("distances", 0) + (observed(seen).get("distances") or 0)
        if last:
            done.append(ranked.select("a_id", "b_id", "d2", "rank"))
            break
        sure = (F.col("rank") == k_all) & (F.col("d2") < F.col("gap") * F.col("gap"))
        sure = ranked.filter(sure | (F.col(reach) < F.col("gap") * F.col("gap")) if reach else sure).select("a_id")
        if reach:
            sure = sure.distinct()
        sure = materialise(sure, "knn-sure")
        done.append(ranked.join(sure, "a_id", "left_semi").select("a_id", "b_id", "d2", "rank"))
        open_a = materialise(open_a.join(sure.select(F.col("a_id").alias("id")), "id", "left_anti"), "knn-open")
        if not open_a.take(1):
            break
        side *= 4
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    return out


def all_nearest(a: DataFrame, b: DataFrame) -> DataFrame:
    return knn_join(a, b, 1).select("a_id", "b_id", "d2")


def reverse_nearest(a: DataFrame, b: DataFrame) -> DataFrame:
    """``a_id, b_ids``: for each a the points of B that have it as their nearest, sorted."""
    near = knn_join(b, a, 1)
    return near.groupBy(F.col("b_id").alias("a_id")).agg(F.sort_array(F.collect_list("a_id")).alias("b_ids"))


def closest_pairs(a: DataFrame, b: DataFrame, k: int = 1) -> DataFrame:
    """The ``k`` closest pairs; points may repeat. The radius doubles until it holds enough pairs."""
    n_a, ea = validate(a, "A")
    n_b, eb = validate(b, "B")
    extent = joint_extent(ea, eb)
    if not n_a or not n_b:
        return a.sparkSession.createDataFrame([], "a_id long, b_id long, d2 long")
    width = max(extent[2] - extent[0], extent[3] - extent[1]) + 1
    radius = max(1, int(width * (k / (n_a * n_b)) ** 0.5))
    small, large, turned = (a, b, False) if n_a <= n_b else (b, a, True)
    while True:
        pairs = near_edges(small, large, radius, extent)
        if turned:
            pairs = pairs.select(F.col("b_id").alias("a_id"), F.col("a_id").alias("b_id"), "d2")
        top = materialise(pairs.orderBy("d2", "a_id", "b_id").limit(k), "closest")
        if radius > 2 * width or top.count() >= k:
            return top
        radius *= 2


def mutual_nearest(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs that are each other's nearest."""
    there = all_nearest(a, b)
    back = all_nearest(b, a).select(F.col("a_id").alias("b_id"), F.col("b_id").alias("a_id"))
    return there.join(back, ["a_id", "b_id"])
