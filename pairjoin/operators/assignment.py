"""The exclusive-pair join and its evaluations: ring, sweep, cells, stripes, hybrid, k-deep, with capacities.

Every evaluation is a generator of rounds.  A round leaves confirmed pairs in the shared folder (readable while the join
goes on) and the survivors of both sides; the driver sees only counts.  Pair order is total, so all evaluations give the same rows.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pairjoin.functions.gridding import FAR, Grid, border_gap, least_d2, neighbours, rectangles, with_cells
from pairjoin.operators.related import joint_extent, knn_join, near_edges, near_pairs_bound
from pairjoin.plans import kernels
from pairjoin.plans.options import JoinOptions
from pairjoin.plans.scratch import materialise, materialise_counted, observed
from pairjoin.sources.points import summaries
from pairjoin.sources.tables import load_box

PAIRS = "a_id long, b_id long, d2 long, units long, round int, stage string"
_OUT = "kind string, id long, other long, x long, y long, left long, d2 long, units long, round int"
_LEFT = ["id", "x", "y", "left"]
ONE_TASK_EDGES = 2_000_000
EDGES_A_ROW = 16  # distances of a ring round for each waiting point, at most
INNER_ROUNDS = 6  # of mutual choices over edges that do not fit a task
DEEPEST = 16  # halvings of a tile's side


@dataclass
class Run:
    """Survivors, confirmed rounds and measures of one join."""

    a: DataFrame
    b: DataFrame
    n_a: int
    n_b: int
    units_a: int
    units_b: int
    extent: tuple[int, int, int, int] | None
    rounds: list[dict] = field(default_factory=list)
    started: float = field(default_factory=time.time)
    total: int = 0  # units the join can give
    empty_distances: int = 0  # evaluated in rounds that found no edge

    @property
    def remaining(self) -> int:
        return min(self.units_a, self.units_b)

    @property
    def done(self) -> bool:
        return self.remaining <= 0

    @property
    def rows(self) -> int:
        return self.n_a + self.n_b

    def record(self, stage: str, pairs: int, units: int, **more) -> None:
        self.rounds.append({"round": len(self.rounds) + 1, "stage": stage, "pairs": pairs, "units": units, "left_a": self.n_a, "left_b": self.n_b, "seconds": time.time() - self.started, **more})


def start(a: DataFrame, b: DataFrame) -> Run:
    """One job checks and measures both sides."""
    of_a, of_b = summaries((a, "A"), (b, "B"))
    left = [df.select("id", "x", "y", F.col("cap").cast("long").alias("left")) for df in (a, b)]
    run = Run(*left, of_a.rows, of_b.rows, of_a.units, of_b.units, joint_extent(of_a.extent, of_b.extent))
    run.total = run.remaining
    return run


def _no_pairs(run: Run) -> DataFrame:
    return run.a.sparkSession.createDataFrame([], PAIRS)


# --- tiles: one kernel per group of points, survivors come back with the pairs


def _tile_kernel(exact: bool, opts: JoinOptions):
    kinds = [pa.string(), *[pa.int64()] * 7, pa.int32()]
    names = ["kind", "id", "other", "x", "y", "left", "d2", "units", "round"]

    def kernel(table: pa.Table) -> pa.Table:
        side = table["side"].to_numpy()
        col = {c: table[c].to_numpy() for c in ("id", "x", "y", "left", "bound")}
        a, b = (kernels.Side.of(*(col[c][side == s] for c in ("id", "x", "y", "left", "bound"))) for s in (0, 1))
        work = kernels.Work()
        found = kernels.finish(a, b, opts.k, work) if exact else kernels.sweep(a, b, work, opts.refine, opts.x_prune)
        parts = []
        if found:
            i, j, d, u, r = (np.array(v, np.int64) for v in zip(*found, strict=True))
            none = np.zeros(len(i), np.int64)
            parts.append((np.full(len(i), "p"), a.ids[i], b.ids[j], none, none, none, d, u, r))
        for name, s in (("a", a), ("b", b)):
            live = np.flatnonzero(s.left > 0)
            none = np.zeros(len(live), np.int64)
            parts.append((np.full(len(live), name), s.ids[live], none, s.x[live], s.y[live], s.left[live], none, none, none))
        parts.append((np.array(["m"]), *(np.array([v], np.int64) for v in (len(side), 0, 0, 0, work.list_bytes, work.distances, work.candidates, work.rounds))))
        return pa.Table.from_arrays([pa.array(np.concatenate(c), k) for c, k in zip(zip(*parts, strict=True), kinds, strict=True)], names=names)

    return kernel


def _tiles(run: Run, a: DataFrame, b: DataFrame, stage: str, opts: JoinOptions, exact: bool = False) -> DataFrame:
    """Run a kernel per ``tile`` over both sides, each with ``tile`` and ``bound``; commits the round."""
    cols = ["tile", *_LEFT, "bound"]
    both = a.select(*cols, F.lit(0).alias("side")).unionByName(b.select(*cols, F.lit(1).alias("side")))
    found = both.groupBy("tile").applyInArrow(_tile_kernel(exact, opts), _OUT)
    of = lambda kind, what="left": F.sum(F.when(F.col("kind") == kind, F.col(what)))
    counts = {f"n_{k}": F.count_if(F.col("kind") == k) for k in "abpm"}
    sums = {"left_a": of("a"), "left_b": of("b"), "units": of("p", "units"), "distances": of("m", "d2"), "candidates": of("m", "units"), "list_bytes": of("m"), "inner": F.max("round")}
    widest = F.max(F.when(F.col("kind") == "m", F.col("id")))
    out, got = materialise_counted(found, "tiles", **counts, **sums, widest=widest)
    got = {k: int(v or 0) for k, v in got.items()}
    run.a, run.b = (out.filter(F.col("kind") == s).select(*_LEFT) for s in "ab")
    run.n_a, run.n_b, run.units_a, run.units_b = got["n_a"], got["n_b"], got["left_a"], got["left_b"]
    run.record(stage, got["n_p"], got["units"], distances=got["distances"], candidates=got["candidates"], inner_rounds=got["inner"], list_bytes=got["list_bytes"], tiles=got["n_m"], widest_tile=got["widest"])
    return out.filter("kind = 'p'").select(F.col("id").alias("a_id"), F.col("other").alias("b_id"), "d2", "units", F.lit(len(run.rounds)).alias("round"), F.lit(stage).alias("stage"))


def _whole(df: DataFrame) -> DataFrame:
    return df.withColumns({"tile": F.lit(0).cast("long"), "bound": F.lit(FAR).cast("long")})


def _finish(run: Run, stage: str, opts: JoinOptions) -> DataFrame:
    """The rest in one task; only ever called for survivors within ``tail_rows`` or ``tile_rows``."""
    return _tiles(run, _whole(run.a), _whole(run.b), stage, opts, exact=True)


def _split(sides: list[DataFrame], grid: Grid, layout: str, tile_rows: int) -> list[DataFrame]:
    """Both sides with fuller tiles halved (per axis; stripes along x only) until none holds more than ``tile_rows`` points.

    What leaves a part is also bounded by the part's own border.  Of the counts only the number of full parts comes to the driver;
    there are at most rows / ``tile_rows`` of them.  Points that coincide stay together, as no cut takes them apart.
    """
    node, own = ["tile", "level", "px", "py"], ["tile", *_LEFT, "bound", "ox", "oy"]
    width = grid.side if layout == "cells" else grid.side * grid.per_axis
    part_of = lambda c, level: F.floor(F.col(c) * F.pow(F.lit(2.0), level) / F.lit(float(width))).cast("long")
    now = [df.select(*own, F.lit(0).alias("level"), F.lit(0).cast("long").alias("px"), F.lit(0).cast("long").alias("py")) for df in sides]
    for _ in range(DEEPEST):
        count = now[0].select(*node).unionByName(now[1].select(*node)).groupBy(*node).agg(F.count(F.lit(1)).alias("n"))
        full, got = materialise_counted(count.filter(F.col("n") > tile_rows).select(*node, F.lit(1).alias("full")), "full-tiles", n=F.count(F.lit(1)))
        if not got["n"]:
            break
        marks = F.broadcast(full) if got["n"] <= 500_000 else full
        now = [df.join(marks, node, "left").withColumn("level", F.col("level") + F.coalesce("full", F.lit(0))) for df in now]
        now = [df.select(*own, "level", part_of("ox", F.col("level")).alias("px"), (part_of("oy", F.col("level")) if layout == "cells" else F.col("py")).alias("py")) for df in now]
    gaps = [g for c, q in ((("ox", "px"), ("oy", "py")) if layout == "cells" else (("ox", "px"),)) for g in _gaps(F.col(c), F.col(q), F.col("level"), width)]
    cut, gap = F.col("level") > 0, F.least(*gaps)
    bound = F.when(cut, F.least(F.col("bound"), gap * gap)).otherwise(F.col("bound"))
    return [df.select(*_LEFT, F.when(cut, F.xxhash64(*node)).otherwise(F.col("tile")).alias("tile"), bound.alias("bound")) for df in now]


def _gaps(offset: Column, part: Column, level: Column, side: int) -> tuple[Column, Column]:
    """Distances to the nearest whole coordinates outside of a part of a tile, along one axis."""
    whole = F.pow(F.lit(2.0), level).cast("long")
    edge = lambda p: F.floor((p * F.lit(side) + whole - 1) / whole).cast("long")
    return offset - edge(part) + 1, edge(part + 1) - offset


def _bounded(own: DataFrame, other: DataFrame, grid: Grid, layout: str, bound: str) -> DataFrame:
    """``own`` with its tile, its place in it, and the squared distance that opponents outside the tile keep at least."""
    cells = with_cells(own, grid)
    gap = border_gap(F.col("x"), F.col("y"), F.col("cx"), F.col("cy"), grid)
    ox, oy = F.col("x") - F.lit(grid.x0), F.col("y") - F.lit(grid.y0) - F.col("cy") * grid.side
    if layout == "stripes":
        gap, tile = F.least(oy + 1, F.lit(grid.side) - oy), F.col("cy")
    else:
        ox, tile = ox - F.col("cx") * grid.side, F.col("cy") * (grid.per_axis + 1) + F.col("cx")
    cells = cells.withColumns({"tile": tile, "ox": ox, "oy": oy})
    cols = [*_LEFT, "tile", "ox", "oy"]
    if bound == "loose":
        return cells.select(*cols, (gap * gap).alias("bound"))
    fine = with_cells(other, grid)
    if layout == "stripes":
        # Finer cells along the stripe make the border follow the points.
        rects = rectangles(fine, ["cx", "cy"]).select(F.explode(F.array(F.col("cy") - 1, F.col("cy") + 1)).alias("cy"), "rect").groupBy("cy").agg(F.collect_list("rect").alias("rects"))
        keys = ["cy"]
    else:
        rects = rectangles(fine, ["cx", "cy"]).select(F.explode(neighbours(F.col("cx"), F.col("cy"), own=False)).alias("n"), "rect")
        rects = rects.groupBy(F.col("n.nx").alias("cx"), F.col("n.ny").alias("cy")).agg(F.collect_list("rect").alias("rects"))
        keys = ["cx", "cy"]
    beyond = (gap + grid.side) * (gap + grid.side)
    joined = cells.join(rects, keys, "left")
    return joined.select(*cols, F.least(beyond, least_d2(F.col("x"), F.col("y"), F.col("rects"))).alias("bound"))


def _cells_rounds(run: Run, opts: JoinOptions, layout: str, method: str) -> Iterator[DataFrame]:
    bound = "loose" if (opts.bound == "basic" if layout == "cells" else opts.border == "stripe") else "tight"
    grid = Grid.over(run.extent, opts.cells(method))
    while not run.done:
        if run.rows <= opts.tail_rows or (grid.per_axis <= 1 and run.rows <= opts.tile_rows):
            yield _finish(run, f"{method}-last", opts)
            return
        if grid.per_axis <= 1:  # too many for one tile
            yield from ring_rounds(run, opts.but(cells_per_axis=None))
            return
        sides = [_bounded(run.a, run.b, grid, layout, bound), _bounded(run.b, run.a, grid, layout, bound)]
        if run.rows > opts.tile_rows:
            sides = _split(sides, grid, layout, opts.tile_rows)
        yield _tiles(run, *sides, f"{method}-{grid.per_axis}", opts)
        grid = grid.coarser()


def cells_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """Mutual nearest pairs inside grid cells, confirmed against what lies outside; four cells become one."""
    yield from _cells_rounds(run, opts, "cells", "cells")


def stripes_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """The same in horizontal stripes; two neighbours become one."""
    yield from _cells_rounds(run, opts, "stripes", "stripes")


def sweep_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """Repeated plane scans along one axis; sets beyond one task's size are scanned in stripes."""
    if opts.axis == "y" or (opts.axis == "auto" and run.extent[3] - run.extent[1] > run.extent[2] - run.extent[0]):
        run.a, run.b = (df.select("id", F.col("y").alias("x"), F.col("x").alias("y"), "left") for df in (run.a, run.b))
        run.extent = (run.extent[1], run.extent[0], run.extent[3], run.extent[2])
    stripes = 1
    while run.rows > stripes * max(opts.tail_rows, 10_000):
        stripes *= 2
    if stripes == 1:
        yield _tiles(run, _whole(run.a), _whole(run.b), "sweep", opts)
    else:
        yield from _cells_rounds(run, opts.but(cells_per_axis=stripes), "stripes", "stripes")


# --- edges: rounds over a known edge set


def _edge_kernel(how: str):
    names = ["a_id", "b_id", "d2", "units"]

    def kernel(table: pa.Table) -> pa.Table:
        c = {n: table[n].to_numpy() for n in table.column_names}
        a_left, b_left = dict(zip(c["a_id"].tolist(), c["a_left"].tolist(), strict=True)), dict(zip(c["b_id"].tolist(), c["b_left"].tolist(), strict=True))
        if how.startswith("propose"):
            found = kernels.deferred_acceptance(c["a_id"], c["b_id"], c["d2"], a_left, b_left, "b" if how == "propose-b" else "a")
        elif how == "greedy":
            found = kernels.greedy_edges(c["a_id"], c["b_id"], c["d2"], a_left, b_left)
        else:
            found = certified(c["a_id"], c["b_id"], c["d2"], c["both"], a_left, b_left)
        cols = zip(*found, strict=True) if found else ([], [], [], [])
        return pa.Table.from_arrays([pa.array(v, pa.int64()) for v in cols], names=names)

    return kernel


def certified(a_id, b_id, d2, both, a_left: dict[int, int], b_left: dict[int, int]) -> list[tuple[int, int, int, int]]:
    """Edges of two kinds of lists in pair order: one in both lists is final if both ends are open; else both close for this round."""
    out, shut_a, shut_b = [], set(), set()
    order = np.lexsort((b_id, a_id, d2))
    for i, j, d, sure in zip(a_id[order].tolist(), b_id[order].tolist(), d2[order].tolist(), both[order].tolist(), strict=True):
        if a_left[i] <= 0 or b_left[j] <= 0:
            continue
        if sure and i not in shut_a and j not in shut_b:
            units = min(a_left[i], b_left[j])
            a_left[i] -= units
            b_left[j] -= units
            out.append((i, j, d, units))
        else:
            shut_a.add(i)
            shut_b.add(j)
    return out


def resolve(edges: DataFrame, n_edges: int, how: str) -> tuple[DataFrame, bool]:
    """``a_id, b_id, d2, units`` of the edges that hold, and whether those are all: one task if few, else rounds of mutual choices."""
    if n_edges <= ONE_TASK_EDGES:
        return edges.groupBy(F.lit(0).alias("part")).applyInArrow(_edge_kernel(how), "a_id long, b_id long, d2 long, units long"), True
    return mutual_rounds(edges)


def mutual_rounds(edges: DataFrame, rounds: int | None = None) -> tuple[DataFrame, bool]:
    """Edges that come first at both ends hold; again without them. Windows by either end only, whatever the edges' components.

    With a column ``both``, edges that lack it close their ends and never hold.
    """
    now, out = edges, None
    sure = F.col("both") if "both" in edges.columns else F.lit(True)
    rank = lambda own, other: F.row_number().over(Window.partitionBy(own).orderBy("d2", other))
    used = lambda own: F.sum("units").over(Window.partitionBy(own))
    for _ in range(rounds or INNER_ROUNDS):
        ranked = now.withColumn("r_a", rank("a_id", "b_id")).withColumn("r_b", rank("b_id", "a_id"))
        ranked = ranked.withColumn("units", F.when((F.col("r_a") == 1) & (F.col("r_b") == 1) & sure, F.least("a_left", "b_left")).otherwise(F.lit(0)))
        ranked = ranked.withColumn("used_b", used("b_id")).withColumn("used_a", used("a_id"))
        still = (F.col("a_left") > F.col("used_a")) & (F.col("b_left") > F.col("used_b"))
        ranked, got = materialise_counted(ranked, "mutual", hits=F.count_if(F.col("units") > 0), left=F.count_if(still))
        found = ranked.filter("units > 0").select("a_id", "b_id", "d2", "units")
        out = found if out is None else out.unionByName(found)
        kept = ("both",) if "both" in edges.columns else ()
        now = ranked.filter(still).select("a_id", "b_id", "d2", *kept, (F.col("a_left") - F.col("used_a")).alias("a_left"), (F.col("b_left") - F.col("used_b")).alias("b_left"))
        if not got["left"] or not got["hits"]:
            break
    return out, not got["left"]


def commit(run: Run, found: DataFrame, stage: str, **more) -> DataFrame:
    """Write a round's pairs and take their units off the survivors."""
    named = found.select("a_id", "b_id", "d2", "units", F.lit(len(run.rounds) + 1).alias("round"), F.lit(stage).alias("stage"))
    pairs, got = materialise_counted(named, "pairs", n=F.count(F.lit(1)), units=F.sum("units"))
    if got["n"]:
        for s in "ab":
            used = pairs.groupBy(F.col(f"{s}_id").alias("id")).agg(F.sum("units").alias("used"))
            rest = getattr(run, s).join(used, "id", "left").withColumn("left", F.col("left") - F.coalesce("used", F.lit(0))).filter("left > 0")
            rest, seen = materialise_counted(rest.select(*_LEFT), f"survivors-{s}", n=F.count(F.lit(1)), units=F.sum("left"))
            setattr(run, s, rest)
            setattr(run, f"n_{s}", seen["n"])
            setattr(run, f"units_{s}", int(seen["units"] or 0))
    run.record(stage, got["n"], int(got["units"] or 0), **more)
    return pairs


def radius(i: int, side: int, growth: str = "linear") -> int:
    """Search radius of round ``i`` from 1: (i - 1/2) sides, or doubling from half a side."""
    return max(1, ((2 * i - 1) * side) // 2 if growth == "linear" else (side << (i - 1)) // 2)


def annulus(run: Run, opts: JoinOptions, inner: int, outer: int) -> tuple[DataFrame, int, int]:
    """Written edges with both ends' units, their number, and the distances evaluated."""
    turned = opts.query_side == "b" or (opts.query_side == "auto" and run.n_b < run.n_a)
    q, t = (run.b, run.a) if turned else (run.a, run.b)
    seen = Observation()
    edges = near_edges(q, t, outer, run.extent, inner * inner if inner else -1, ("left",), seen)
    if turned:
        edges = edges.select(F.col("b_id").alias("a_id"), F.col("a_id").alias("b_id"), "d2", F.col("b_left").alias("a_left"), F.col("a_left").alias("b_left"))
    edges, got = materialise_counted(edges, "annulus", n=F.count(F.lit(1)))
    return edges, got["n"], observed(seen).get("distances") or 0


def ring_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """Annuli of growing radius. After a round no surviving pair is within its radius, so the next reads only the
    annulus beyond it, and offers inside it are final.

    Where the survivors are so dense that an annulus would evaluate more than ``EDGES_A_ROW`` distances for each of them, and
    more than a task takes, edges are not worth a shuffle: survivors that fit a tile are finished in one task by the same search, and of
    more than that a round of certified lists, of bounded length, thins them out first.
    """
    width = max(run.extent[2] - run.extent[0], run.extent[3] - run.extent[1]) + 1
    side = max(1, width // opts.cells("ring"))
    last, i, k, seen = 0, 0, opts.k, None
    while not run.done:
        if run.rows <= opts.tail_rows:
            yield _finish(run, "ring-last", opts)
            return
        now = radius(i + 1, side, opts.growth)
        if i >= opts.max_rounds:
            now = 2 * width
        most = max(ONE_TASK_EDGES, EDGES_A_ROW * run.rows)
        # A radius at most doubles, so far fewer distances than that in the round before need no count beforehand.
        unsure = run.n_a * run.n_b > most and (seen is None or 16 * seen > most)
        if unsure and near_pairs_bound(run.a, run.b, now, run.extent) > most:
            if run.rows <= opts.tile_rows:
                yield _finish(run, "ring-dense", opts)
                return
            before = run.remaining
            yield _kdeep_round(run, k, "ring-lists")
            k = min(64, k * 2)
            if run.remaining < before:
                continue
        i += 1
        edges, n, distances = annulus(run, opts, last, now)
        seen = distances
        if n:
            found, whole = resolve(edges, n, "propose")
            yield commit(run, found, "ring", candidates=n, distances=distances, radius=now)
            if not whole:  # the rest of this annulus is looked at again
                i -= 1
                continue
        else:
            run.empty_distances += distances
            if now > 2 * width:
                raise RuntimeError("no edge left within the extent")
        last = now


def file_ring_pairs(a: DataFrame, path: str, opts: JoinOptions | None = None) -> DataFrame:
    """Rings of A around a point file that stays on disk (``sources.tables.save_clustered``).

    A round reads the box that its radius reaches from the waiting points of A; the box is pushed to the scan, and
    units given in earlier rounds are taken off what is read.  The file is never rewritten.
    """
    opts, spark = (opts or JoinOptions()).but(query_side="a"), a.sparkSession
    run = start(a, spark.read.parquet(path))
    out = _no_pairs(run)
    if run.done:
        return out
    units_b = run.units_b
    width = max(run.extent[2] - run.extent[0], run.extent[3] - run.extent[1]) + 1
    side, last, i = max(1, width // opts.cells("ring")), 0, 0
    while not run.done:
        now = radius(i + 1, side, opts.growth) if i < opts.max_rounds else 2 * width
        box = run.a.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        reached = load_box(spark, path, (box[0] - now, box[1] - now, box[2] + now, box[3] + now))
        given = out.groupBy(F.col("b_id").alias("id")).agg(F.sum("units").alias("given"))
        reached = reached.join(given, "id", "left").select("id", "x", "y", (F.col("cap").cast("long") - F.coalesce("given", F.lit(0))).alias("left"))
        run.b = reached.filter("left > 0")
        edges, n, distances = annulus(run, opts, last, now)
        whole = True
        if n:
            found, whole = resolve(edges, n, "propose")
            out = out.unionByName(commit(run, found, "file-ring", candidates=n, distances=distances, radius=now))
            run.units_b = units_b - sum(r["units"] for r in run.rounds)
        elif now > 2 * width:
            raise RuntimeError("no edge left within the extent")
        if whole:
            last, i = now, i + 1
    return out


def _kdeep_round(run: Run, k: int, stage: str) -> DataFrame:
    """The smaller side's lists, then the other side's, no farther than those reach.

    An edge of one list only closes the end whose list has no room for it last, so what a point lists beyond the farthest list that names it decides nothing.
    """
    work: dict = {}
    few, many = ("b", "a") if run.n_b <= run.n_a else ("a", "b")
    named = lambda df, own, other: df.select(F.col("a_id").alias(f"{own}_id"), F.col("b_id").alias(f"{other}_id"), "d2")
    lists = materialise(named(knn_join(getattr(run, few), getattr(run, many), k, run.extent, getattr(run, f"n_{many}"), work), few, many), "lists-few")
    asked = lists.groupBy(F.col(f"{many}_id").alias("id")).agg(F.max("d2").alias("reach"))
    asked = materialise(getattr(run, many).join(asked, "id").select("id", "x", "y", "reach"), "asked")
    back = named(knn_join(asked, getattr(run, few), k, run.extent, getattr(run, f"n_{few}"), work, "reach"), many, few)
    edges = lists.unionByName(back).groupBy("a_id", "b_id", "d2").agg((F.count(F.lit(1)) > 1).alias("both"))
    for s in "ab":
        edges = edges.join(getattr(run, s).select(F.col("id").alias(f"{s}_id"), F.col("left").alias(f"{s}_left")), f"{s}_id")
    edges, got = materialise_counted(edges, "lists", n=F.count(F.lit(1)))
    found, _ = resolve(edges, got["n"], "certified")
    return commit(run, found, stage, candidates=got["n"], distances=work.get("distances", 0), k=k)


def kdeep_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """Certified lists of the k nearest on both sides; k grows as survivors shrink."""
    k = opts.k
    for _ in range(opts.max_rounds):
        if run.done:
            return
        if run.rows <= opts.tail_rows:
            yield _finish(run, "kdeep-last", opts)
            return
        yield _kdeep_round(run, k, "kdeep")
        k = min(64, k * 2)
    if not run.done:
        raise RuntimeError(f"{run.remaining} units open after {opts.max_rounds} rounds")


def should_switch(run: Run, opts: JoinOptions) -> bool:
    """Whether the hybrid leaves the stripes: by the share still open, or by the last round's yield."""
    if not run.rounds:
        return False
    if opts.switch == "yield":
        r = run.rounds[-1]
        return r["units"] < 0.1 * max(run.remaining, 1)
    return opts.omega > 0 and run.remaining < opts.omega * run.total


def hybrid_rounds(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    """Stripes for the close pairs, rings for the rest."""
    for pairs in _cells_rounds(run, opts.but(cells_per_axis=opts.cells("hybrid")), "stripes", "stripes"):
        yield pairs
        if run.done or should_switch(run, opts):
            break
    if not run.done:
        yield from ring_rounds(run, opts.but(cells_per_axis=opts.cells("hybrid")))


def _one_task(run: Run, opts: JoinOptions) -> Iterator[DataFrame]:
    yield _finish(run, "one-task", opts)


METHODS = {"ring": ring_rounds, "sweep": sweep_rounds, "cells": cells_rounds, "stripes": stripes_rounds, "hybrid": hybrid_rounds, "kdeep": kdeep_rounds, "one_task": _one_task}


def choose(run: Run, opts: JoinOptions) -> str:
    """Few rows: one task; one side a tenth of the other or less: ring; else hybrid."""
    if run.rows <= opts.tail_rows:
        return "one_task"
    return "ring" if min(run.n_a, run.n_b) <= 0.1 * max(run.n_a, run.n_b) else "hybrid"


def iter_exclusive_pairs(a: DataFrame, b: DataFrame, method: str = "auto", opts: JoinOptions | None = None, run: Run | None = None) -> Iterator[DataFrame]:
    """Confirmed pairs round by round, each readable before the next begins."""
    opts, run = opts or JoinOptions(), run or start(a, b)
    if run.done:
        return
    yield from METHODS[choose(run, opts) if method == "auto" else method](run, opts)


def exclusive_pairs(a: DataFrame, b: DataFrame, method: str = "auto", opts: JoinOptions | None = None, run: Run | None = None) -> DataFrame:
    """``a_id, b_id, d2, units, round, stage``: repeatedly the closest pair with units left on both sides.

    With capacities 1 every point is in one pair at most and ``units`` is 1.
    """
    run = run or start(a, b)
    out = _no_pairs(run)
    for pairs in iter_exclusive_pairs(a, b, method, opts, run):
        out = out.unionByName(pairs)
    return out


def capacity_pairs(a: DataFrame, b: DataFrame, method: str = "auto", opts: JoinOptions | None = None) -> DataFrame:
    """``a_id, b_id, d2, units``. ``replicate`` joins identical copies instead of counting units."""
    if method != "replicate":
        return exclusive_pairs(a, b, method, opts).select("a_id", "b_id", "d2", "units")
    widest = max(int(df.agg(F.max("cap")).first()[0] or 1) for df in (a, b))
    copies = [df.select(F.explode(F.sequence(F.lit(0), F.col("cap") - 1)).alias("copy"), "id", "x", "y").select((F.col("id") * widest + F.col("copy")).alias("id"), "x", "y", F.lit(1).alias("cap")) for df in (a, b)]
    pairs = exclusive_pairs(*copies, "auto", opts)
    whole = lambda c: F.floor(F.col(c) / widest).cast("long").alias(c)
    return pairs.groupBy(whole("a_id"), whole("b_id"), "d2").agg(F.count(F.lit(1)).alias("units"))


def partitioned_pairs(a: DataFrame, b: DataFrame, by: str, opts: JoinOptions | None = None) -> DataFrame:
    """An independent join within each key, one task per key; a key of more than ``tile_rows`` points gets a join of its own."""
    opts = opts or JoinOptions()
    cols = ["tile", *_LEFT, "bound"]
    counts = a.select(by).unionByName(b.select(by)).groupBy(by).agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > opts.tile_rows)
    large = [r[by] for r in counts.collect()]  # at most rows / tile_rows keys
    small = F.lit(True) if not large else ~F.coalesce(F.col(by).isin([v for v in large if v is not None]), F.lit(None in large))
    sides = [df.filter(small).select(F.col(by).alias("tile"), "id", "x", "y", F.col("cap").cast("long").alias("left"), F.lit(FAR).cast("long").alias("bound")).select(*cols, F.lit(s).alias("side")) for s, df in enumerate((a, b))]
    kernel = _tile_kernel(True, opts)

    def keyed(key: tuple, table: pa.Table) -> pa.Table:
        out = kernel(table)
        return out.append_column("tile", pa.array([key[0].as_py()] * out.num_rows, table.schema.field("tile").type))

    kind = sides[0].schema["tile"].dataType.simpleString()
    out = sides[0].unionByName(sides[1]).groupBy("tile").applyInArrow(keyed, f"{_OUT}, tile {kind}")
    out = out.filter("kind = 'p'").select(F.col("tile").alias(by), F.col("id").alias("a_id"), F.col("other").alias("b_id"), "d2", "units")
    for v in large:
        mine = [df.filter(F.col(by).eqNullSafe(F.lit(v))) for df in (a, b)]
        out = out.unionByName(exclusive_pairs(*mine, opts=opts).select(F.lit(v).cast(kind).alias(by), "a_id", "b_id", "d2", "units"))
    return out


def transpose(pairs: DataFrame) -> DataFrame:
    turned = {"a_id": "b_id", "b_id": "a_id"}
    return pairs.select(*[F.col(turned.get(c, c)).alias(c) for c in pairs.columns])
