"""Baselines: brute force, stable marriage on full lists, chain following, and minimum-total-distance matching.

All are sequential or quadratic by nature; each refuses inputs beyond a stated size instead of running for days.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.functions.geometry import d2
from pairjoin.operators.assignment import ONE_TASK_EDGES, _edge_kernel, annulus, commit, resolve, start
from pairjoin.operators.related import knn_join, near_pairs_bound
from pairjoin.plans import kernels
from pairjoin.plans.options import JoinOptions
from pairjoin.plans.scratch import materialise
from pairjoin.sources.points import validate

MOST_PRODUCT = 50_000_000
MOST_CHAIN = 4_000_000
MOST_OPTIMAL = 2_000


def all_edges(a: DataFrame, b: DataFrame, most: int = MOST_PRODUCT) -> DataFrame:
    """Every pair with its distance and units; the one guarded product of the library."""
    n = validate(a, "A")[0] * validate(b, "B")[0]
    if n > most:
        raise ValueError(f"{n} pairs are beyond the bound of {most}; use an indexed method")
    left = a.select(F.col("id").alias("a_id"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.col("cap").cast("long").alias("a_left"))
    right = b.select(F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"), F.col("cap").cast("long").alias("b_left"))
    return left.crossJoin(right).select("a_id", "b_id", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")).alias("d2"), "a_left", "b_left")


def _by_layers(a: DataFrame, b: DataFrame, how: str, most: int | None = None) -> DataFrame:
    """All pairs, read in layers of growing distance that a task can hold; ends that are closed are not read again.

    What is chosen within a layer is final, as all pairs that come after it are farther than those within.
    """
    run, most = start(a, b), most or ONE_TASK_EDGES
    out = a.sparkSession.createDataFrame([], "a_id long, b_id long, d2 long, units long")
    if run.done:
        return out
    width = max(run.extent[2] - run.extent[0], run.extent[3] - run.extent[1]) + 1
    last, now = 0, max(1, int(width * (most / 4 / run.n_a / run.n_b) ** 0.5))
    while not run.done:
        while now > last + 1 and run.n_a * run.n_b > most and near_pairs_bound(run.a, run.b, now, run.extent) > 16 * most:
            now = last + (now - last) // 2
        edges, n, distances = annulus(run, JoinOptions(), last, now)
        if n > most and now > last + 1:
            now = last + (now - last) // 2
            continue
        if n:
            found, whole = resolve(edges, n, how)
            out = out.unionByName(commit(run, found, f"layer-{how}", candidates=n, distances=distances, radius=now).select("a_id", "b_id", "d2", "units"))
            if not whole:
                continue
        elif now > 2 * width:
            raise RuntimeError("no edge left within the extent")
        last, now = now, 2 * now
    return out


def _few_pairs(a: DataFrame, b: DataFrame) -> bool:
    return validate(a, "A")[0] * validate(b, "B")[0] <= MOST_PRODUCT


def greedy_pairs(a: DataFrame, b: DataFrame) -> DataFrame:
    """By definition: all pairs in order, each taken while both ends are free. More pairs than a task holds are read by layers of distance."""
    if not _few_pairs(a, b):
        return _by_layers(a, b, "greedy")
    return all_edges(a, b).groupBy(F.lit(0).alias("part")).applyInArrow(_edge_kernel("greedy"), "a_id long, b_id long, d2 long, units long")


def stable_marriage(a: DataFrame, b: DataFrame, lists: str = "full", proposer: str = "a", k: int = 8) -> DataFrame:
    """Propose and keep the better, over complete preference lists or over lists that are extended while someone runs out."""
    schema = "a_id long, b_id long, d2 long, units long"

    def kernel(table: pa.Table) -> pa.Table:
        c = {n: table[n].to_numpy() for n in table.column_names}
        left = [dict(zip(c[f"{s}_id"].tolist(), c[f"{s}_left"].tolist(), strict=True)) for s in "ab"]
        found = kernels.deferred_acceptance(c["a_id"], c["b_id"], c["d2"], *left, proposer=proposer)
        return pa.Table.from_arrays([pa.array(v, pa.int64()) for v in (zip(*found, strict=True) if found else ([],) * 4)], names=["a_id", "b_id", "d2", "units"])

    if lists == "full" and not _few_pairs(a, b):
        return _by_layers(a, b, f"propose-{proposer}")  # complete lists, read to the distance at which nobody is left to ask
    if lists == "full":
        return all_edges(a, b).groupBy(F.lit(0).alias("part")).applyInArrow(kernel, schema)
    n_a, n_b = validate(a, "A")[0], validate(b, "B")[0]
    caps = [df.select(F.col("id").alias(f"{s}_id"), F.col("cap").cast("long").alias(f"{s}_left")) for s, df in (("a", a), ("b", b))]
    units = [int(c.agg(F.sum(c.columns[1])).first()[0] or 0) for c in caps]
    while True:
        if k * max(n_a, n_b) > MOST_PRODUCT:
            raise ValueError(f"lists of {k} for {max(n_a, n_b)} points are beyond the bound of {MOST_PRODUCT} edges of one task")
        # Proposers know k opponents each; a full assignment proves that nobody needed a longer list.
        if proposer == "a":
            edges = knn_join(a, b, k).select("a_id", "b_id", "d2")
        else:
            edges = knn_join(b, a, k).select(F.col("b_id").alias("a_id"), F.col("a_id").alias("b_id"), "d2")
        edges = edges.join(caps[0], "a_id").join(caps[1], "b_id")
        out = materialise(edges.groupBy(F.lit(0).alias("part")).applyInArrow(kernel, schema), "marriage")
        got = int(out.agg(F.sum("units")).first()[0] or 0)
        # Unmatched proposers with a list cut short could still displace someone.
        if k >= (n_b if proposer == "a" else n_a) or got == units[0 if proposer == "a" else 1]:
            return out
        k *= 4


def chain_pairs(a: DataFrame, b: DataFrame, fresh: bool = True, cost: list[dict] | None = None) -> DataFrame:
    """Nearest-neighbour chains, searching anew (``fresh``) or with incremental lists over a grid and lazy deletion.

    ``cost`` gets one entry with pairs, distances evaluated and bytes of lists.
    """
    n = validate(a, "A")[0] + validate(b, "B")[0]
    if n > MOST_CHAIN:
        raise ValueError(f"{n} points are beyond the bound of {MOST_CHAIN} of a sequential chain")
    both = a.select("id", "x", "y", "cap", F.lit(0).alias("side")).unionByName(b.select("id", "x", "y", "cap", F.lit(1).alias("side")))

    def kernel(table: pa.Table) -> pa.Table:
        side = table["side"].to_numpy()
        pa_, pb = (kernels.Side.of(*(table[c].to_numpy()[side == s] for c in ("id", "x", "y", "cap"))) for s in (0, 1))
        work = kernels.Work()
        found = kernels.chain(pa_, pb, fresh, work)
        i, j, d, u, _ = (np.array(v, np.int64) for v in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 5
        ids = (np.append(pa_.ids[i], work.distances), np.append(pb.ids[j], work.list_bytes))  # the last row holds the measures
        return pa.Table.from_arrays([pa.array(v) for v in (*ids, np.append(d, -1), np.append(u, 0))], names=["a_id", "b_id", "d2", "units"])

    out = both.groupBy(F.lit(0).alias("part")).applyInArrow(kernel, "a_id long, b_id long, d2 long, units long")
    if cost is not None:
        out = materialise(out, "chain")
        r = out.agg(F.count_if(F.col("units") > 0).alias("n"), F.max(F.when(F.col("units") == 0, F.struct("a_id", "b_id"))).alias("m")).first()
        cost.append({"pairs": r["n"], "distances": r["m"]["a_id"] if r["m"] else 0, "list_bytes": r["m"]["b_id"] if r["m"] else 0})
    return out.filter("units > 0")


# --- minimum total distance


def shortest_paths(cost: np.ndarray) -> np.ndarray:
    """Row to column assignment of least total by successive shortest augmenting paths (dense Dijkstra, potentials)."""
    n, m = cost.shape
    pot_row, pot_col = np.zeros(n), np.zeros(m)
    of_col = np.full(m, -1)
    for row in range(n):
        dist, parent, closed = np.full(m, np.inf), np.full(m, -1), np.zeros(m, bool)
        reached_row, base, at = row, 0.0, -1
        while True:
            via = base + cost[reached_row] - pot_row[reached_row] - pot_col
            better = (via < dist) & ~closed
            dist[better], parent[better] = via[better], at
            nxt = int(np.where(closed, np.inf, dist).argmin())
            closed[nxt], base, at = True, dist[nxt], nxt
            if of_col[nxt] < 0:
                break
            reached_row = of_col[nxt]
        done = np.flatnonzero(closed & (dist < base))
        pot_row[row] += base
        pot_row[of_col[done]] += base - dist[done]
        pot_col[done] -= base - dist[done]
        while at >= 0:
            before = parent[at]
            of_col[at] = of_col[before] if before >= 0 else row
            at = before
    out = np.full(n, -1)
    out[of_col[of_col >= 0]] = np.flatnonzero(of_col >= 0)
    return out


def hungarian(cost: np.ndarray) -> np.ndarray:
    """The same optimum by labels and alternating trees over tight edges."""
    n, m = cost.shape
    label_row, label_col = cost.min(1).astype(float), np.zeros(m)
    mate_row, mate_col = np.full(n, -1), np.full(m, -1)
    for root in range(n):
        in_row, in_col = np.zeros(n, bool), np.zeros(m, bool)
        slack, slack_row, parent = np.full(m, np.inf), np.full(m, -1), np.full(m, -1)
        in_row[root], grown = True, root
        while True:
            gap = cost[grown] - label_row[grown] - label_col
            less = ~in_col & (gap < slack)
            slack[less], slack_row[less] = gap[less], grown
            open_slack = np.where(in_col, np.inf, slack)
            col = int(open_slack.argmin())
            delta = open_slack[col]
            if delta > 0:
                label_row[in_row] += delta
                label_col[in_col] -= delta
                slack[~in_col] -= delta
            in_col[col], parent[col] = True, slack_row[col]
            if mate_col[col] < 0:
                break
            grown = mate_col[col]
            in_row[grown] = True
        while col >= 0:
            row = parent[col]
            mate_col[col], mate_row[row], col = row, col, mate_row[row]
    return mate_row


def auction(cost: np.ndarray, scale: int = 1000) -> np.ndarray:
    """Bids with a shrinking increment; costs are rounded to 1 / ``scale``, for which the result is optimal (rows <= columns).

    For unequal sides dummy rows of cost 0 take the columns left over.
    """
    n, m = cost.shape
    whole = np.rint(cost * scale).astype(np.int64)
    if n < m:
        whole = np.vstack([whole, np.zeros((m - n, m), np.int64)])
    value = -whole * (m + 1)
    price = np.zeros(m, np.int64)
    eps = max(1, int(value.max() - value.min()) // 2) if m else 1
    while True:
        of_col, mate = np.full(m, -1), np.full(m, -1)
        waiting = list(range(m))
        while waiting:
            row = waiting.pop()
            net = value[row] - price
            best = int(net.argmax())
            first = net[best]
            net[best] = np.iinfo(np.int64).min
            second = net.max() if m > 1 else first
            price[best] += first - second + eps
            if of_col[best] >= 0:
                mate[of_col[best]] = -1
                waiting.append(int(of_col[best]))
            of_col[best], mate[row] = row, best
        if eps == 1:
            return mate[:n]
        eps = max(1, eps // 5)


SOLVERS = {"ssp": shortest_paths, "hungarian": hungarian, "auction": auction}


def optimal_matching(a: DataFrame, b: DataFrame, solver: str = "ssp") -> DataFrame:
    """``a_id, b_id, d2`` of a 1-1 matching with least total distance; capacities are not read."""
    solve = SOLVERS[solver]
    n_a, n_b = validate(a, "A")[0], validate(b, "B")[0]
    few, n = min(n_a, n_b), max(n_a, n_b)
    # The auction's matrix is square; the others hold one row for each point of the smaller side.
    size = lambda n: n if solver == "auction" else int((few * n) ** 0.5)
    if few and size(n) > MOST_OPTIMAL and few <= MOST_OPTIMAL:
        # An optimum lies within the ``few`` nearest of each point of the smaller side: of so many, one is always left for it.
        small, large = (a, b) if n_a <= n_b else (b, a)
        near = materialise(knn_join(small, large, few).select(F.col("b_id").alias("id")).distinct(), "optimal-near")
        large = large.join(near, "id", "left_semi")
        n = near.count()
        a, b = (small, large) if n_a <= n_b else (large, small)
    if size(n) > MOST_OPTIMAL:
        raise ValueError(f"{few} and {n} points are beyond the matrix of {MOST_OPTIMAL} squared of a cubic solver")
    both = a.select("id", "x", "y", F.lit(0).alias("side")).unionByName(b.select("id", "x", "y", F.lit(1).alias("side")))

    def kernel(table: pa.Table) -> pa.Table:
        side, ids, x, y = (table[c].to_numpy() for c in ("side", "id", "x", "y"))
        rows = [np.flatnonzero(side == s)[np.argsort(ids[side == s])] for s in (0, 1)]
        squared = (x[rows[0]][:, None] - x[rows[1]][None]) ** 2 + (y[rows[0]][:, None] - y[rows[1]][None]) ** 2
        turned = squared.shape[0] > squared.shape[1]
        cost = np.sqrt((squared.T if turned else squared).astype(float))
        mate = solve(cost) if cost.size else np.zeros(0, np.int64)
        i, j = np.arange(len(mate)), mate
        if turned:
            i, j = j, i
        return pa.Table.from_arrays([pa.array(v) for v in (ids[rows[0]][i], ids[rows[1]][j], squared[i, j])], names=["a_id", "b_id", "d2"])

    return both.groupBy(F.lit(0).alias("part")).applyInArrow(kernel, "a_id long, b_id long, d2 long")
