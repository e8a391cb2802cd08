"""In-task kernels over numpy arrays: nearest-opponent scans, exact assignment, matchings.

A ``Side`` holds one point set; ``left`` counts the units it may still give.  Order of pairs everywhere is
(squared distance, id of A, id of B), so the answer of every exact kernel is the same set of rows.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

FAR = np.int64(1) << np.int64(62)
MOST_LISTED = 400_000  # points of both sides that have a list each; beyond, lists are made where they are asked for
MOST_SCANNED = 50_000  # points of both sides that a chain's search looks through one by one, and a sweep walks in one band
PATIENCE = 600  # distances a point that lists may cost when they are made longer


@dataclass
class Side:
    ids: np.ndarray
    x: np.ndarray
    y: np.ndarray
    left: np.ndarray
    bound: np.ndarray  # squared distance below which no opponent outside the tile can be

    @classmethod
    def of(cls, ids, x, y, left=None, bound=None) -> Side:
        ids, x, y = (np.asarray(v, np.int64) for v in (ids, x, y))
        left = np.ones(len(ids), np.int64) if left is None else np.array(left, np.int64)
        return cls(ids, x, y, left, np.full(len(ids), FAR) if bound is None else np.asarray(bound, np.int64))

    def take(self, rows: np.ndarray) -> Side:
        return Side(self.ids[rows], self.x[rows], self.y[rows], self.left[rows], self.bound[rows])

    def __len__(self) -> int:
        return len(self.ids)


@dataclass
class Work:
    """What a kernel did: the cost measures of a run."""

    distances: int = 0
    rounds: int = 0
    candidates: int = 0
    confirmed: int = 0
    list_bytes: int = 0


def plane_scan(q: Side, t: Side, order: np.ndarray, work: Work | None = None, prune: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Nearest target of each query by walking the x-sorted targets both ways until the x-gap alone is too far.

    ``order`` sorts the targets by x. Returns row numbers of targets (-1 if there is none) and squared distances.
    """
    best, who = np.full(len(q), FAR), np.full(len(q), -1, np.int64)
    if not len(q) or not len(order):
        return who, best
    tx, ty, tid = t.x[order], t.y[order], t.ids[order]
    start = np.searchsorted(tx, q.x)
    for step in (1, -1):
        live = np.arange(len(q))
        at = start if step == 1 else start - 1
        while len(live):
            inside = (at >= 0) & (at < len(tx))
            live, at = live[inside], at[inside]
            gap = tx[at] - q.x[live]
            gap2 = gap * gap
            if prune:
                go = gap2 <= best[live]
                live, at, gap2 = live[go], at[go], gap2[go]
            dy = ty[at] - q.y[live]
            d2 = gap2 + dy * dy
            if work:
                work.distances += len(live)
            won = (d2 < best[live]) | ((d2 == best[live]) & (tid[at] < _ids(tid, who[live])))
            best[live[won]], who[live[won]] = d2[won], at[won]
            at = at + step
    found = who >= 0
    who[found] = order[who[found]]
    return who, best


def banded_scan(q: Side, t: Side, order: np.ndarray, work: Work | None = None) -> tuple[np.ndarray, np.ndarray]:
    """What ``plane_scan`` gives, for many targets: they are walked in bands of y, the query's own first and others while they can hold a nearer one."""
    best, who = np.full(len(q), FAR), np.full(len(q), -1, np.int64)
    if not len(q) or not len(order):
        return who, best
    y0, x0 = int(t.y[order].min()), int(t.x[order].min())
    bands = max(1, int(len(order) ** 0.5) // 8)
    tall = -(-(int(t.y[order].max()) - y0 + 1) // bands)
    order = order[np.lexsort((t.ids[order], t.x[order], (t.y[order] - y0) // tall))]
    tx, ty, tid = t.x[order], t.y[order], t.ids[order]
    band, span = (ty - y0) // tall, int(tx.max()) - x0 + 2
    key, heads = band * span + (tx - x0), np.searchsorted(band, np.arange(bands + 1))
    own, qx = np.clip((q.y - y0) // tall, 0, bands - 1), np.clip(q.x - x0, 0, span - 1)
    for off in range(bands):
        looked = False
        for b in (own + off, own - off)[: 1 + (off > 0)]:
            gap = np.maximum(np.maximum(y0 + b * tall - q.y, q.y - (y0 + (b + 1) * tall - 1)), 0)
            near = np.flatnonzero((b >= 0) & (b < bands) & (gap * gap <= best))
            looked |= len(near) > 0
            start = np.searchsorted(key, b[near] * span + qx[near])
            for step in (1, -1):
                live, at = near, start if step == 1 else start - 1
                while len(live):
                    inside = (at >= heads[b[live]]) & (at < heads[b[live] + 1])
                    live, at = live[inside], at[inside]
                    dx, dy = tx[at] - q.x[live], ty[at] - q.y[live]
                    go = dx * dx <= best[live]
                    live, at, d2 = live[go], at[go], (dx * dx + dy * dy)[go]
                    if work:
                        work.distances += len(live)
                    won = (d2 < best[live]) | ((d2 == best[live]) & (tid[at] < _ids(tid, who[live])))
                    best[live[won]], who[live[won]] = d2[won], at[won]
                    at = at + step
        if not looked and off:
            break
    found = who >= 0
    who[found] = order[who[found]]
    return who, best


def _ids(ids: np.ndarray, rows: np.ndarray) -> np.ndarray:
    return np.where(rows >= 0, ids[np.maximum(rows, 0)], FAR)


def sweep(a: Side, b: Side, work: Work | None = None, refine: bool = True, prune: bool = True, max_rounds: int | None = None) -> list[tuple[int, int, int, int, int]]:
    """Repeated plane scans: mutual nearest pairs below both bounds are final, until none is.

    With ``refine`` the second scan covers only opponents whose nearest offer is theirs to return. Mutates ``left``;
    returns ``(row of a, row of b, d2, units, round)``.
    """
    work = work or Work()
    scan = banded_scan if prune and len(a) + len(b) > MOST_SCANNED else lambda q, t, order, work: plane_scan(q, t, order, work, prune)
    out: list[tuple[int, int, int, int, int]] = []
    near_a, near_b = np.full(len(a), -1, np.int64), np.full(len(b), -1, np.int64)
    gap_a, gap_b = np.full(len(a), FAR), np.full(len(b), FAR)
    stale_a, stale_b = a.left > 0, b.left > 0
    while max_rounds is None or work.rounds < max_rounds:
        live_a, live_b = np.flatnonzero(a.left > 0), np.flatnonzero(b.left > 0)
        if not len(live_a) or not len(live_b):
            break
        work.rounds += 1
        rows = np.flatnonzero(stale_a & (a.left > 0))
        order = live_b[np.lexsort((b.ids[live_b], b.x[live_b]))]
        near_a[rows], gap_a[rows] = scan(a.take(rows), b, order, work)
        stale_a[:] = False
        wanted = stale_b & (b.left > 0)
        if refine:
            asked = np.zeros(len(b), bool)
            asked[near_a[live_a]] = True
            wanted &= asked
        rows = np.flatnonzero(wanted)
        order = live_a[np.lexsort((a.ids[live_a], a.x[live_a]))]
        near_b[rows], gap_b[rows] = scan(b.take(rows), a, order, work)
        stale_b[rows] = False
        known = live_a[~stale_b[near_a[live_a]]]
        mutual = known[near_b[near_a[known]] == known]
        work.candidates += len(mutual)
        sure = mutual[(gap_a[mutual] < a.bound[mutual]) & (gap_a[mutual] < b.bound[near_a[mutual]])]
        if not len(sure):
            break
        other = near_a[sure]
        units = np.minimum(a.left[sure], b.left[other])
        out += list(zip(sure.tolist(), other.tolist(), gap_a[sure].tolist(), units.tolist(), [work.rounds] * len(sure), strict=True))
        a.left[sure] -= units
        b.left[other] -= units
        work.confirmed += len(sure)
        stale_a |= (near_a >= 0) & (b.left[np.maximum(near_a, 0)] <= 0)
        stale_b |= (near_b >= 0) & (a.left[np.maximum(near_b, 0)] <= 0)
    return out


class Anew:
    """Single searches for the nearest free opponents, each made anew over a grid of what is free; built again when a quarter of that is gone."""

    PER_CELL = 4

    def __init__(self, s: Side, work: Work):
        self.s, self.work = s, work
        self._build(np.flatnonzero(s.left > 0))

    def _build(self, rows: np.ndarray) -> None:
        s, self.n, self.calls, self.reach = self.s, len(rows), 0, {}
        if not self.n:
            return
        self.x0, self.y0 = int(s.x[rows].min()), int(s.y[rows].min())
        span = max(int(s.x[rows].max()) - self.x0, int(s.y[rows].max()) - self.y0) + 1
        self.wide = max(1, min(2048, int((self.n / self.PER_CELL) ** 0.5)))
        self.side = -(-span // self.wide)
        key = (s.y[rows] - self.y0) // self.side * self.wide + (s.x[rows] - self.x0) // self.side
        order = np.argsort(key, kind="stable")
        self.rows = rows[order]
        self.start = np.searchsorted(key[order], np.arange(self.wide * self.wide + 1))
        self.x, self.y, self.ids = s.x[self.rows], s.y[self.rows], s.ids[self.rows]

    def nearest(self, x: int, y: int, k: int = 1) -> list[tuple[int, int]]:
        """(d2, row) of the nearest free opponents in order, at least ``k`` of them or all; ties by id."""
        self.calls += 1
        if self.calls > max(64, self.n // 32):
            free = np.flatnonzero(self.s.left > 0)
            self.calls = 0
            if 4 * len(free) < 3 * self.n:
                self._build(free)
        if not self.n:
            return []
        w, side, left = self.wide, self.side, self.s.left
        cx, cy = (min(max((v - v0) // side, 0), w - 1) for v, v0 in ((x, self.x0), (y, self.y0)))
        r = self.reach.get((x, y), 1)  # what was empty around a point stays so: a chain's first point is asked for over and over
        while True:
            i0, i1, j0, j1 = max(cx - r, 0), min(cx + r, w - 1), max(cy - r, 0), min(cy + r, w - 1)
            if r == 1:
                at = np.concatenate([np.arange(self.start[j * w + i0], self.start[j * w + i1 + 1]) for j in range(j0, j1 + 1)])
            else:
                head = self.start[j0 * w + i0 : j1 * w + i1 + 1 : w]
                n = self.start[j0 * w + i1 + 1 : j1 * w + i1 + 2 : w] - head
                at = np.repeat(head - np.cumsum(n) + n, n) + np.arange(n.sum())
            at = at[left[self.rows[at]] > 0]
            dx, dy = self.x[at] - x, self.y[at] - y
            d2 = dx * dx + dy * dy
            self.work.distances += len(at)
            ends = [g for g, inside in ((x - self.x0 - i0 * side, i0 > 0), (self.x0 + (i1 + 1) * side - x, i1 < w - 1), (y - self.y0 - j0 * side, j0 > 0), (self.y0 + (j1 + 1) * side - y, j1 < w - 1)) if inside]
            if ends:  # nothing outside of the window is nearer than its border
                sure = d2 < min(ends) ** 2
                at, d2 = at[sure], d2[sure]
            if not ends or len(at) >= k:
                if r > 1:
                    self.reach[x, y] = r
                if k == 1 and len(at):
                    ties = np.flatnonzero(d2 == d2.min())
                    best = ties[self.ids[at[ties]].argmin()]
                    return [(int(d2[best]), int(self.rows[at[best]]))]
                order = np.lexsort((self.ids[at], d2))
                return list(zip(d2[order].tolist(), self.rows[at[order]].tolist(), strict=True))
            r += max(1, r // 2)


class _Lists:
    """Nearest opponents on demand: a first list from a grid, longer ones from what is still free."""

    def __init__(self, a: Side, b: Side, k: int, work: Work):
        self.a, self.b, self.k, self.work = a, b, k, work
        self.free = np.flatnonzero(b.left > 0)
        self.rows: list[list] = [[] for _ in range(len(a))]
        self.size = np.full(len(a), k)
        self.near, self.calls = None, 0
        self.anew = Anew(b, work) if len(a) + len(b) > MOST_LISTED else None  # too many for a list each: made where they are asked for
        if len(self.free) and len(a) and not self.anew:
            self._first(np.arange(len(a)), max(1, int(np.sqrt(len(self.free) / max(k / 2, 4)))))

    def _first(self, wanted: np.ndarray, per_axis: int) -> None:
        """Lists of the ``wanted`` rows from a grid; those around crowded cells are left to a grid four times as fine."""
        a, b, k = self.a, self.b, self.k
        free = self.free
        lo = np.array([b.x[free].min(), b.y[free].min()])
        span = max(int(b.x[free].max() - lo[0]), int(b.y[free].max() - lo[1])) + 1
        side = -(-span // per_axis)
        cx, cy = (b.x[free] - lo[0]) // side, (b.y[free] - lo[1]) // side
        key = cy * (per_axis + 2) + cx
        order = np.argsort(key, kind="stable")
        free_by_key, key = free[order], key[order]
        ax, ay = (a.x - lo[0]) // side, (a.y - lo[1]) // side
        inside = wanted[(ax[wanted] >= -1) & (ax[wanted] <= per_axis) & (ay[wanted] >= -1) & (ay[wanted] <= per_axis)]
        begin = np.stack([np.searchsorted(key, (ay[inside] + d) * (per_axis + 2) + np.maximum(ax[inside] - 1, 0)) for d in (-1, 0, 1)], 1)
        end = np.stack([np.searchsorted(key, (ay[inside] + d) * (per_axis + 2) + np.minimum(ax[inside] + 1, per_axis), "right") for d in (-1, 0, 1)], 1)
        end = np.maximum(begin, end)
        counts = (end - begin).sum(1)
        crowded = counts > 40 * k
        if side > 1 and crowded.any():
            self._first(inside[crowded], per_axis * 4)
            inside, begin, end, counts = (v[~crowded] for v in (inside, begin, end, counts))
        gap = np.minimum.reduce([a.x[inside] - lo[0] - ax[inside] * side, (ax[inside] + 1) * side - (a.x[inside] - lo[0]), a.y[inside] - lo[1] - ay[inside] * side, (ay[inside] + 1) * side - (a.y[inside] - lo[1])])
        sure = (gap + side) ** 2
        done = 0
        while done < len(inside):
            upto = max(done + 1, int(np.searchsorted(np.cumsum(counts[done:]), 2_000_000)) + done)
            rows = np.arange(done, min(upto, len(inside)))
            b0, b1 = begin[rows].ravel(), end[rows].ravel()
            n = b1 - b0
            spot = np.repeat(b0 - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
            who = np.repeat(np.repeat(rows, 3), n)
            cand = free_by_key[spot]
            dx, dy = a.x[inside[who]] - b.x[cand], a.y[inside[who]] - b.y[cand]
            d2 = dx * dx + dy * dy
            self.work.distances += len(d2)
            good = d2 < sure[who]
            who, cand, d2 = who[good], cand[good], d2[good]
            order = np.lexsort((b.ids[cand], d2, who))
            who, cand, d2 = who[order], cand[order], d2[order]
            heads = np.searchsorted(who, rows)
            tails = np.searchsorted(who, rows, "right")
            for r, h, t in zip(rows, heads, tails, strict=True):
                t = min(t, h + k)
                self.rows[inside[r]] = list(zip(d2[h:t].tolist(), cand[h:t].tolist(), strict=True))[::-1]
            done = rows[-1] + 1
        self.work.list_bytes = sum(map(len, self.rows)) * 16  # the outermost call sets the final value

    def head(self, i: int):
        """The nearest opponent of row ``i`` that is still free, as (d2, id of a, id of b, i, row of b), or None."""
        a, b, left = self.a, self.b, self.b.left
        while True:
            own = self.rows[i]
            while own and left[own[-1][1]] <= 0:
                own.pop()
            if own:
                d2, j = own[-1]
                return d2, int(a.ids[i]), int(b.ids[j]), i, j
            if not self._more(i):
                return None

    def _more(self, i: int) -> bool:
        """A longer list for row ``i`` from all opponents still free; the cut is read off a sample of the distances."""
        a, b = self.a, self.b
        if self.anew:
            self.rows[i] = self.anew.nearest(int(a.x[i]), int(a.y[i]), self.k)[: 2 * self.k][::-1]
            self.work.list_bytes += 16 * len(self.rows[i])
            return bool(self.rows[i])
        self.calls += 1
        if self.near is None or self.calls > 256:
            free = self.free = self.free[b.left[self.free] > 0]
            self.near, self.calls = (b.x[free], b.y[free]), 0
        free = self.free
        if not len(free):
            return False
        dx, dy = self.near[0] - a.x[i], self.near[1] - a.y[i]
        d2 = dx * dx + dy * dy
        self.work.distances += len(d2)
        self.size[i] = k = min(self.size[i] * 4, 256)
        if k * 4 < len(free):
            sample = d2[:: max(1, len(free) // 1024)]
            at = max(1, k * len(sample) // len(free))
            hit = np.flatnonzero(d2 <= np.partition(sample, at)[at])
        else:
            hit = np.arange(len(free))
        rows = free[hit]
        alive = b.left[rows] > 0
        hit, rows = hit[alive], rows[alive]
        if not len(rows):
            if self.calls:
                self.calls = 1 << 30  # drop what is gone, then look again
                return self._more(i)
            return False
        order = np.lexsort((b.ids[rows], d2[hit]))
        self.rows[i] = list(zip(d2[hit][order].tolist(), rows[order].tolist(), strict=True))[::-1]
        return True


def finish(a: Side, b: Side, k: int = 16, work: Work | None = None) -> list[tuple[int, int, int, int, int]]:
    """``assign`` for as long as it is cheap; the rest, whose lists run out over and over, by chains over incremental lists.

    Pairs come in order, so those found first stand, and both give the same pairs.
    """
    work = work or Work()
    out = assign(a, b, k, work, PATIENCE)
    rows = [np.flatnonzero(s.left > 0) for s in (a, b)]
    if not len(rows[0]) or not len(rows[1]):
        return out
    rest = [s.take(r) for s, r in zip((a, b), rows, strict=True)]
    found = chain(*rest, False, work)
    a.left[rows[0]], b.left[rows[1]] = rest[0].left, rest[1].left
    return out + [(int(rows[0][i]), int(rows[1][j]), d, u, r) for i, j, d, u, r in found]


def assign(a: Side, b: Side, k: int = 16, work: Work | None = None, patience: int | None = None) -> list[tuple[int, int, int, int, int]]:
    """The exact exclusive-pair assignment without bounds: a heap of each query's nearest free opponent.

    The heap's least entry is the closest remaining pair, as every entry is its query's best or better (taken since).
    The smaller side queries. Mutates ``left``; returns ``(row of a, row of b, d2, units, round)``. With ``patience`` it ends early when it has evaluated so
    many distances a point after the first lists.
    """
    work = work or Work()
    turned = len(b) < len(a)
    q, t = (b, a) if turned else (a, b)
    if not len(q) or not len(t):
        return []
    lists = _Lists(q, t, min(k, len(t)), work)
    # Ties are decided by the id of A first, whichever side queries.
    key = (lambda h: (h[0], h[2], h[1], h[3], h[4])) if turned else (lambda h: h)
    heap = [key(h) for i in np.flatnonzero(q.left > 0).tolist() if (h := lists.head(i))]
    heapq.heapify(heap)
    out, ql, tl = [], q.left, t.left
    most = work.distances + patience * (len(q) + len(t)) if patience else None
    while heap:
        if most and work.distances > most:
            break
        d2, _, _, i, j = heap[0]
        if tl[j] > 0:
            units = int(min(ql[i], tl[j]))
            ql[i] -= units
            tl[j] -= units
            out.append((j, i, d2, units, 1) if turned else (i, j, d2, units, 1))
            if ql[i] <= 0:
                heapq.heappop(heap)
                continue
        new = lists.head(i)
        if new:
            heapq.heapreplace(heap, key(new))
        else:
            heapq.heappop(heap)
    work.rounds += 1
    work.confirmed += len(out)
    return out


def greedy_edges(a_id, b_id, d2, a_left: dict[int, int], b_left: dict[int, int]) -> list[tuple[int, int, int, int]]:
    """All edges in pair order, each taken while both ends have units. Mutates the units."""
    out = []
    order = np.lexsort((b_id, a_id, d2))
    for i, j, d in zip(a_id[order].tolist(), b_id[order].tolist(), d2[order].tolist(), strict=True):
        units = min(a_left[i], b_left[j])
        if units > 0:
            a_left[i] -= units
            b_left[j] -= units
            out.append((i, j, d, units))
    return out


def deferred_acceptance(a_id, b_id, d2, a_left: dict[int, int], b_left: dict[int, int], proposer: str = "a") -> list[tuple[int, int, int, int]]:
    """Propose and keep the better offers, with units on both sides: the independent form of the same assignment.

    Every proposer offers its units down its list; a receiver holds the best offers up to its units and returns the rest.
    """
    turned = proposer == "b"
    p_id, r_id, p_left, r_left = (b_id, a_id, b_left, a_left) if turned else (a_id, b_id, a_left, b_left)
    order = np.lexsort((b_id, a_id, d2))
    lists: dict[int, list[tuple]] = {}
    for i, j, d in zip(p_id[order].tolist(), r_id[order].tolist(), d2[order].tolist(), strict=True):
        lists.setdefault(i, []).append((d, j))
    at, units = dict.fromkeys(lists, 0), {i: p_left[i] for i in lists}
    held: dict[int, list[list]] = {}  # receiver -> heap of [negated key.., proposer, units], worst offer first
    total: dict[int, int] = {}
    waiting = [i for i in lists if units[i] > 0]
    while waiting:
        i = waiting.pop()
        while units[i] > 0 and at[i] < len(lists[i]):
            d, j = lists[i][at[i]]
            offers = held.setdefault(j, [])
            key = (-d, -j, -i) if turned else (-d, -i)
            free = r_left[j] - total.get(j, 0)
            if free > 0:
                n = min(free, units[i])
            elif offers and key > tuple(offers[0][:-2]):
                worst = heapq.heappop(offers)
                n = min(units[i], worst[-1])
                if worst[-1] > n:
                    heapq.heappush(offers, [*worst[:-1], worst[-1] - n])
                total[j] -= n
                if units[worst[-2]] == 0:
                    waiting.append(worst[-2])
                units[worst[-2]] += n
            else:
                at[i] += 1
                continue
            heapq.heappush(offers, [*key, i, n])
            total[j] = total.get(j, 0) + n
            units[i] -= n
    found: dict[tuple[int, int, int], int] = {}
    for j, offers in held.items():
        for o in offers:
            pair = (j, o[-2], -o[0]) if turned else (o[-2], j, -o[0])
            found[pair] = found.get(pair, 0) + o[-1]
    out = [(i, j, d, n) for (i, j, d), n in sorted(found.items())]
    for i, j, _, n in out:
        a_left[i] -= n
        b_left[j] -= n
    return out


def chain(a: Side, b: Side, fresh: bool = True, work: Work | None = None) -> list[tuple[int, int, int, int, int]]:
    """Follow nearest opponents from any point until two are nearest to each other, fix them, resume from the rest of the walk.

    ``fresh`` searches all free opponents anew at every step, beyond ``MOST_SCANNED`` points over a grid of them; otherwise every point keeps an incremental list over a grid,
    and removed opponents are only skipped in it.
    """
    work = work or Work()
    sides = (a, b)
    lists = None if fresh else [_Lists(a, b, 16, work), _Lists(b, a, 16, work)]
    anew = [Anew(b, work), Anew(a, work)] if fresh and len(a) + len(b) > MOST_SCANNED else None
    free = [np.flatnonzero(s.left > 0) for s in sides]
    drops = [0, 0]

    def nearest(s: int, i: int):
        if lists:
            head = lists[s].head(i)
            return (head[0], head[4]) if head else None
        own, other = sides[s], sides[1 - s]
        if anew:
            found = anew[s].nearest(int(own.x[i]), int(own.y[i]))
            return found[0] if found else None
        if drops[1 - s] > 32 and drops[1 - s] * 4 > len(free[1 - s]):
            free[1 - s], drops[1 - s] = free[1 - s][other.left[free[1 - s]] > 0], 0
        rows = free[1 - s]
        if drops[1 - s]:
            rows = rows[other.left[rows] > 0]
        if not len(rows):
            return None
        dx, dy = other.x[rows] - own.x[i], other.y[rows] - own.y[i]
        d2 = dx * dx + dy * dy
        work.distances += len(d2)
        low = d2.min()
        ties = rows[d2 == low]
        return int(low), int(ties[other.ids[ties].argmin()])

    out, walk = [], []
    seeds = iter(np.flatnonzero(a.left > 0)[np.argsort(a.ids[a.left > 0])].tolist())
    while True:
        if not walk:
            start = next((i for i in seeds if a.left[i] > 0), None)
            if start is None:
                break
            walk = [(0, start)]
        s, i = walk[-1]
        if sides[s].left[i] <= 0:
            walk.pop()
            continue
        hit = nearest(s, i)
        if hit is None:
            break
        d2, j = hit
        back = nearest(1 - s, j)
        if back[1] != i and (len(walk) < 2 or walk[-2] != (1 - s, j)):
            walk.append((1 - s, j))
            continue
        if back[1] != i:  # only a tie can send the walk back: the other end's choice is the closer in pair order
            walk.append((1 - s, j))
            continue
        ia, jb = (i, j) if s == 0 else (j, i)
        units = int(min(a.left[ia], b.left[jb]))
        a.left[ia] -= units
        b.left[jb] -= units
        drops[0] += a.left[ia] <= 0
        drops[1] += b.left[jb] <= 0
        out.append((ia, jb, d2, units, 1))
        if walk and sides[walk[-1][0]].left[walk[-1][1]] > 0:
            continue
        walk.pop()
        if walk and walk[-1] == (1 - s, j) and sides[1 - s].left[j] <= 0:
            walk.pop()
    work.confirmed += len(out)
    return out
