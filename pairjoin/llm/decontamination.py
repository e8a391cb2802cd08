"""Benchmark decontamination by latent semantic retrieval.

Words of the benchmark's items are the terms; their document frequencies are counted over the whole corpus, and
terms in over two percent of the documents weigh nothing (but every item keeps its eight rarest).  A randomised singular value
decomposition of the TF-IDF matrix of all items and of the passages of all documents gives the latent space: the product of its Gram
matrix with a random one is summed over partitions in one pass, the partial sums over groups of their rows, and the Nystroem formula takes the
singular vectors from it.

Then every document is searched whole: overlapping windows of growing sizes are projected, each item compared with those of at most
about twice its words (four at least), and windows whose cosine to an item reaches
``MIN_COSINE`` are candidates.  A candidate is confirmed by its longest common word subsequence with the item: at least 75 % of
the item's words, or at least 60 % if the window also holds the item's answer (its own column, else the item's last quarter).
Only the model travels: no candidate is shuffled.

The benchmark is taken in blocks of ``BLOCK_ITEMS``, each a model of bounded size, so its own size is not limited.

Defined cases: null and blank texts are never contaminated; blank items match nothing; repeated rows are judged alike and reported
each; a null identifier is reported as such; an empty corpus or benchmark gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.llm.scratch import column, materialise, received, shipped, text_key, without_texts

LEAST_WINDOW, LAPS = 4, 4  # words of the least window, windows over each word
FEW_WORDS = 16  # windows up to this are kept with one word that weighs
MAX_SHARE, ALWAYS = 0.02, 8
RANK, EXTRA = 128, 16
MIN_COSINE = 0.35
STRICT, LOOSE = 0.75, 0.6
BLOCK_ITEMS = 20_000
PASSAGE, PART_ROWS, LOTS = 64, 256, 64  # words of a passage that shapes the latent space, rows of a partial sum that travel together, lots they are added in first
_FOUND = "doc_id long, item_id long, cosine double, common int, item_words int, first_word long, last_word long"
_FILTER_BITS = 20


@dataclass
class Items:
    ids: np.ndarray
    own: list[np.ndarray]  # word hashes of each item
    answers: list[np.ndarray]
    vocabulary: np.ndarray  # sorted distinct word hashes
    kinds: list[np.ndarray]  # places in the vocabulary of each item's distinct words
    times: list[np.ndarray]  # and how often the item has them


@dataclass
class Latent:
    items: Items
    row_of: np.ndarray  # row of the table of each word of the vocabulary, -1 if it weighs nothing
    table: np.ndarray  # terms x rank, weights applied
    vectors: np.ndarray  # items x rank, of length one or zero
    scales: list[tuple[int, int]]  # window words, stride
    scale_of: np.ndarray


def _hashes(texts: list[str | None]) -> list[np.ndarray]:
    out = []
    for p in words.pieces(pa.array(texts, pa.string()), words.letter_words()):
        out += [p.hashes[a:b] for a, b in zip(p.first_word, p.first_word[1:], strict=False)]
    return out


def read_items(rows: list) -> Items:
    """From ``(item_id, text, answer or None)`` rows."""
    own = _hashes([r[1] for r in rows])
    given = _hashes([r[2] for r in rows])
    answers = [g if len(g) else w[-max(3, len(w) // 4) :] for g, w in zip(given, own, strict=True)]
    vocabulary = np.unique(np.concatenate([np.zeros(0, np.uint64), *own]))
    counted = [np.unique(w, return_counts=True) for w in own]
    return Items(np.array([r[0] for r in rows], np.int64), own, answers, vocabulary, [np.searchsorted(vocabulary, k) for k, _ in counted], [n for _, n in counted])


class _Finder:
    """Positions of given words in a stream of word hashes."""

    def __init__(self, known: np.ndarray):
        self.known = known
        self.maybe = np.zeros(1 << _FILTER_BITS, bool)
        self.maybe[(known >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)] = True

    def __call__(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.flatnonzero(self.maybe[(hashes >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)])
        if not len(at) or not len(self.known):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        term = np.minimum(np.searchsorted(self.known, hashes[at]), len(self.known) - 1)
        good = self.known[term] == hashes[at]
        return at[good], term[good]


def _frequencies(known: np.ndarray):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, counts, n = _Finder(known), np.zeros(len(known), np.int64), 0
        for batch in batches:
            for p in words.pieces(batch.column(0), words.letter_words()):
                at, term = find(p.hashes)
                text = np.searchsorted(p.first_word, at, "right") - 1
                once = np.unique(text * len(known) + term)
                counts += np.bincount(once % len(known), minlength=len(known))
                n += p.n
        yield pa.RecordBatch.from_arrays([pa.array(np.append(np.flatnonzero(counts), -1).astype(np.int32)), pa.array(np.append(counts[counts > 0], n))], names=["term", "n"])

    return kernel


def document_frequencies(texts: DataFrame, known: np.ndarray) -> tuple[np.ndarray, int]:
    """Documents with each known word, and all documents; the result is of the vocabulary's size."""
    rows = texts.select("text").mapInArrow(words.released(_frequencies(known)), "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).toArrow()
    term, n = rows["term"].to_numpy(), rows["n"].to_numpy()
    out = np.zeros(len(known), np.int64)
    out[term[term >= 0]] = n[term >= 0]
    return out, int(n[term < 0].sum())


def scales_for(longest: int) -> list[tuple[int, int]]:
    """Window words and strides up to the first that covers ``longest`` words wherever they stand; 4, 8, 12, 16, 24, 32, 48, ..."""
    out = [(LEAST_WINDOW, LEAST_WINDOW // LAPS)]
    while out[-1][0] - out[-1][1] < longest:
        width = out[-1][0]
        width = width * 3 // 2 if width & (width - 1) == 0 and width > LEAST_WINDOW else 2 * width if width == LEAST_WINDOW else width * 4 // 3
        out.append((width, width // LAPS))
    return out


def _windows(p: words.Piece, at: np.ndarray, text: np.ndarray, stride: int, least: int) -> tuple[np.ndarray, ...]:
    """Windows of ``LAPS`` strides with ``least`` hits or more, in order: text, first word in it, and their hits as a range of ``at``."""
    lap = int(np.diff(p.first_word).max(initial=0)) // stride + LAPS + 2  # window numbers per text
    # Numbered from LAPS - 1 on, so that windows that begin before a text's first block are of the same text.
    block = text * lap + (at - p.first_word[text]) // stride + LAPS - 1
    blocks = block[np.flatnonzero(np.r_[True, block[1:] != block[:-1]])]
    window = np.unique(blocks[:, None] - np.arange(LAPS)[None, :])
    lo, hi = np.searchsorted(block, window), np.searchsorted(block, window + LAPS)
    first = window % lap - (LAPS - 1)
    use = (hi - lo >= least) & (first >= 0)
    return window[use] // lap, first[use] * stride, lo[use], hi[use]


def _sums(rows: np.ndarray, heads: np.ndarray) -> np.ndarray:
    return np.add.reduceat(rows, heads, axis=0) if len(rows) else rows


def _range_part(terms: np.ndarray, basis: np.ndarray):
    """Partial sums A'(A basis) over a partition's passages."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = _Finder(terms)
        total = np.zeros((len(terms), basis.shape[1]))
        for batch in batches:
            for p in words.pieces(batch.column(0), words.letter_words()):
                at, term = find(p.hashes)
                text = np.searchsorted(p.first_word, at, "right") - 1
                passage = text * (len(p.hashes) // PASSAGE + 1) + (at - p.first_word[text]) // PASSAGE
                heads = np.flatnonzero(np.r_[True, passage[1:] != passage[:-1]]) if len(at) else np.zeros(0, np.int64)
                low = _sums(basis[term], heads)
                if len(at):
                    counts = np.diff(np.r_[heads, len(at)])
                    order = np.argsort(term, kind="stable")
                    first = np.flatnonzero(np.r_[True, term[order][1:] != term[order][:-1]])
                    total[term[order][first]] += np.add.reduceat(np.repeat(low, counts, axis=0)[order], first, axis=0)
        lot = TaskContext.get().partitionId() % LOTS
        for a in range(0, len(total), PART_ROWS):
            part = total[a : a + PART_ROWS]
            if part.any():
                yield _part(a, lot, part.ravel())

    return kernel


def _part(row: int, lot: int, values: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([row], pa.int32()), pa.array([lot], pa.int32()), words.list_array(values, np.array([0, len(values)]), pa.float64())], names=["row", "lot", "part"])


def _added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of the parts of equal rows and lots."""
    totals: dict[tuple[int, int], np.ndarray] = {}
    for batch in batches:
        for row, lot, part in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            values = part.values.to_numpy()
            totals[row, lot] = totals[row, lot] + values if (row, lot) in totals else values.copy()
    for (row, lot), values in totals.items():
        yield _part(row, lot, values)


def _summed(texts: DataFrame, terms: np.ndarray, basis: np.ndarray) -> np.ndarray:
    kind = "row int, lot int, part array<double>"
    parts = texts.select("text").mapInArrow(words.released(_range_part(terms, basis)), kind).repartition("row", "lot").mapInArrow(_added, kind)
    parts = parts.withColumn("lot", F.lit(0)).repartition("row").mapInArrow(_added, kind).toArrow()  # LOTS parts a row at most
    width = basis.shape[1]
    out = np.zeros((len(terms), width))
    for row, part in zip(parts["row"].to_pylist(), parts["part"], strict=True):
        values = part.values.to_numpy().reshape(-1, width)
        out[row : row + len(values)] = values
    return out


def singular_vectors(start: np.ndarray, reach: np.ndarray) -> np.ndarray:
    """Of a positive semidefinite G, largest first, from ``reach`` = G ``start``: those of reach (start' reach)^-1 reach'."""
    shift = 1e-12 * np.linalg.norm(reach)
    moved = reach + shift * start
    core = start.T @ moved
    values, turn = np.linalg.eigh((core + core.T) / 2)
    real = values > 1e-10 * max(values.max(), 1e-300)
    vectors, _, _ = np.linalg.svd(moved @ (turn[:, real] / np.sqrt(values[real])), full_matrices=False)
    return vectors


def fit(texts: DataFrame, items: Items, rank: int = RANK) -> Latent:
    """``texts(id, text)``; all of it is counted and shapes the latent space."""
    seen, n = document_frequencies(texts, items.vocabulary)
    weigh = seen <= MAX_SHARE * n
    for own in items.own:
        rows = np.searchsorted(items.vocabulary, np.unique(own))
        weigh[rows[np.lexsort((rows, seen[rows]))[:ALWAYS]]] = True
    terms = items.vocabulary[weigh]
    idf = np.log((1 + n) / (1 + seen[weigh])) + 1
    find = _Finder(terms)
    by_item = [np.sort(find(own)[1]) for own in items.own]

    def project(basis: np.ndarray) -> np.ndarray:
        return np.stack([(basis[t] * idf[t, None]).sum(0) if len(t) else np.zeros(basis.shape[1]) for t in by_item])

    rng = np.random.Generator(np.random.PCG64(29))
    width = min(rank + EXTRA, max(len(terms), 1))
    start = rng.standard_normal((len(terms), width))
    if len(terms):
        weighted = start * idf[:, None]
        reach = _summed(texts, terms, weighted)
        for t, low in zip(by_item, project(start), strict=True):
            np.add.at(reach, t, low)
        reach *= idf[:, None]
        basis = singular_vectors(start, reach)[:, :rank]
    else:
        basis = start
    vectors = project(basis)
    length = np.linalg.norm(vectors, axis=1, keepdims=True)
    vectors = np.divide(vectors, length, out=np.zeros_like(vectors), where=length > 0)
    sizes = np.array([len(w) for w in items.own])
    scales = scales_for(int(sizes.max(initial=0)))
    scale_of = np.searchsorted([s[0] - s[1] for s in scales], sizes)
    row_of = np.full(len(weigh), -1, np.int32)
    row_of[weigh] = np.arange(len(terms))
    return Latent(items, row_of, (basis * idf[:, None]).astype(np.float32), vectors.astype(np.float32), scales, scale_of)


def common_words(item: np.ndarray, text: np.ndarray) -> int:
    """Length of the longest common subsequence, bit-parallel over the item."""
    place: dict[int, int] = {}
    for k, h in enumerate(item.tolist()):
        place[h] = place.get(h, 0) | (1 << k)
    full = (1 << len(item)) - 1
    row = full
    for h in text.tolist():
        hit = row & place.get(h, 0)
        if hit:
            row = ((row + hit) | (row - hit)) & full
    return len(item) - row.bit_count()


def _search(p: words.Piece, model: Latent, find: _Finder) -> dict[tuple[int, int], tuple]:
    """Confirmed (text of the piece, item) pairs with their best window; ``find`` knows the items' vocabulary."""
    found: dict[tuple[int, int], tuple] = {}
    spots, word = find(p.hashes)
    weighs = model.row_of[word] >= 0
    at = spots[weighs]
    if not len(at):
        return found
    in_text = np.searchsorted(p.first_word, at, "right") - 1
    rows = model.table[model.row_of[word[weighs]]]
    # Sums of all hits so far: a window's is a difference of two. Rounding is made good by comparing a little below the threshold first.
    upto = np.zeros((len(at) + 1, rows.shape[1]), np.float64 if len(at) > 8192 else np.float32)
    np.cumsum(rows, axis=0, out=upto[1:])
    sizes = np.array([len(w) for w in model.items.own])
    for k, (width, stride) in enumerate(model.scales):
        mine = np.flatnonzero(model.scale_of == k)
        if not len(mine):
            continue
        # Only items of few words can be confirmed by a single word that weighs.
        text, first, lo, hi = _windows(p, at, in_text, stride, 1 if width <= FEW_WORDS else 2)
        heads = np.flatnonzero(np.r_[True, (lo[1:] != lo[:-1]) | (hi[1:] != hi[:-1])]) if len(lo) else lo
        ends = np.r_[heads[1:], len(lo)]  # windows of the same hits are compared once
        aims = np.ascontiguousarray(model.vectors[mine].T)
        for a in range(0, len(heads), 2048):
            own = heads[a : a + 2048]
            low = upto[hi[own]] - upto[lo[own]]
            length = np.sqrt(np.einsum("ij,ij->i", low, low))
            w, i = np.nonzero(low @ aims >= (MIN_COSINE - 1e-3) * length[:, None])
            times = ends[a + w] - own[w]
            v = np.repeat(own[w] - (np.cumsum(times) - times), times) + np.arange(times.sum())
            item = np.repeat(mine[i], times)
            t = text[v]
            begin = np.maximum(p.first_word[t], p.first_word[t] + first[v] - stride)
            end = np.minimum(p.first_word[t + 1], p.first_word[t] + first[v] + np.maximum(width, sizes[item]) + stride)
            for c in _plausible(model.items, word, np.searchsorted(spots, begin), np.searchsorted(spots, end), item, sizes).tolist():
                exact = rows[lo[v[c]] : hi[v[c]]].astype(float).sum(0)
                size = float(np.linalg.norm(exact))
                cosine = float(exact @ model.vectors[item[c]]) / size if size > 1e-12 else 0.0
                if cosine >= MIN_COSINE:
                    _confirm(p, model.items, int(t[c]), int(item[c]), int(begin[c]), int(end[c]), cosine, int(first[v[c]]), found)
    return found


def _plausible(items: Items, word: np.ndarray, begin: np.ndarray, end: np.ndarray, item: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Candidates whose words ``word[begin .. end]`` hold enough of the item's at all: no subsequence is longer than that."""
    out = []
    order = np.argsort(item, kind="stable")
    heads = np.flatnonzero(np.r_[True, item[order][1:] != item[order][:-1]]) if len(item) else order
    member = np.zeros(len(items.vocabulary), bool)
    for a, b in zip(heads, [*heads[1:], len(item)][: len(heads)], strict=True):
        own, which = order[a:b], int(item[order[a]])
        member[items.kinds[which]] = True
        if len(own) > 2:
            upto = np.concatenate([[0], np.cumsum(member[word])])
            bag = upto[end[own]] - upto[begin[own]]
        else:
            bag = np.array([member[word[x:y]].sum() for x, y in zip(begin[own], end[own], strict=True)])
        member[items.kinds[which]] = False
        for c in own[bag >= LOOSE * sizes[which]].tolist():  # and with no word counted more often than the item has it
            here = np.searchsorted(items.kinds[which], word[begin[c] : end[c]])
            here = here[items.kinds[which][np.minimum(here, len(items.kinds[which]) - 1)] == word[begin[c] : end[c]]]
            if np.minimum(np.bincount(here, minlength=len(items.kinds[which])), items.times[which]).sum() >= LOOSE * sizes[which]:
                out.append(c)
    return np.array(out, np.int64)


def _confirm(p: words.Piece, items: Items, t: int, item: int, lo: int, hi: int, cosine: float, first: int, found: dict) -> None:
    """Note a candidate window in ``found`` if its words hold the item in order, and it is the best so far."""
    own, near = items.own[item], p.hashes[lo:hi]
    common = common_words(own, near)
    if common < LOOSE * len(own):
        return
    answer = items.answers[item]
    if common < STRICT * len(own) and common_words(answer, near) < len(answer):
        return
    best = found.get((t, item))
    new = (common, cosine, -first, len(own), int(lo - p.first_word[t]), int(hi - p.first_word[t]))
    if best is None or new > best:
        found[t, item] = new


def _finding(model):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        latent = received(model)
        find = _Finder(latent.items.vocabulary)
        for batch in batches:
            for p in words.pieces(batch.column(1), words.letter_words()):
                hits = sorted(_search(p, latent, find).items())
                if hits:
                    ids = batch.column(0).take(pa.array([p.first + t for (t, _), _ in hits]))
                    yield pa.RecordBatch.from_arrays(
                        [ids, pa.array([int(latent.items.ids[i]) for (_, i), _ in hits]), pa.array([h[1] for _, h in hits]), pa.array([h[0] for _, h in hits], pa.int32()), pa.array([h[3] for _, h in hits], pa.int32()), pa.array([h[4] for _, h in hits]), pa.array([h[5] for _, h in hits])],
                        names=["doc_id", "item_id", "cosine", "common", "item_words", "first_word", "last_word"],
                    )

    return kernel


def _leaking(model):
    """``hash, bytes`` of the texts that hold an item."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        latent = received(model)
        find = _Finder(latent.items.vocabulary)
        for batch in batches:
            for p in words.pieces(batch.column(2), words.letter_words()):
                hits = pa.array(sorted({p.first + t for t, _ in _search(p, latent, find)}), pa.int64())
                if len(hits):
                    yield pa.RecordBatch.from_arrays([batch.column(c).take(hits) for c in (0, 1)], names=["hash", "bytes"])

    return kernel


def _models(texts: DataFrame, benchmark: DataFrame, rank: int) -> Iterator:
    """A broadcast model for each block of items."""
    answer = F.col("answer").cast("string") if "answer" in benchmark.columns else F.lit(None).cast("string")
    rows, spark = [], texts.sparkSession
    stream = benchmark.select(F.col("item_id").cast("long"), "text", answer.alias("answer")).filter("item_id is not null").orderBy("item_id", "text").toLocalIterator()
    for r in stream:
        rows.append(tuple(r))
        if len(rows) == BLOCK_ITEMS:
            yield shipped(spark, fit(texts, read_items(rows), rank))
            rows = []
    if rows:
        yield shipped(spark, fit(texts, read_items(rows), rank))


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", rank: int = RANK) -> DataFrame:
    """One row per (row of ``docs``, item) confirmed: identifiers, cosine, common words, item words, window."""
    texts = docs.select(column(id_col).cast("long").alias("id"), column(text_col).alias("text"))
    out = [texts.mapInArrow(words.released(_finding(m)), _FOUND) for m in _models(texts, benchmark, rank)]
    if not out:
        return docs.sparkSession.createDataFrame([], _FOUND)
    result = out[0]
    for more in out[1:]:
        result = result.unionByName(more)
    return result


def clean_documents(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", rank: int = RANK) -> DataFrame:
    """The rows of ``docs`` that hold no item, all columns kept.

    Whether one does follows from its text alone, so leaking texts are written by their keys and taken out by them.
    """
    key = text_key(column(text_col))
    texts = docs.select(key["hash"].alias("hash"), key["bytes"].alias("bytes"), column(text_col).alias("text"))
    for m in _models(texts, benchmark, rank):
        leaks = texts.mapInArrow(words.released(_leaking(m)), "hash long, bytes int").distinct()
        docs = without_texts(docs, materialise(leaks, "leaking-texts"), text_col)
    return docs
