"""Quality by regularised quadratic discriminant analysis over document statistics.

Sixteen transformed statistics of the whole text are standardised; each class gets its mean and a covariance
shrunk towards the pooled one and towards a multiple of the identity.  Cholesky factors are computed once, when the model is
fitted; a score is the logistic of the difference of the two log-densities, tempered by the number of statistics.

Fitting needs only counts, sums and outer products per class, summed over all labelled rows, so no sample is drawn.

Defined cases: null and blank texts have all statistics 0 and are scored like any other; unlabelled rows and null
labels are not learnt from; if a class has no labelled row, every score is 0.5; repeated rows count as often as they occur;
an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.llm.folds import remainder
from pairjoin.llm.scratch import column, materialise, text_key, without_texts

STATISTICS = ("words", "length", "length_spread", "upper", "symbols", "shouts", "bars", "repeats", "distinct", "top", "digits", "lines", "short", "capitals", "pauses", "pairs")
N = len(STATISTICS)
TOWARDS_POOLED, TOWARDS_ROUND = 0.05, 0.01


def _byte_table(chars: bytes) -> np.ndarray:
    table = np.zeros(256, np.int64)
    table[list(chars)] = 1
    return table


_UPPER = _byte_table(bytes(range(65, 91)))
_DIGIT = _byte_table(bytes(range(48, 58)))
_SYMBOL = _byte_table(b"#$%&*+/<=>@\\^_`{|}~[]")
_SHOUT = _byte_table(b"!?")
_PAUSE = _byte_table(b".,;:!?")
_BREAK = _byte_table(b"\n")


def statistics(piece: words.Piece) -> np.ndarray:
    """Texts x 16 matrix."""
    counts = np.diff(piece.first_word)
    sizes = np.maximum(np.diff(piece.borders), 1).astype(float)
    n = np.maximum(counts, 1).astype(float)

    def bytes_of(table: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(table[piece.data])])
        return (total[piece.borders[1:]] - total[piece.borders[:-1]]) / sizes

    def over_words(values: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0.0], np.cumsum(values, dtype=float)])
        return (total[piece.first_word[1:]] - total[piece.first_word[:-1]]) / n

    h, size = piece.hashes, (piece.ends - piece.starts).astype(float)
    inner = np.ones(len(h), bool)  # the word before is of the same text
    inner[piece.first_word[:-1][counts > 0]] = False
    again = np.zeros(len(h), bool)
    again[1:] = h[1:] == h[:-1]
    pair = np.zeros(len(h), np.uint64)
    pair[1:] = words.mix64(h[1:] + h[:-1] * np.uint64(3))
    mean = over_words(size)
    distinct, top, pairs = np.zeros(piece.n), np.zeros(piece.n), np.zeros(piece.n)
    for t in np.flatnonzero(counts):
        a, b = piece.first_word[t], piece.first_word[t + 1]
        _, each = np.unique(h[a:b], return_counts=True)
        distinct[t], top[t] = len(each), each.max()
        pairs[t] = len(np.unique(pair[a + 1 : b])) if b - a > 1 else 1
    first, final = piece.data[piece.starts], piece.data[piece.ends - 1]
    out = np.stack(
        [
            np.log1p(counts),
            np.log1p(mean),
            np.log1p(np.sqrt(np.maximum(over_words(size * size) - mean * mean, 0))),
            np.sqrt(bytes_of(_UPPER)),
            np.sqrt(bytes_of(_SYMBOL)),
            np.sqrt(bytes_of(_SHOUT)),
            np.sqrt(over_words((first == 124) & (size == 1))),
            np.sqrt(over_words(again & inner)),
            np.log1p(distinct) / np.log1p(n),
            np.sqrt(top / n),
            np.sqrt(bytes_of(_DIGIT)),
            np.sqrt(bytes_of(_BREAK) * sizes / n),
            np.sqrt(over_words(size <= 3)),
            np.sqrt(over_words(_UPPER[first])),
            np.sqrt(over_words(_PAUSE[final])),
            np.log1p(pairs) / np.log1p(np.maximum(n - 1, 1)),
        ],
        axis=1,
    )
    out[counts == 0] = 0
    return out


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    plain = words.white_space_words()
    for batch in batches:
        for p in words.pieces(batch.column(3), plain):
            stats = statistics(p)
            named = [batch.column(c).slice(p.first, p.n) for c in range(3)]
            yield pa.RecordBatch.from_arrays([*named, words.list_array(stats.ravel(), np.arange(p.n + 1) * N, pa.float64())], names=["id", "hash", "bytes", "stats"])


def document_statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, hash, bytes, stats`` of each row: all a model ever sees of a document, and what its text is told apart by."""
    key = text_key(column(text_col))
    rows = docs.select(column(id_col).cast("long").alias("id"), key["hash"].alias("hash"), key["bytes"].alias("bytes"), column(text_col).alias("text"))
    return rows.mapInArrow(words.released(_measure), "id long, hash long, bytes int, stats array<double>")


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, N)


def _sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    n, first, second = np.zeros(2), np.zeros((2, N)), np.zeros((2, N, N))
    for batch in batches:
        x, y = _matrix(batch.column(0)), batch.column(1).to_numpy(zero_copy_only=False)
        for c in (0, 1):
            own = x[y == c]
            n[c] += len(own)
            first[c] += own.sum(0)
            second[c] += own.T @ own
    flat = np.concatenate([n, first.ravel(), second.ravel()])
    if n.sum():
        yield pa.RecordBatch.from_arrays([words.list_array(flat, np.array([0, len(flat)]), pa.float64())], names=["sums"])


@dataclass
class Discriminant:
    mean: np.ndarray  # 2 x N, standardised
    factor: np.ndarray  # 2 inverse Cholesky factors
    offset: np.ndarray  # 2 log priors less half log determinants
    centre: np.ndarray
    scale: np.ndarray

    def log_odds(self, stats: np.ndarray) -> np.ndarray:
        z = (stats - self.centre) / self.scale
        density = []
        for c in (0, 1):
            away = (z - self.mean[c]) @ self.factor[c].T
            density.append(self.offset[c] - 0.5 * np.einsum("ij,ij->i", away, away))
        return density[1] - density[0]

    def score(self, stats: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.log_odds(stats) / N, -30, 30)))


def fit(labelled: DataFrame) -> Discriminant | None:
    """From ``stats, label`` rows; None if a class is missing."""
    parts = labelled.filter("label in (0, 1)").select("stats", F.col("label").cast("int")).mapInArrow(words.released(_sums), "sums array<double>")
    rows = parts.select(F.posexplode("sums").alias("k", "v")).groupBy("k").agg(F.sum("v").alias("v")).orderBy("k").collect()  # fixed number of rows
    if not rows:
        return None
    flat = np.array([r["v"] for r in rows])
    n, first, second = flat[:2], flat[2 : 2 + 2 * N].reshape(2, N), flat[2 + 2 * N :].reshape(2, N, N)
    if n.min() < 1:
        return None
    centre = first.sum(0) / n.sum()
    spread = np.diag(second.sum(0)) / n.sum() - centre**2
    scale = np.sqrt(np.maximum(spread, 1e-6))
    mean = (first / n[:, None] - centre) / scale
    scatter = np.stack([(second[c] - np.outer(first[c], first[c]) / n[c]) / np.outer(scale, scale) for c in (0, 1)])
    pooled = scatter.sum(0) / n.sum()
    factors, offset = [], []
    for c in (0, 1):
        toward = max(TOWARDS_POOLED, N / (N + n[c]))
        cov = (1 - toward) * scatter[c] / n[c] + toward * pooled
        cov = (1 - TOWARDS_ROUND) * cov + TOWARDS_ROUND * max(np.trace(cov) / N, 1e-3) * np.eye(N)
        chol = np.linalg.cholesky(cov)
        factors.append(np.linalg.inv(chol))
        offset.append(np.log(n[c] / n.sum()) - np.log(np.diag(chol)).sum())
    return Discriminant(mean, np.stack(factors), np.array(offset), centre, scale)


def _scorer(model: Discriminant | None):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = _matrix(batch.column(3))
            score = model.score(x) if model else np.full(len(x), 0.5)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in range(3)), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["doc_id", "hash", "bytes", "score", "predicted"])

    return kernel


def _scored(docs: DataFrame, labels: DataFrame, folds: int, held_out: int, id_col: str, text_col: str, label_col: str) -> DataFrame:
    stats = materialise(document_statistics(docs, id_col, text_col), "quality-stats")
    known = labels.select(column(id_col).cast("long").alias("id"), column(label_col).alias("label")).filter(remainder(F.col("id"), folds) != held_out)
    model = fit(stats.join(known, "id").select("stats", "label"))
    return stats.mapInArrow(words.released(_scorer(model)), "doc_id long, hash long, bytes int, score double, predicted int")


def quality_scores(docs: DataFrame, labels: DataFrame, folds: int = 3, held_out: int = 1, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """``doc_id, held_out, score, predicted`` of each row; labels of the held-out fold are never read."""
    scored = _scored(docs, labels, folds, held_out, id_col, text_col, label_col)
    return scored.select("doc_id", (remainder(F.col("doc_id"), folds) == held_out).alias("held_out"), "score", "predicted")


def good_documents(docs: DataFrame, labels: DataFrame, folds: int = 3, held_out: int = 1, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """The rows of ``docs`` that the classifier accepts, all columns kept.

    A score follows from the text alone, so rejected texts are written by their keys and taken out by them.
    """
    rejected = _scored(docs, labels, folds, held_out, id_col, text_col, label_col).filter("predicted = 0").select("hash", "bytes").distinct()
    return without_texts(docs, materialise(rejected, "quality-rejected"), text_col)
