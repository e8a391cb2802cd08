"""Toxicity by a convolutional text classifier over hashed word embeddings.

A word is the sum of four hashed embeddings: two of the whole word and two of its first bytes.  Filters of widths one, two
and three slide over the whole text, each filter's maximum feeds a logistic unit.  The network is trained in numpy
by Adagrad, first on a bounded lot of labelled texts (``positives`` and ``negatives`` rows and ``SAMPLE_BYTES`` of encoded
words at most, in the order of a hash of the identifier, whole texts); gradients reach only the words that a maximum was taken at, and in every
epoch a random share of the words is left out, so that no single word is all the network learns of a text.  Where the lot is not all
labelled texts, replicas of that network go on over all of them, each over its share of the rows, and what they moved is averaged by rows.  One quarter of the texts
is kept out of training (if the lot's quarter holds 400 toxic texts) and sets, all of its rows counted, a threshold for each language, the language being read off
the text's own function words; a score is the logistic of the distance to that threshold.

Defined cases: null and blank texts, and texts without letters, have all maxima 0; unlabelled rows and null labels are not learnt
from; an identifier with both labels counts as toxic; of rows that repeat an identifier each can be in the sample; if a class has no labelled row, every score is the share of the other (0 or 1), 0.5 without any label; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.llm.folds import remainder
from pairjoin.llm.scratch import broadcast_if_small, column, materialise, received, shipped

BUCKETS, DIM, FILTERS, WIDTHS = 1 << 16, 12, 8, (1, 2, 3)
UNITS = FILTERS * len(WIDTHS)
HEADS = (4, 5)  # bytes
TABLES, LEFT_OUT = 2 + len(HEADS), 0.3
POSITIVES, NEGATIVES, STEPS = 4000, 8000, 1600
SAMPLE_BYTES = 128 << 20
REPLICA_ROWS = 20_000  # labelled texts that one replica goes over
SLOTS = 32  # pieces that the buckets of replicas are averaged in
STEP = 64  # of a logit, in counts for thresholds

# Frequent function words of four languages.
FUNCTION_WORDS = {
    "en": ["the", "of", "and", "to", "is", "that", "was", "for", "with", "it", "be", "this", "are", "by"],
    "fr": ["le", "les", "des", "et", "est", "dans", "une", "pour", "qui", "sur", "avec", "au", "du", "pas"],
    "de": ["der", "die", "und", "das", "den", "nicht", "mit", "ist", "ein", "eine", "zu", "von", "auf", "dem"],
    "es": ["el", "los", "las", "del", "por", "con", "para", "una", "es", "como", "y", "se", "lo", "al"],
}
LANGUAGES = ("none", *FUNCTION_WORDS)
_LANG_BITS = 20


def _word_hashes(texts: list[str]) -> np.ndarray:
    column = pa.array(texts)
    return np.concatenate([p.hashes for p in words.pieces(column, words.letter_words())])


def language_table() -> np.ndarray:
    table = np.zeros(1 << _LANG_BITS, np.int8)
    for k, own in enumerate(FUNCTION_WORDS.values(), 1):
        table[(_word_hashes(own) >> np.uint64(64 - _LANG_BITS)).astype(np.int64)] = k
    return table


def language_of(piece: words.Piece, table: np.ndarray) -> np.ndarray:
    """0 if no function word occurs, else 1 + the language with most of them (the first of equals)."""
    hit = table[(piece.hashes >> np.uint64(64 - _LANG_BITS)).astype(np.int64)]
    counts = np.zeros((piece.n, len(LANGUAGES)), np.int64)
    for k in range(1, len(LANGUAGES)):
        total = np.concatenate([[0], np.cumsum(hit == k)])
        counts[:, k] = total[piece.first_word[1:]] - total[piece.first_word[:-1]]
    return counts.argmax(1)


def word_ids(piece: words.Piece) -> np.ndarray:
    """Words x ``TABLES`` bucket numbers."""
    out = np.empty((len(piece.hashes), TABLES), np.int32)
    out[:, 0] = piece.hashes & np.uint64(BUCKETS - 1)
    out[:, 1] = (piece.hashes >> np.uint64(24)) & np.uint64(BUCKETS - 1)
    if len(piece.hashes):
        for k, size in enumerate(HEADS, 2):
            heads = words._hash(piece.data, piece.starts, np.minimum(piece.ends, piece.starts + size))
            out[:, k] = heads & np.uint64(BUCKETS - 1)
    return out


@dataclass
class ConvNet:
    tables: np.ndarray  # TABLES x BUCKETS x DIM
    filters: list[np.ndarray]  # per width: width x DIM x FILTERS
    bias: np.ndarray  # UNITS
    out: np.ndarray  # UNITS
    out_bias: float
    thresholds: np.ndarray = field(default_factory=lambda: np.zeros(len(LANGUAGES)))
    seen: dict | None = None  # sums of squared slopes, while it is trained

    @classmethod
    def fresh(cls, seed: int = 3) -> ConvNet:
        rng = np.random.Generator(np.random.PCG64(seed))
        normal = lambda *shape, s: (rng.standard_normal(shape) * s).astype(np.float32)
        return cls(normal(TABLES, BUCKETS, DIM, s=0.1), [normal(w, DIM, FILTERS, s=0.4) for w in WIDTHS], np.zeros(UNITS, np.float32), normal(UNITS, s=0.3), 0.0)

    def activations(self, ids: np.ndarray, left: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Embedded words, and words x units responses; ``left`` is the number of words to the text's end, itself included."""
        x = self.tables[0][ids[:, 0]]
        for k in range(1, TABLES):
            x += self.tables[k][ids[:, k]]
        wide = x @ np.concatenate([f.transpose(1, 0, 2).reshape(DIM, -1) for f in self.filters], axis=1)
        acts = np.empty((len(x), UNITS), np.float32)
        at = 0
        for k, w in enumerate(WIDTHS):
            own = acts[:, k * FILTERS : (k + 1) * FILTERS]
            own[:] = wide[:, at : at + FILTERS]
            for j in range(1, w):
                part = wide[j:, at + j * FILTERS : at + (j + 1) * FILTERS] * (left[: len(x) - j, None] > j)
                own[: len(x) - j] += part
            at += w * FILTERS
        return x, acts

    def logits(self, ids: np.ndarray, first_word: np.ndarray) -> np.ndarray:
        pooled = np.zeros((len(first_word) - 1, UNITS), np.float32)
        counts = np.diff(first_word)
        full = np.flatnonzero(counts)
        if len(full):
            _, acts = self.activations(ids, words_left(first_word))
            pooled[full] = np.maximum(np.maximum.reduceat(acts, first_word[full], axis=0) + self.bias, 0)
        return pooled @ self.out + self.out_bias


def words_left(first_word: np.ndarray) -> np.ndarray:
    counts = np.diff(first_word)
    return np.repeat(first_word[1:], counts) - np.arange(first_word[0], first_word[-1])


@dataclass
class Gradients:
    """Of the weighted cross-entropy of a batch; embeddings by word (a row of ``rows`` per word position met)."""

    out: np.ndarray
    out_bias: float
    bias: np.ndarray
    filters: list[np.ndarray]
    words: np.ndarray
    rows: np.ndarray


def gradients(net: ConvNet, ids: np.ndarray, first: np.ndarray, labels: np.ndarray, weight: np.ndarray) -> Gradients:
    """Of ``sum(weight * cross-entropy)`` over the texts ``first[i] .. first[i + 1]`` of ``ids``."""
    n, left = len(labels), words_left(first)
    x, acts = net.activations(ids, left)
    place, top = np.zeros((n, UNITS), np.int64), np.full((n, UNITS), -1.0, np.float32)
    for r in np.flatnonzero(np.diff(first)):
        place[r] = first[r] + acts[first[r] : first[r + 1]].argmax(0)
        top[r] = acts[place[r], np.arange(UNITS)]
    raw = np.where(np.diff(first)[:, None] > 0, top + net.bias, -1)
    pooled = np.maximum(raw, 0)
    p = 1 / (1 + np.exp(-np.clip(pooled @ net.out + net.out_bias, -30, 30)))
    slope = ((p - labels) * weight).astype(np.float32)
    unit = slope[:, None] * net.out[None, :] * (raw > 0)
    filters, spots, rows = [], [np.zeros(0, np.int64)], [np.zeros((0, DIM), np.float32)]
    for k, w in enumerate(WIDTHS):
        g, at = unit[:, k * FILTERS : (k + 1) * FILTERS], place[:, k * FILTERS : (k + 1) * FILTERS]
        own = np.zeros_like(net.filters[k])
        for j in range(w if len(x) else 0):
            here = np.minimum(at + j, len(x) - 1)
            live = g * (left[np.minimum(at, len(x) - 1)] > j)
            own[j] = np.einsum("bf,bfd->df", live, x[here])
            spot = np.nonzero(live)
            spots.append(here[spot])
            rows.append(live[spot][:, None] * net.filters[k][j].T[spot[1]])
        filters.append(own)
    return Gradients(pooled.T @ slope, float(slope.sum()), unit.sum(0), filters, np.concatenate(spots), np.concatenate(rows))


def train(ids: list[np.ndarray], labels: np.ndarray, epochs: int | None = None, batch: int = 32, rate: float = 0.15, seed: int = 5) -> ConvNet:
    """Adagrad on cross-entropy, both classes weighing the same; without ``epochs``, as many as make ``STEPS`` steps, 6 to 60."""
    epochs = epochs or min(60, max(6, STEPS * batch // max(len(ids), 1)))
    net, rng = ConvNet.fresh(), np.random.Generator(np.random.PCG64(seed))
    weight = class_weights(labels, labels.mean())
    net.seen = {"tables": np.full((TABLES, BUCKETS), 1e-2, np.float32), "filters": [np.full(f.shape, 1e-2, np.float32) for f in net.filters], "bias": np.full(UNITS, 1e-2), "out": np.full(UNITS, 1e-2), "out_bias": 1e-2}
    for _ in range(epochs):
        _epoch(net, ids, labels, weight, rng.permutation(len(ids)), rng, batch, rate)
    return net


def class_weights(labels: np.ndarray, share: float) -> np.ndarray:
    return np.where(labels == 1, 0.5 / max(share, 1e-9), 0.5 / max(1 - share, 1e-9))


def _epoch(net: ConvNet, ids: list[np.ndarray], labels: np.ndarray, weight: np.ndarray, order: np.ndarray, rng: np.random.Generator, batch: int = 32, rate: float = 0.15) -> None:
    seen = net.seen
    for a in range(0, len(order), batch):
        own = order[a : a + batch]
        met = [ids[i][rng.random(len(ids[i])) >= LEFT_OUT] for i in own]
        first, flat = np.concatenate([[0], np.cumsum([len(x) for x in met])]), np.concatenate(met)
        g = gradients(net, flat, first, labels[own], weight[own] / len(own))
        for c in range(TABLES):
            buckets, inverse = np.unique(flat[g.words, c], return_inverse=True)
            total = np.zeros((len(buckets), DIM), np.float32)
            np.add.at(total, inverse, g.rows)
            seen["tables"][c][buckets] += (total**2).mean(1)
            net.tables[c][buckets] -= rate * total / np.sqrt(seen["tables"][c][buckets])[:, None]
        for k, own_filter in enumerate(g.filters):
            _step(net.filters[k], own_filter, seen["filters"][k], rate)
        _step(net.bias, g.bias, seen["bias"], rate)
        _step(net.out, g.out, seen["out"], rate)
        seen["out_bias"] += g.out_bias**2
        net.out_bias -= rate * g.out_bias / np.sqrt(seen["out_bias"])


def _step(value: np.ndarray, slope: np.ndarray, seen: np.ndarray, rate: float) -> None:
    seen += slope**2
    value -= (rate * slope / np.sqrt(seen)).astype(value.dtype)


def best_threshold(logits: np.ndarray, labels: np.ndarray, weight: np.ndarray) -> float:
    """The cut of least weighted error, in the middle of the widest gap that reaches it."""
    order = np.argsort(logits)
    z, y, w = logits[order], labels[order], weight[order]
    wrong = np.concatenate([[(w * (y == 0)).sum()], (w * (y == 0)).sum() + np.cumsum(np.where(y == 1, w, -w))])
    edges = np.concatenate([[z[0] - 2], z, [z[-1] + 2]])
    gap = np.where(wrong <= wrong.min() + 1e-9, np.diff(edges), -1)
    k = int(gap.argmax())
    return float((edges[k] + edges[k + 1]) / 2)


def _encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    letters, langs = words.letter_words(), language_table()
    for batch in batches:
        for p in words.pieces(batch.column(0), letters):
            ids = word_ids(p).astype(np.uint16)
            packed = ids.tobytes()
            cells = [packed[a * 2 * TABLES : b * 2 * TABLES] for a, b in zip(p.first_word, p.first_word[1:], strict=False)]
            named = [batch.column(c).slice(p.first, p.n) for c in (1, 2)]
            yield pa.RecordBatch.from_arrays([pa.array(cells, pa.binary()), *named, pa.array(language_of(p, langs).astype(np.int32))], names=["ids", "label", "key", "lang"])


def _sample(docs: DataFrame, known: DataFrame, positives: int, negatives: int) -> pa.Table:
    """``ids, label, lang`` of the sample: bounded in rows by class and in bytes as a whole."""
    key = F.xxhash64("id", F.lit(11))
    limits = ((1, positives), (0, negatives))
    chosen = [known.filter(f"label = {c}").orderBy(key, "id").limit(most) for c, most in limits]
    # At most positives + negatives identifiers: a bound that does not grow with the data.
    texts = docs.join(F.broadcast(chosen[0].unionByName(chosen[1])), "id").select("text", F.col("label").cast("int"), F.xxhash64("id", F.lit(11), "text").alias("key"))
    encoded = materialise(texts.mapInArrow(words.released(_encode), "ids binary, label int, key long, lang int"), "toxicity-sample")
    picked = set()
    for c, most in limits:  # as many as there is room for, in the order of their keys
        room = SAMPLE_BYTES // 2
        for r in encoded.filter(f"label = {c}").select("key", F.octet_length("ids").alias("size")).orderBy("key").limit(most).collect():
            if r["size"] <= room and r["key"] not in picked:
                room -= r["size"]
                picked.add(r["key"])
    if len(picked) < encoded.count():
        keys = docs.sparkSession.createDataFrame([(k,) for k in sorted(picked)], "key long")
        encoded = encoded.join(F.broadcast(keys), "key", "left_semi").dropDuplicates(["key"])
    return encoded.select("ids", "label", "lang").toArrow()


def fit(docs: DataFrame, known: DataFrame, positives: int = POSITIVES, negatives: int = NEGATIVES) -> ConvNet | float:
    """``docs(id, text)``, ``known(id, label)``. A number is the constant score where a class is missing."""
    known = known.filter("label in (0, 1)").groupBy("id").agg(F.max("label").alias("label"))
    total = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    got = _sample(docs, known, positives, negatives)
    labels, langs = got["label"].to_numpy(), got["lang"].to_numpy()
    if not len(labels) or labels.min() == labels.max():
        return float(labels[0]) if len(labels) else 0.5
    ids = [np.frombuffer(x.as_buffer(), np.uint16).reshape(-1, TABLES) for x in got["ids"]]
    key = np.array([hash_bytes(x) for x in ids])
    order = np.argsort(key, kind="stable")  # Spark's row order is not ours to rely on
    ids, labels, langs, key = [ids[i] for i in order], labels[order], langs[order], key[order]
    held = key % 4 == 0
    if (labels[held] == 1).sum() < 400 or len(set(labels[held])) < 2 or len(set(labels[~held])) < 2:
        held[:] = False  # too few to spare: the threshold is then set on the rows trained on
    net = train([x for x, h in zip(ids, held, strict=True) if not h], labels[~held])
    most = total.get(0, 0) + total.get(1, 0)
    if len(ids) < most:
        return _from_all(docs, known, net, total, bool(held.any()))
    net.seen = None
    use = held if held.any() else ~held
    first = np.concatenate([[0], np.cumsum([len(x) for x, u in zip(ids, use, strict=True) if u])])
    logits = np.concatenate([net.logits(ids[i].astype(np.int32), np.array([0, len(ids[i])])) for i in np.flatnonzero(use)]) if len(first) > 1 else np.zeros(0)
    share = {c: total.get(c, 0) / max((labels == c).sum(), 1) for c in (0, 1)}
    weight = np.where(labels[use] == 1, share[1], share[0])
    common = best_threshold(logits, labels[use], weight)
    for k in range(len(LANGUAGES)):
        own = langs[use] == k
        both = own.sum() >= 40 and 0 < labels[use][own].sum() < own.sum()
        net.thresholds[k] = best_threshold(logits[own], labels[use][own], weight[own]) if both else common
    return net


def _small_parts(net: ConvNet) -> np.ndarray:
    return np.concatenate([*[f.ravel() for f in net.filters], net.bias, net.out, [net.out_bias]]).astype(np.float64)


def _refiner(model, share: float, spare: bool):
    """What a replica moved: by slot of buckets its rows, the buckets and their moves; the last slot holds the other parameters."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net, start = received(model), received(model)
        letters, rng, n = words.letter_words(), np.random.Generator(np.random.PCG64(7)), 0
        for batch in batches:
            for p in words.pieces(batch.column(0), letters, 1 << 18):
                ids = [x.astype(np.uint16) for x in np.split(word_ids(p), p.first_word[1:-1])]
                labels = batch.column(1).slice(p.first, p.n).to_numpy()
                use = np.array([i for i, x in enumerate(ids) if not spare or hash_bytes(x) % 4], np.int64)
                _epoch(net, ids, labels, class_weights(labels, share), use, rng)
                n += len(use)
        if not n:
            return
        moved = (net.tables - start.tables).reshape(-1, DIM)
        at = np.flatnonzero(moved.any(1))
        cuts = np.searchsorted(at, np.arange(SLOTS + 1) * (len(moved) // SLOTS))
        rows = [(k, n, at[a:b].astype(np.int32).tobytes(), moved[at[a:b]].tobytes()) for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)) if b > a]
        rows.append((SLOTS, n, b"", (_small_parts(net) - _small_parts(start)).tobytes()))
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["slot", "n", "at", "moved"])

    return kernel


def _averaged(table: pa.Table) -> pa.Table:
    """The moves of one slot, averaged by rows over the replicas that made any."""
    slot, rows = table["slot"][0].as_py(), sorted((r["n"], r["at"], r["moved"]) for r in table.to_pylist())
    if slot == SLOTS:
        at, mean = b"", np.average([np.frombuffer(m) for _, _, m in rows], axis=0, weights=[n for n, _, _ in rows]).tobytes()
    else:
        spots = np.concatenate([np.frombuffer(a, np.int32) for _, a, _ in rows])
        each = np.concatenate([np.frombuffer(m, np.float32).reshape(-1, DIM) for _, _, m in rows])
        weight = np.repeat([float(n) for n, _, _ in rows], [len(a) // 4 for _, a, _ in rows])
        found, back = np.unique(spots, return_inverse=True)
        total = np.zeros((len(found), DIM))
        np.add.at(total, back, each * weight[:, None])
        at, mean = found.tobytes(), (total / np.bincount(back, weight)[:, None]).astype(np.float32).tobytes()
    return pa.table({"slot": pa.array([slot], pa.int32()), "at": pa.array([at], pa.binary()), "moved": pa.array([mean], pa.binary())})


def _counter(model, spare: bool):
    """Rows by language, label and logit, of those that set thresholds."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = received(model)
        letters, langs = words.letter_words(), language_table()
        for batch in batches:
            for p in words.pieces(batch.column(0), letters, 1 << 18):
                ids = word_ids(p)
                use = np.array([not spare or hash_bytes(x.astype(np.uint16)) % 4 == 0 for x in np.split(ids, p.first_word[1:-1])])
                z = np.round(np.clip(net.logits(ids, p.first_word), -1e6, 1e6) * STEP).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(language_of(p, langs)[use].astype(np.int32)), batch.column(1).slice(p.first, p.n).filter(pa.array(use)), pa.array(z[use])], names=["lang", "label", "z"])

    return kernel


def _from_all(docs: DataFrame, known: DataFrame, net: ConvNet, total: dict[int, int], spare: bool) -> ConvNet:
    """``net`` after replicas of it have gone over all labelled texts, with thresholds from counts over all of them; ``spare``: but a quarter for the thresholds."""
    spark, n = docs.sparkSession, sum(total.values())
    named = broadcast_if_small(materialise(known.select("id", F.col("label").cast("int").alias("label")), "toxicity-labels"))
    rows = docs.join(named, "id").select("text", "label", F.xxhash64("id", F.lit(11), "text").alias("key"))
    dealt = rows.repartition(-(-n // REPLICA_ROWS), "key").sortWithinPartitions("key", "label").select("text", "label")
    moved = materialise(dealt.mapInArrow(words.released(_refiner(shipped(spark, net), total.get(1, 0) / n, spare)), "slot int, n long, at binary, moved binary"), "toxicity-replicas")
    flat = net.tables.reshape(-1, DIM)
    small = np.zeros(0)
    for r in moved.groupBy("slot").applyInArrow(_averaged, "slot int, at binary, moved binary").collect():  # as large as the network
        if r["slot"] == SLOTS:
            small = _small_parts(net) + np.frombuffer(r["moved"])
        else:
            flat[np.frombuffer(r["at"], np.int32)] += np.frombuffer(r["moved"], np.float32).reshape(-1, DIM)
    if len(small):
        parts = np.split(small, np.cumsum([*[f.size for f in net.filters], UNITS, UNITS]))
        net.filters = [v.reshape(f.shape).astype(np.float32) for v, f in zip(parts, net.filters, strict=False)]
        net.bias, net.out, net.out_bias = parts[-3].astype(np.float32), parts[-2].astype(np.float32), float(parts[-1][0])
    net.seen = None
    counts = rows.select("text", "label").mapInArrow(words.released(_counter(shipped(spark, net), spare)), "lang int, label int, z long")
    got = materialise(counts.groupBy("lang", "label", "z").agg(F.count(F.lit(1)).alias("n")), "toxicity-counts").orderBy("z", "label", "lang").toArrow()  # by distinct logit
    lang, label, z, times = (got[c].to_numpy() for c in ("lang", "label", "z", "n"))
    z, times = z / STEP, times.astype(float)
    if not len(z):
        return net
    common = best_threshold(z, label, times)
    for k in range(len(LANGUAGES)):
        own = lang == k
        both = times[own].sum() >= 40 and len(set(label[own])) == 2
        net.thresholds[k] = best_threshold(z[own], label[own], times[own]) if both else common
    return net


def hash_bytes(x: np.ndarray) -> int:
    import zlib

    return zlib.crc32(x.tobytes())


def _scorer(model):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = received(model)
        letters, langs = words.letter_words(), language_table()
        for batch in batches:
            for p in words.pieces(batch.column(1), letters, 1 << 18):
                if isinstance(net, float):
                    score = np.full(p.n, net)
                else:
                    z = net.logits(word_ids(p), p.first_word) - net.thresholds[language_of(p, langs)]
                    score = 1 / (1 + np.exp(-np.clip(z.astype(float), -30, 30)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(p.first, p.n), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return kernel


def toxicity_scores(docs: DataFrame, labels: DataFrame, folds: int = 5, held_out: int = 0, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", positives: int = POSITIVES, negatives: int = NEGATIVES) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of each row; labels of the held-out fold are never read."""
    source = docs.select(column(id_col).cast("long").alias("id"), column(text_col).alias("text"))
    known = labels.select(column(id_col).cast("long").alias("id"), column(label_col).alias("label")).filter(remainder(F.col("id"), folds) != held_out)
    model = shipped(docs.sparkSession, fit(source, known, positives, negatives))  # fixed size
    scored = source.mapInArrow(words.released(_scorer(model)), "doc_id long, score double, predicted int")
    return scored.select("doc_id", (remainder(F.col("doc_id"), folds) == held_out).alias("held_out"), "score", "predicted")
