"""Near-duplicate groups by circulant MinHash, banding, and exact Jaccard verification.

Two permutations make the whole signature: the first sends a shingle to a slot of a ring, the second, a
table over the ring, is read at the slot shifted circularly by 0 .. 127.  A shingle's 128 values are
therefore one contiguous window of the table.  Signatures are cut into 32 bands of four; at a similarity of
0.75 a pair shares a band with probability 1 - 5e-6.

Texts with the same words form one class, and only a class's smallest identifier is banded.  Every member of a band
is compared with the band's smallest one, then with the one that has the fewest shingles of its own; pairs of a band that are then still in
different components are compared as well, so no link is given up for a star.  Not verified are only pairs that cannot
reach the threshold, as too few of their shingles occur in any other document of an open band, and pairs whose one-bit signatures differ in
over 44 of 128 places (seven standard deviations at the threshold); all others are, on their full shingle sets.

Defined cases: null or blank texts have an empty set, are linked with nothing and are their own component; a
text of fewer than five words has its whole sequence as its only shingle; a row with a null identifier gets a null component
unless a copy of it has an identifier; rows that repeat an identifier are one node; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.plans.components import components
from pairjoin.llm.scratch import broadcast_if_small, column, materialise

K_WORDS = 5
RING = 1 << 20
COORDS, BANDS = 128, 32
BIT_GAP = 44
RARE = 64  # holders of a rare shingle, and rare shingles carried with a document, at most
_BLOCK = 1 << 15
_SIGNED = "id long, class_a long, class_b long, n_shingles long, bits_a long, bits_b long, bands array<long>"


def ring_table(seed: int = 7) -> np.ndarray:
    """The second permutation, extended so that every circular window is contiguous."""
    turn = np.random.Generator(np.random.PCG64(seed)).permutation(RING).astype(np.int32)
    return np.concatenate([turn, turn[: COORDS - 1]])


def slots(hashes: np.ndarray) -> np.ndarray:
    """The first permutation: a bijection of 64-bit hashes, folded onto the ring."""
    return (words.mix64(hashes ^ np.uint64(0xA5A5F00DC0FFEE11)) >> np.uint64(44)).astype(np.int64)


def signatures(shingle_hashes: np.ndarray, borders: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Texts x 128 minima; a text without shingles has ``RING`` everywhere."""
    windows = np.lib.stride_tricks.sliding_window_view(table, COORDS)
    at, owner = slots(shingle_hashes), np.repeat(np.arange(len(borders) - 1), np.diff(borders))
    out = np.full((len(borders) - 1, COORDS), RING, np.int32)
    for a in range(0, len(at), _BLOCK):
        who = owner[a : a + _BLOCK]
        heads = np.flatnonzero(np.r_[True, who[1:] != who[:-1]])
        low = np.minimum.reduceat(windows[at[a : a + _BLOCK]], heads, axis=0)
        out[who[heads]] = np.minimum(out[who[heads]], low)
    return out


def band_keys(signature: np.ndarray) -> np.ndarray:
    rows = signature.reshape(len(signature), BANDS, COORDS // BANDS).astype(np.uint64)
    key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93), rows.shape[:2]).copy()
    for j in range(rows.shape[2]):
        key = words.mix64(key + rows[:, :, j])
    return key.view(np.int64)


def class_hashes(piece: words.Piece) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each text's word sequence."""
    counts = np.diff(piece.first_word)
    place = np.arange(len(piece.hashes)) - np.repeat(piece.first_word[:-1], counts)
    full = np.flatnonzero(counts)
    out = []
    for factor in (0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9):
        value = np.zeros(piece.n, np.uint64)
        if len(full):
            terms = words.mix64(piece.hashes + (place.astype(np.uint64) + np.uint64(1)) * np.uint64(factor))
            value[full] = np.add.reduceat(terms, piece.first_word[full])
        out.append(words.mix64(value + counts.astype(np.uint64)).view(np.int64))
    return out[0], out[1]


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table, plain = ring_table(), words.white_space_words()
    for batch in batches:
        for p in words.pieces(batch.column(1), plain, 1 << 18):
            hashes, borders = words.shingles(p, K_WORDS)
            sizes = np.array([len(np.unique(hashes[a:b])) for a, b in zip(borders, borders[1:], strict=False)], np.int64)
            sig = signatures(hashes, borders, table)
            bits = np.packbits((words.mix64(sig.astype(np.uint64)) >> np.uint64(63)).astype(np.uint8), axis=1).view(">u8").astype(np.uint64).view(np.int64)
            keys = band_keys(sig)
            keys = keys[sizes > 0]
            ends = np.concatenate([[0], np.cumsum(np.where(sizes > 0, BANDS, 0))])
            a, b = class_hashes(p)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(p.first, p.n), pa.array(a), pa.array(b), pa.array(sizes), pa.array(bits[:, 0].copy()), pa.array(bits[:, 1].copy()), words.list_array(keys.ravel(), ends, pa.int64())],
                names=["id", "class_a", "class_b", "n_shingles", "bits_a", "bits_b", "bands"],
            )


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    plain = words.white_space_words()
    for batch in batches:
        for p in words.pieces(batch.column(1), plain, 1 << 19):
            hashes, borders = words.shingles(p, K_WORDS)
            each = [np.unique(hashes[a:b]) for a, b in zip(borders, borders[1:], strict=False)]
            ends = np.concatenate([[0], np.cumsum([len(x) for x in each])])
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(p.first, p.n), words.list_array(np.concatenate(each).view(np.int64), ends, pa.int64())], names=["id", "items"])


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs whose full sets meet the threshold, as ``a, b``."""
    left = sets.select(F.col("id").alias("a"), F.col("items").alias("left_items"))
    right = sets.select(F.col("id").alias("b"), F.col("items").alias("right_items"))
    both = pairs.join(left, "a").join(right, "b")
    shared = F.size(F.array_intersect("left_items", "right_items"))
    both = both.select("a", "b", shared.alias("shared"), (F.size("left_items") + F.size("right_items") - shared).alias("all"))
    return both.filter(F.col("shared") * 100 >= F.col("all") * percent).select("a", "b").distinct()


def _open_bands(bands: DataFrame, roots: DataFrame) -> DataFrame:
    """Rows of the bands whose members are of several components, with their root."""
    rooted = bands.join(roots, "id", "left").withColumn("root", F.coalesce("root", "id"))
    mixed = rooted.groupBy("band").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).filter("r0 < r1").select("band")
    return rooted.join(mixed, "band", "left_semi")


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75) -> DataFrame:
    """One row per input row: ``doc_id, n_shingles, class_id, component_id, kept``."""
    source = docs.select(column(id_col).cast("long").alias("id"), column(text_col).alias("text"))
    signed = materialise(source.mapInArrow(words.released(_sign), _SIGNED), "signatures")
    classes = signed.filter("n_shingles > 0").groupBy("class_a", "class_b").agg(F.min("id").alias("class_id"))
    member = materialise(signed.select("id", "class_a", "class_b", "n_shingles").join(classes, ["class_a", "class_b"], "left").drop("class_a", "class_b"), "classes")
    heads = member.filter("class_id is not null").select(F.col("class_id").alias("id")).distinct()
    banded = signed.filter("n_shingles > 0").join(heads, "id", "left_semi")
    short = banded.groupBy("id").agg(F.min("n_shingles").alias("low"), F.max("n_shingles").alias("high"), F.count(F.lit(1)).alias("n_rows"), *[F.when(F.min(c) == F.max(c), F.min(c)).alias(c) for c in ("bits_a", "bits_b")])
    spread = banded.select("id", F.explode("bands").alias("band"))
    shared = spread.groupBy("band").agg(F.min("id").alias("least"), F.max("id").alias("most")).filter("least < most").drop("most")
    bands = materialise(spread.join(shared, "band").join(short, "id"), "bands")

    gap = lambda x, y: F.bit_count(F.col(f"{x}bits_a").bitwiseXOR(F.col(f"{y}bits_a"))) + F.bit_count(F.col(f"{x}bits_b").bitwiseXOR(F.col(f"{y}bits_b")))
    fits = lambda x, y: (F.col(f"{x}high") * 100 >= F.col(f"{y}low") * percent) & (F.col(f"{y}high") * 100 >= F.col(f"{x}low") * percent) & F.coalesce(gap(x, y) <= BIT_GAP, F.lit(True))
    star = bands.filter("id <> least").select("id", "least", "low", "high", "bits_a", "bits_b").distinct()
    center = short.select(F.col("id").alias("least"), *[F.col(c).alias(f"c_{c}") for c in ("low", "high", "bits_a", "bits_b")])
    star = star.join(center, "least").filter(fits("", "c_")).select(F.col("least").alias("a"), F.col("id").alias("b")).distinct()
    star = materialise(star, "star-pairs")
    wanted = materialise(bands.select("id").distinct(), "band-ids")
    sets = materialise(source.join(broadcast_if_small(wanted), "id", "left_semi").mapInArrow(words.released(_sets), "id long, items array<long>"), "sets")
    links = materialise(_confirmed(star, sets, percent), "star-links")
    roots = components(links)

    # Bands that still hold several components. Shingles that few of their documents have bound the similarity of all pairs:
    # one that no other has is in no intersection, and short lists of rare ones can be intersected while pairs are formed.
    rooted = _open_bands(bands.drop("least"), roots)
    items = sets.join(rooted.select("id").distinct(), "id", "left_semi").select("id", F.explode("items").alias("item"))
    few = items.groupBy("item").agg(F.count(F.lit(1)).alias("holders")).filter(F.col("holders") <= RARE)
    rare = items.join(few, "item").groupBy("id").agg(F.count_if(F.col("holders") == 1).alias("own"), F.count(F.lit(1)).alias("n_rare"), F.collect_list("item").alias("rare"))
    single = F.col("n_rows") == 1  # the shingles of repeated rows count repeatedly as rare ones
    rooted = rooted.join(rare, "id", "left").withColumns(
        {
            "common": F.col("high") - F.when(single, F.coalesce("own", F.lit(0))).otherwise(F.lit(0)),
            "often": F.when(single & (F.coalesce("n_rare", F.lit(0)) <= RARE), F.col("high") - F.coalesce("n_rare", F.lit(0))),
            "rare": F.when(single & (F.coalesce("n_rare", F.lit(0)) <= RARE), F.coalesce("rare", F.array().cast("array<bigint>"))),
        }
    )
    rooted = materialise(rooted.filter(F.col("common") * 100 >= F.col("low") * percent).drop("own", "n_rare", "n_rows", "root"), "open-bands")
    reach = lambda most: most * 100 >= (F.col("x_low") + F.col("y_low") - most) * percent
    shared_rare = F.least("x_often", "y_often") + F.size(F.array_intersect("x_rare", "y_rare"))
    near = (F.col("x_root") != F.col("y_root")) & reach(F.least("x_common", "y_common")) & fits("x_", "y_") & F.coalesce(reach(shared_rare), F.lit(True))
    cols = ["id", "root", "low", "high", "bits_a", "bits_b", "common", "often", "rare"]
    seen = star
    for step in ("centre", "rest"):
        rows = materialise(_open_bands(rooted, roots), f"{step}-bands")
        y = rows.select("band", *[F.col(c).alias(f"y_{c}") for c in cols])
        x = rows.select("band", *[F.col(c).alias(f"x_{c}") for c in cols])
        if step == "centre":
            first = F.struct((F.col("x_high") - F.col("x_common")).alias("own"), *[F.col(f"x_{c}") for c in cols])
            x = x.groupBy("band").agg(F.min(first).alias("c")).select("band", *[F.col(f"c.x_{c}").alias(f"x_{c}") for c in cols])
            pairs = x.join(y, "band").filter(near)
        else:
            pairs = x.join(y, "band").filter((F.col("x_id") < F.col("y_id")) & near)
        pairs = pairs.select(F.least("x_id", "y_id").alias("a"), F.greatest("x_id", "y_id").alias("b")).distinct().join(seen, ["a", "b"], "left_anti")
        pairs = materialise(pairs, f"{step}-pairs")
        seen = seen.unionByName(pairs)
        more = materialise(_confirmed(pairs, sets, percent), f"{step}-links")
        if more.take(1):
            links = links.unionByName(more)
            roots = components(links)

    out = member.join(roots.select(F.col("id").alias("class_id"), "root"), "class_id", "left")
    component = F.coalesce("root", "class_id", "id")
    return out.select(F.col("id").alias("doc_id"), "n_shingles", "class_id", component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75) -> DataFrame:
    """One document of each component, with all its columns; rows with a null identifier stay."""
    out = near_groups(docs, id_col, text_col, percent).filter("not kept").select(F.col("doc_id").alias("__gone")).distinct()
    out = materialise(out, "near-copies")
    return docs.join(broadcast_if_small(out), column(id_col) == F.col("__gone"), "left_anti")
