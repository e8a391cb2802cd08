"""Token-ID output in training order: fixed-stride binary shards addressed by a keyed permutation.

Documents are tokenised, each closed by an end mark, and laid end to end in the order of a hash of identifier and text, so the
stream is the same however the input is partitioned; the stream is cut every ``length`` tokens.  A Feistel network over the next even power of
two, keyed, and walked until it lands inside the range, sends sequence i of n to slot p(i), one to one.  Slots are dealt to partitions by
arithmetic, shards of ``shard_rows`` slots are filled in slot order, and every record has the same stride, so slot s is
found at byte (s mod shard_rows) * stride of shard s div shard_rows, and a reader resumes at any slot.

Hashes are uniform, so equal ranges of them hold about equal parts of the stream, and where each part begins follows from one sum a range.
Tokens travel compressed.  The vocabulary is read by the driver and sent along.

Defined cases: null and empty texts are an end mark alone; the last sequence is filled up with end marks; repeated rows are
written as often as they occur, next to each other; a null identifier hashes as such; strings that look like special tokens are ordinary
text; an empty table gives no shard; columns other than identifier and text are never read.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.llm.scratch import column, materialise
from pairjoin.llm.words import mix64

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Fixed value: the published splitting pattern of that vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
END = 50256
LENGTH, SHARD_ROWS, KEY, ROUNDS = 1024, 512, 20240607, 6
_SHARDS = "shard long, first_slot long, n_sequences int, n_tokens long, crc32 long, payload binary"


def half_bits(n: int) -> int:
    """Half the width in bits of the smallest even power of two that holds ``n`` slots."""
    return max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)


def _feistel(x: np.ndarray, half: int, key: int, forward: bool) -> np.ndarray:
    mask = np.uint64((1 << half) - 1)
    left, right = x >> np.uint64(half), x & mask
    for r in range(ROUNDS) if forward else reversed(range(ROUNDS)):
        salt = np.uint64((key * 0x9E3779B97F4A7C15 + (r + 1) * 0xD1B54A32D192ED03) & (2**64 - 1))
        if forward:
            left, right = right, left ^ (mix64(right + salt) & mask)
        else:
            left, right = right ^ (mix64(left + salt) & mask), left
    return (left << np.uint64(half)) | right


def permuted(index: np.ndarray, n: int, key: int = KEY, forward: bool = True) -> np.ndarray:
    """Slot of each sequence (or, backwards, sequence of each slot): a permutation of 0 .. n - 1."""
    half, out = half_bits(n), np.asarray(index).astype(np.uint64)
    todo = np.arange(len(out))
    while len(todo):
        out[todo] = _feistel(out[todo], half, key, forward)
        todo = todo[out[todo] >= np.uint64(n)]
    return out.astype(np.int64)


def encoder(vocabulary: bytes):
    """The tokenizer of a vocabulary file's bytes."""
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.splitlines())}
    return tiktoken.Encoding("byte-bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


def _tokenise(vocabulary):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = None
        for batch in batches:
            encode = encode or encoder(vocabulary.value).encode_ordinary
            for a in range(0, batch.num_rows, 256):
                cells = [np.array([*encode(t or ""), END], np.uint16) for t in batch.column(3).slice(a, 256).to_pylist()]
                keys = [batch.column(c).slice(a, 256) for c in range(3)]
                yield pa.RecordBatch.from_arrays([*keys, pa.array([len(c) for c in cells], pa.int64()), pa.array([_packed(c) for c in cells], pa.binary())], names=["place", "id", "tie", "n", "tokens"])

    return kernel


def _packed(tokens) -> bytes:
    return pa.Codec("zstd", compression_level=3).compress(memoryview(tokens).cast("B"), asbytes=True)


def _unpacked(cell, size: int):
    return pa.Codec("zstd").decompress(cell, decompressed_size=size, asbytes=True)


def token_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """``place, id, tie, n, tokens`` of each row: the three keys of its place in the stream, and the tokens as little-endian uint16, compressed."""
    with open(vocabulary, "rb") as f:
        model = docs.sparkSession.sparkContext.broadcast(f.read())
    name, text = column(id_col).cast("string"), F.coalesce(column(text_col), F.lit(""))
    rows = docs.select(F.shiftrightunsigned(F.xxhash64(name, text), 1).alias("place"), name.alias("id"), F.xxhash64(F.lit("tie"), text).alias("tie"), text.alias("text"))
    return rows.mapInArrow(words.released(_tokenise(model)), "place long, id string, tie long, n long, tokens binary")


def _range_of(place: Column, ranges: int) -> Column:
    """One of ``ranges`` equal ranges of the 63-bit places."""
    return F.shiftright(F.shiftright(place, 32) * F.lit(ranges).cast("long"), 31).cast("int")


def _cut(bases: dict[int, int], n_sequences: int, length: int, key: int, total: int):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, at = -1, 0
        for batch in batches:
            own, size = (batch.column(c).to_numpy() for c in (0, 1))
            start = np.empty(len(own), np.int64)
            for a, b in zip((heads := np.flatnonzero(np.r_[True, own[1:] != own[:-1]]).tolist()), [*heads[1:], len(own)], strict=True):
                if own[a] != now:
                    now, at = int(own[a]), bases[int(own[a])]
                start[a:b] = at + np.cumsum(size[a:b]) - size[a:b]
                at += int(size[a:b].sum())
            first, last = start // length, (start + size - 1) // length
            count = last - first + 1
            row = np.repeat(np.arange(len(start)), count)
            seq = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + first[row]
            lo = np.maximum(seq * length, start[row])
            hi = np.minimum((seq + 1) * length, start[row] + size[row])
            tokens, held, text, cells = batch.column(2), -1, b"", []
            for r, a, b in zip(row.tolist(), (lo - start[row]).tolist(), (hi - start[row]).tolist(), strict=True):
                if r != held:
                    held, text = r, _unpacked(tokens[r].as_buffer(), 2 * int(size[r]))
                cells.append(text[2 * a : 2 * b])
            for i in np.flatnonzero(hi == total):  # the stream's last piece is filled up
                cells[i] += np.full(n_sequences * length - total, END, np.uint16).tobytes()
            sizes = pa.array([len(c) for c in cells], pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(permuted(seq, n_sequences, key)), pa.array((lo - seq * length).astype(np.int32)), sizes, pa.array([_packed(c) for c in cells], pa.binary())], names=["slot", "at", "size", "piece"])

    return kernel


def _fill(length: int, shard_rows: int):
    stride = length * 2

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, buffer = None, bytearray()

        def close() -> pa.RecordBatch:
            n, rest = divmod(len(buffer), stride)
            if rest:
                raise ValueError(f"shard {shard} ends inside a record")
            body = bytes(buffer)
            return pa.RecordBatch.from_arrays([pa.array([shard], pa.int64()), pa.array([shard * shard_rows], pa.int64()), pa.array([n], pa.int32()), pa.array([n * length], pa.int64()), pa.array([zlib.crc32(body)], pa.int64()), pa.array([body], pa.binary())], names=["shard", "first_slot", "n_sequences", "n_tokens", "crc32", "payload"])

        for batch in batches:
            slots, sizes = batch.column(0).to_numpy(), batch.column(2).to_pylist()
            pieces = batch.column(3)
            for i, s in enumerate(slots // shard_rows):
                if s != shard:
                    if shard is not None:
                        yield close()
                    shard, buffer = int(s), bytearray()
                buffer += _unpacked(pieces[i].as_buffer(), sizes[i])
        if shard is not None:
            yield close()

    return kernel


def training_shards(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, length: int = LENGTH, shard_rows: int = SHARD_ROWS, key: int = KEY) -> DataFrame:
    """One row per shard: ``shard, first_slot, n_sequences, n_tokens, crc32, payload``."""
    spark = docs.sparkSession
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    tokens = materialise(token_table(docs, id_col, text_col, vocabulary), "tokens").withColumn("range", _range_of(F.col("place"), ranges))
    bases, total = {}, 0
    for r in tokens.groupBy("range").agg(F.sum("n").alias("n")).orderBy("range").collect():  # one row a range
        bases[r["range"]] = total
        total += r["n"]
    n = -(-total // length)
    shards = -(-n // shard_rows)
    if not n:
        return spark.createDataFrame([], _SHARDS)
    laid = tokens.repartitionById(ranges, F.col("range")).sortWithinPartitions("place", "id", "tie").select("range", "n", "tokens")
    cut = laid.mapInArrow(words.released(_cut(bases, n, length, key, total)), "slot long, at int, size int, piece binary")
    parts = min(shards, ranges)
    where = F.floor(F.floor(F.col("slot") / shard_rows) * parts / shards).cast("int")
    return cut.repartitionById(parts, where).sortWithinPartitions("slot", "at").mapInArrow(words.released(_fill(length, shard_rows)), _SHARDS)


def write_shards(docs: DataFrame, path: str, **options) -> DataFrame:
    """Write the shards as Parquet under ``path``, in order, and return a reader; a rerun overwrites."""
    training_shards(docs, **options).write.mode("overwrite").parquet(path)
    return docs.sparkSession.read.schema(_SHARDS).parquet(path)


def read_sequences(spark: SparkSession, path: str, first: int, count: int, length: int = LENGTH, shard_rows: int = SHARD_ROWS) -> np.ndarray:
    """``count`` sequences from slot ``first`` on; only the shards that hold them are read."""
    lo, hi = first // shard_rows, (first + count - 1) // shard_rows
    rows = spark.read.parquet(path).filter(F.col("shard").between(lo, hi)).select("shard", "payload").orderBy("shard").collect()
    flat = np.concatenate([np.frombuffer(r["payload"], np.uint16).reshape(-1, length) for r in rows]) if rows else np.zeros((0, length), np.uint16)
    return flat[first - lo * shard_rows :][:count]
