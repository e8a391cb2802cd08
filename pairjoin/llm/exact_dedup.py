"""Exact deduplication by content sort.

Rows are range-partitioned by sampled splitters over the normalised bytes, sorted externally inside each
partition, and every text is compared in full with its neighbour.  The splitters see the first 32 code
points, a 64-bit hash of the whole text, and the identifier, so that a driver-side sample stays small and
a group of any size is dealt over as many partitions as its rows need.  Runs that touch a partition's
border are merged afterwards: at most two for each partition.

Defined cases: null text counts as empty; a null identifier ranks below all others; rows that repeat an
identifier and text are all reported, and all marked kept if theirs is the identifier that stays; an
empty table gives an empty result; columns other than the two named are never read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairjoin.llm import words
from pairjoin.llm.scratch import column, materialise
from pairjoin.llm.words import byte_view

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_NO_ID = np.iinfo(np.int64).min
_RUNS = "id long, text_sha256 string, run_id long, run_rows long, head boolean, edge boolean"


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only; null becomes empty. Pure ASCII texts take the faster built-in."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, _UPPER, _LOWER))


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest") -> DataFrame:
    """One row per input row: ``doc_id, keep_id, group_size, kept, text_sha256``.

    ``keep`` says which identifier of a group of equal texts stays: ``smallest`` or ``largest``.
    """
    if keep not in ("smallest", "largest"):
        raise ValueError("keep is 'smallest' or 'largest'")
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(column(id_col).cast("long").alias("id"), ascii_lower(column(text_col)).alias("norm"))
    rows = rows.withColumns({"start": F.substring("norm", 1, 32), "digest": F.xxhash64("norm")})
    ordered = rows.repartitionByRange(parts, "start", "digest", "id").sortWithinPartitions("start", "digest", "norm", "id")
    runs = materialise(ordered.select("id", "norm").mapInArrow(words.released(_run_kernel(keep == "largest")), _RUNS), "runs")
    best = F.max if keep == "largest" else F.min
    # Two runs for each partition at most, so the broadcast is bounded by the number of partitions.
    edges = runs.filter("edge and head").groupBy("text_sha256").agg(best("run_id").alias("edge_id"), F.sum("run_rows").alias("edge_rows"))
    joined = runs.join(F.broadcast(edges), "text_sha256", "left")
    keep_id = F.coalesce("edge_id", "run_id")
    return joined.select(
        F.col("id").alias("doc_id"),
        keep_id.alias("keep_id"),
        F.coalesce("edge_rows", "run_rows").alias("group_size"),
        F.col("id").eqNullSafe(keep_id).alias("kept"),
        "text_sha256",
    )


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest") -> DataFrame:
    """The rows of ``docs`` whose identifier stays, with all their columns."""
    stay = exact_groups(docs, id_col, text_col, keep).filter("kept").select(F.col("doc_id").alias("__stay")).distinct()
    return docs.join(stay, column(id_col).eqNullSafe(F.col("__stay")), "left_semi")


def _run_kernel(largest: bool):
    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []  # identifiers of the open run
        last = None  # its text
        first_run = True

        def close(ids: np.ndarray, digest: str, edge: bool) -> pa.RecordBatch:
            real = ids[ids != _NO_ID]
            best = int(real.max() if largest else real.min()) if len(real) else None
            n = len(ids)
            return pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64(), mask=ids == _NO_ID), pa.array([digest] * n, pa.string()), pa.array([best] * n, pa.int64()), pa.array(np.full(n, n, np.int64)), pa.array(np.arange(n) == 0), pa.array(np.full(n, edge))],
                names=["id", "text_sha256", "run_id", "run_rows", "head", "edge"],
            )

        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            ids = pc.fill_null(batch.column(0), _NO_ID).to_numpy(zero_copy_only=False)
            texts = batch.column(1)
            new = np.ones(n, bool)
            if n > 1:
                new[1:] = ~pc.equal(texts.slice(1), texts.slice(0, n - 1)).to_numpy(zero_copy_only=False)
            offs, data = byte_view(texts)
            whole = lambda i: data[offs[i] : offs[i + 1]].tobytes()
            new[0] = last is None or whole(0) != last
            at = np.flatnonzero(new)
            until = np.append(at[1:], n)
            done = []
            before = at[0] if len(at) else n
            if before:
                held.append(ids[:before])
            for a, b in zip(at, until, strict=True):
                if held:
                    done.append(close(np.concatenate(held), digest, first_run))  # noqa: F821
                    first_run = False
                last = whole(a)
                digest = hashlib.sha256(last).hexdigest()
                held = [ids[a:b]]
            if done:
                yield from pa.Table.from_batches(done).combine_chunks().to_batches()
        if held:
            yield close(np.concatenate(held), digest, True)

    return kernel
