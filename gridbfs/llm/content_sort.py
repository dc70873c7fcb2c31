"""Exact duplicates by sorting contents.

1. Each task folds equal texts that it meets itself (a window of bounded bytes),
   so a text with very many copies leaves a task a few times, not once a copy.
2. Sampled splitters range-partition the normalised bytes (their beginning, then
   a hash of them all) and an external sort orders each range; equal texts are
   neighbours.
3. One pass compares each text in full with its neighbour and closes a group
   when they differ, keeping only the current text in memory.
4. Documents find their group by digest in a join whose hot keys Spark may split.

Defined cases: a null text is an empty text; the row with the largest (or, by
choice, the smallest) id stays; null ids never win over others; rows that repeat
an id inside a group share one verdict; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridbfs.llm.common import doc_text

FOLD_BYTES = 32 << 20
SPLIT_BYTES = 48
# A-Z to a-z, all other bytes as they are.
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_NONE = -(1 << 63)


def _rows(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int | None, bytes]]:
    for batch in batches:
        ids = batch.column(0).to_pylist()
        for i, text in zip(ids, batch.column(1).cast(pa.binary()), strict=True):
            yield i, text.as_py().translate(LOWER)


def _better(a: int | None, b: int | None, largest: bool) -> int | None:
    if a is None or b is None:
        return b if a is None else a
    return max(a, b) if largest else min(a, b)


def _folder(largest: bool):
    schema = pa.schema([("norm", pa.binary()), ("keep_id", pa.int64()), ("n", pa.int64())])

    def out(held: dict) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(list(held), pa.binary()), pa.array([v[0] for v in held.values()], pa.int64()), pa.array([v[1] for v in held.values()], pa.int64())],
            schema=schema,
        )

    def fold(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, list] = {}
        size = 0
        for i, norm in _rows(batches):
            if norm in held:
                x = held[norm]
                x[0], x[1] = _better(x[0], i, largest), x[1] + 1
                continue
            held[norm] = [i, 1]
            size += len(norm)
            if size >= FOLD_BYTES:
                yield out(held)
                held, size = {}, 0
        if held:
            yield out(held)

    return fold


def _closer(largest: bool):
    schema = pa.schema([("digest", pa.binary()), ("keep_id", pa.int64()), ("group_size", pa.int64())])

    def close(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, keep, n = None, None, 0
        for batch in batches:
            done: list[tuple] = []
            for norm, i, k in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                norm = norm.as_py()
                if norm == last:
                    keep, n = _better(keep, i, largest), n + k
                    continue
                if last is not None:
                    done.append((hashlib.sha256(last).digest(), keep, n))
                last, keep, n = norm, i, k
            if done:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*done, strict=True), schema, strict=True)], schema=schema)
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([c], f.type) for c, f in zip((hashlib.sha256(last).digest(), keep, n), schema, strict=True)], schema=schema)

    return close


def _digests(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [hashlib.sha256(norm).digest() for _, norm in _rows([batch])]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.binary())], names=["doc_id", "digest"])


def content_groups(docs: DataFrame, keep: str = "largest", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(digest, keep_id, group_size): one row for each different normalised text."""
    largest = keep == "largest"
    folded = doc_text(docs, id_col, text_col).mapInArrow(_folder(largest), "norm binary, keep_id long, n long")
    # Splitters are sampled from a short key: the driver never sees whole texts, and texts that share a long
    # beginning are told apart by a hash.  Equal texts have equal keys; the sort inside a range is on all bytes.
    keyed = folded.select(F.substring("norm", 1, SPLIT_BYTES).alias("head"), F.xxhash64("norm").alias("tail"), "norm", "keep_id", "n")
    ordered = keyed.repartitionByRange("head", "tail").sortWithinPartitions("head", "tail", "norm").select("norm", "keep_id", "n")
    return ordered.mapInArrow(_closer(largest), "digest binary, keep_id long, group_size long")


def exact_dedup(docs: DataFrame, keep: str = "largest", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for every row."""
    rows = doc_text(docs, id_col, text_col).mapInArrow(_digests, "doc_id long, digest binary")
    groups = content_groups(docs, keep, id_col, text_col)
    return rows.join(groups, "digest").select(
        "doc_id", "keep_id", "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )
