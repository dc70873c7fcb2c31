"""Balanced shards: minimax contiguous partition of ordered atomic groups.

Texts are ordered by a 64-bit hash; the rows of one hash are a group, so equal
texts are never parted.  Wanted is the smallest capacity at which a greedy
left-to-right fill of whole groups needs no more than the given number of
shards; there the cuts are made.

The driver never sees all groups.  It starts from the sizes of 2**FIRST_BITS
ranges of the hash.  Allowed to cut inside ranges, a binary search finds a
capacity that no partition of the groups can beat.  If its fill cuts a range
that holds more than one group, that range and its neighbours are opened to
ranges of FINER_BITS more bits, and the search is repeated; a fill that cuts
between groups only is the answer.  A round opens at most (n_shards - 1) *
(2 * NEAR + 1) ranges, so what the driver holds does not grow with the table.
Places inside a shard come from small cells, never from one window over a shard.

Only built-in column functions run on the rows.  Defined cases: a null text has
size 8 and shares the group of the empty text; null ids are placed like any
other; repeated rows each get a slot; shards may stay empty.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from itertools import accumulate
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.sources.scratch import materialize

FIRST_BITS = 16
FINER_BITS = 6
NEAR = 8
OVERHEAD = 8
CELL_ROWS = 100_000


class Range(NamedTuple):
    """Hashes that share ``bits`` leading bits: the first of them (unsigned), their bytes and whether they are one group."""

    start: int
    bits: int
    size: int
    single: bool


def fill(ends: list[int], single: list[bool], capacity: int, n_shards: int) -> list[int]:
    """Bytes before the end of each shard; ranges of more than one group may be cut anywhere."""
    reached, at = [], 0
    for _ in range(n_shards):
        k = bisect_right(ends, at + capacity)
        if k == len(ends):
            at = ends[-1]
        elif single[k]:
            at = max(at, ends[k - 1] if k else 0)
        else:
            at += capacity
        reached.append(at)
    return reached


def smallest_capacity(ranges: list[Range], n_shards: int) -> tuple[int, list[int]]:
    """The smallest capacity whose fill takes all bytes, and where the fill ends each shard."""
    ends, single = list(accumulate(r.size for r in ranges)), [r.single for r in ranges]
    if not ends:
        return 0, [0] * n_shards
    low, high = -(-ends[-1] // n_shards), ends[-1]
    while low < high:
        mid = (low + high) // 2
        if fill(ends, single, mid, n_shards)[-1] == ends[-1]:
            high = mid
        else:
            low = mid + 1
    return low, fill(ends, single, low, n_shards)


def _prefix(bits: int) -> Column:
    return F.shiftrightunsigned("h", 64 - bits) if bits < 64 else F.col("h")


def _ranges(keys: DataFrame, bits: int) -> list[Range]:
    rows = keys.groupBy(_prefix(bits).alias("p")).agg(F.sum("size").alias("size"), (F.min("h") == F.max("h")).alias("single")).collect()
    return [Range((r["p"] % (1 << bits)) << (64 - bits), bits, r["size"], r["single"]) for r in rows]


def cuts(keys: DataFrame, n_shards: int) -> list[int]:
    """Unsigned hash of the first group of each shard but the first; ``keys`` (h, size) is a written table."""
    ranges = sorted(_ranges(keys, FIRST_BITS))
    while True:
        _, reached = smallest_capacity(ranges, n_shards)
        ends = list(accumulate(r.size for r in ranges))
        at = [bisect_left(ends, x) for x in reached[:-1] if x]  # the range that each cut ends or splits
        split = [k for k, x in zip(at, [x for x in reached[:-1] if x], strict=True) if x != ends[k]]
        if not split:
            starts = [r.start for r in ranges] + [1 << 64]
            return [starts[bisect_left(ends, x) + 1] if x else starts[0] for x in reached[:-1]]
        wanted = {j for k in split for j in range(max(0, k - NEAR), min(len(ranges), k + NEAR + 1)) if not ranges[j].single}
        finer = [r for j, r in enumerate(ranges) if j not in wanted]
        for bits in sorted({ranges[j].bits for j in wanted}):
            # a bounded list: see above
            own = [((ranges[j].start >> (64 - bits)) - (1 << 64 if bits == 64 and ranges[j].start >> 63 else 0),) for j in wanted if ranges[j].bits == bits]
            table = keys.sparkSession.createDataFrame(own, "p long")
            finer += _ranges(keys.withColumn("p", _prefix(bits)).join(F.broadcast(table), "p").drop("p"), min(64, bits + FINER_BITS))
        ranges = sorted(finer)


def shard_by_bytes(docs: DataFrame, n_shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot): shards of near-equal bytes with whole groups."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    keys = materialize(
        docs.select(
            F.col(id_col).cast("long").alias("doc_id"),
            (F.octet_length(text) + OVERHEAD).cast("long").alias("size"),
            F.crc32(text).alias("text_crc32"),
            F.xxhash64(text).alias("h"),
            F.monotonically_increasing_id().alias("row"),
        ),
        "shard-keys",
    )
    low = -(1 << 63)
    place = F.col("h").bitwiseXOR(F.lit(low))  # signed order of this is the unsigned order of the hash
    shard = F.lit(0)
    for first in cuts(keys, n_shards):
        if first < 1 << 64:
            shard = shard + (place >= F.lit(first + low)).cast("int")
    cells = max(8, -(-keys.count() // (n_shards * CELL_ROWS)))
    placed = keys.withColumn("shard", shard).withColumn("cell", F.pmod(F.xxhash64("row"), F.lit(cells)).cast("int"))
    before = Window.partitionBy("shard").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    offsets = placed.groupBy("shard", "cell").agg(F.count("*").alias("n")).select(
        "shard", "cell", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first")
    )
    numbered = placed.withColumn("nth", F.row_number().over(Window.partitionBy("shard", "cell").orderBy("row")) - 1)
    return numbered.join(offsets, ["shard", "cell"]).select(
        "doc_id", "size", "text_crc32", "shard", (F.col("first") + F.col("nth")).cast("long").alias("slot")
    )
