"""Coding of fold tuples: variable-length deltas of the frontier vertex, four-byte local ids of the neighbour.

A packet is the run of tuples of one sender and receiver, in the order of
(u, local id); it is decodable by itself: its first u is absolute, the others are
distances to the one before.  A value is coded in groups of seven bits, low
group first, the top bit of a byte telling that another follows.

Byte counts need no encoder: ``vlq_len`` is a column expression.
"""

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.grid import GridSpec

CODECS = ("raw", "local", "delta", "vlq", "vlq_sorted")
PACKET_EDGES = 4096
_PACKET_DDL = "level int, snd_i int, snd_j int, rcv_i int, rcv_j int, packet long, n int, payload binary"


# ------------------------------------------------------------------ bytes


def vlq_len(x: Column) -> Column:
    """Bytes of a coded value."""
    out = F.lit(9)
    for k in range(8, 0, -1):
        out = F.when(x < F.lit(1 << 7 * k), k).otherwise(out)
    return out.cast("long")


def vlq_encode_array(values: np.ndarray) -> bytes:
    """Coded bytes of unsigned values, all groups of a place at once."""
    values = np.asarray(values, np.uint64)
    size = np.ones(len(values), np.int64)
    for k in range(1, 10):
        size += values >= np.uint64(1 << 7 * k) if k < 9 else values >= np.uint64(1 << 63)
    at = np.cumsum(size) - size
    out = np.zeros(int(size.sum()), np.uint8)
    for k in range(int(size.max()) if len(size) else 0):
        has = size > k
        group = (values[has] >> np.uint64(7 * k)).astype(np.uint8) & 0x7F
        out[at[has] + k] = group | np.where(size[has] > k + 1, 0x80, 0).astype(np.uint8)
    return out.tobytes()


def vlq_decode_array(data: bytes) -> np.ndarray:
    b = np.frombuffer(data, np.uint8)
    last = np.flatnonzero(b < 0x80)
    if not len(last):
        return np.zeros(0, np.uint64)
    first = np.concatenate([[0], last[:-1] + 1])
    place = np.arange(last[-1] + 1) - np.repeat(first, last - first + 1)
    groups = (b[: last[-1] + 1].astype(np.uint64) & np.uint64(0x7F)) << (place * 7).astype(np.uint64)
    return np.add.reduceat(groups, first)


def vlq_udfs():
    """(encode, decode): column functions from one value to its bytes and back, in Arrow batches."""

    def encode(values: pd.Series) -> pd.Series:
        data = vlq_encode_array(values.to_numpy())
        ends = np.flatnonzero(np.frombuffer(data, np.uint8) < 0x80) + 1  # a code ends at its byte without the top bit
        offsets = np.concatenate([[0], ends]).astype(np.int32)
        return pa.Array.from_buffers(pa.binary(), len(values), [None, pa.py_buffer(offsets), pa.py_buffer(data)]).to_pandas()

    def decode(values: pd.Series) -> pd.Series:
        return pd.Series(vlq_decode_array(b"".join(values)).astype(np.int64))

    return F.pandas_udf(encode, "binary"), F.pandas_udf(decode, "long")


def local_id(v: Column, grid: GridSpec) -> Column:
    """Place of a vertex in its owner's block; must fit four bytes."""
    return grid.local(v)


# ------------------------------------------------------------------ tuples


def fold_tuples(scanned: DataFrame, grid: GridSpec) -> DataFrame:
    """(level, snd_i, snd_j, rcv_i, rcv_j, u, local) of the (level, u, v) that leave their own cell."""
    u, v = F.col("u"), F.col("v")
    return scanned.select(
        F.col("level").cast("int").alias("level"), grid.row(v).alias("snd_i"), grid.col(u).alias("snd_j"), grid.row(v).alias("rcv_i"), grid.col(v).alias("rcv_j"),
        u.cast("long").alias("u"), local_id(v, grid).alias("local"),
    ).filter("snd_j <> rcv_j")


def delta_u(tuples: DataFrame, max_edges: int | None = None) -> DataFrame:
    """``tuples`` with packet (chunk number) and du (distance, absolute at a packet's start)."""
    route = ["level", "snd_i", "snd_j", "rcv_i", "rcv_j"]
    w = Window.partitionBy(*route).orderBy("u", "local")
    place = F.row_number().over(w) - 1
    packet = F.floor(place / max_edges).cast("long") if max_edges else F.lit(0).cast("long")
    out = tuples.withColumns({"packet": packet, "before": F.lag("u").over(w), "first": place % max_edges == 0 if max_edges else place == 0})
    return out.withColumn("du", F.when(F.col("first"), F.col("u")).otherwise(F.col("u") - F.col("before"))).drop("before", "first")


def codec_report(tuples: DataFrame, max_edges: int | None = None) -> DataFrame:
    """(level, tuples, raw_bytes, local_bytes, delta_bytes, vlq_bytes) from expressions alone.

    In packets as long as their route, a vertex's first tuple has the distance and the others have 0, so vertices are
    sorted with their counts, not tuples.
    """
    if max_edges:
        d = delta_u(tuples, max_edges).withColumn("n", F.lit(1).cast("long"))
    else:
        route = ["level", "snd_i", "snd_j", "rcv_i", "rcv_j"]
        before = F.lag("u", 1, 0).over(Window.partitionBy(*route).orderBy("u"))
        d = tuples.groupBy(*route, "u").agg(F.count("*").alias("n")).withColumn("du", F.col("u") - before)
    n, coded = F.sum("n"), F.sum(vlq_len(F.col("du")) + F.col("n") - 1)
    return d.groupBy("level").agg(
        n.alias("tuples"),
        (n * 16).alias("raw_bytes"),
        (n * 12).alias("local_bytes"),
        (n * 8 + coded).alias("delta_bytes"),
        (n * 4 + coded).alias("vlq_bytes"),
    )


# ------------------------------------------------------------------ packets


def _payload(u: np.ndarray, local: np.ndarray, codec: str) -> bytes:
    if codec == "vlq_sorted":
        low = vlq_encode_array(local)
    else:
        if len(local) and int(local.max()) >> 32:
            raise ValueError("local ids must fit four bytes; use a larger grid")
        low = local.astype("<u4").tobytes()
    steps = np.diff(u, prepend=np.int64(0))  # the first is absolute
    return len(low).to_bytes(4, "little") + low + vlq_encode_array(steps)


def _unpack(data: bytes, codec: str) -> tuple[np.ndarray, np.ndarray]:
    n = int.from_bytes(data[:4], "little")
    low = data[4 : 4 + n]
    local = vlq_decode_array(low).astype(np.int64) if codec == "vlq_sorted" else np.frombuffer(low, "<u4").astype(np.int64)
    return np.cumsum(vlq_decode_array(data[4 + n :]).astype(np.int64)), local


def encode_packets(tuples: DataFrame, codec: str = "vlq", max_edges: int = PACKET_EDGES, partitions: int | None = None) -> DataFrame:
    """PACKETS from tuples.  Only a local sort comes before: a sender codes what it holds, route by route."""
    route = ["level", "snd_i", "snd_j", "rcv_i", "rcv_j"]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        serial = 0
        for batch in batches:
            cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(7)]
            if not batch.num_rows:
                continue
            change = np.zeros(batch.num_rows, bool)
            change[0] = True
            for c in cols[:5]:
                change[1:] |= c[1:] != c[:-1]
            out: list[tuple] = []
            starts = np.flatnonzero(change)
            for s, e in zip(starts, np.append(starts[1:], batch.num_rows), strict=True):
                for a in range(s, e, max_edges):
                    z = min(e, a + max_edges)
                    out.append((*[int(c[a]) for c in cols[:5]], serial, z - a, _payload(cols[5][a:z], cols[6][a:z], codec)))
                    serial += 1
            kinds = [pa.int32()] * 5 + [pa.int64(), pa.int32(), pa.binary()]
            names = [*route, "packet", "n", "payload"]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    ready = tuples.select(*route, "u", "local")
    if partitions:
        ready = ready.repartition(partitions, *route)
    return ready.sortWithinPartitions(*route, "u", "local").mapInArrow(run, _PACKET_DDL)


def decode_packets(packets: DataFrame, codec: str = "vlq") -> DataFrame:
    """The tuples of PACKETS; each packet by itself."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, data in enumerate(batch.column(7).to_pylist()):
                u, local = _unpack(data, codec)
                route = [pa.array(np.full(len(u), batch.column(c)[k].as_py(), np.int32)) for c in range(5)]
                yield pa.RecordBatch.from_arrays([*route, pa.array(u), pa.array(local)], names=["level", "snd_i", "snd_j", "rcv_i", "rcv_j", "u", "local"])

    cols = ["level", "snd_i", "snd_j", "rcv_i", "rcv_j", "packet", "n", "payload"]
    return packets.select(*cols).mapInArrow(run, "level int, snd_i int, snd_j int, rcv_i int, rcv_j int, u long, local long")


# ------------------------------------------------------------------ fold of a search


COMBINE_ROWS = 4_000_000
_FOLD = pa.schema([("owner", pa.int32()), ("n", pa.int32()), ("payload", pa.binary())])


def _smallest(key: np.ndarray, u: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different keys and the smallest u of each."""
    order = np.lexsort((u, key))
    key, u = key[order], u[order]
    first = np.ones(len(key), bool)
    first[1:] = key[1:] != key[:-1]
    return key[first], u[first]


def encode_fold(tuples: DataFrame, grid: GridSpec, codec: str = "vlq", sorted_ids: bool = False, combine: bool = True, max_edges: int = PACKET_EDGES, looked=None) -> DataFrame:
    """(owner, n, payload): packets to the owner of dst from tuples (src, dst, local).

    ``local`` is used if ``sorted_ids``, else it follows from dst.  A sender holds at
    most ``COMBINE_ROWS`` tuples, combines them by minimum and codes them.  The
    accumulator ``looked`` counts the tuples.
    """

    def send(u: np.ndarray, v: np.ndarray, local: np.ndarray) -> pa.RecordBatch:
        if combine:
            order = np.lexsort((u, v))
            u, v, local = u[order], v[order], local[order]
            first = np.ones(len(v), bool)
            first[1:] = v[1:] != v[:-1]
            u, v, local = u[first], v[first], local[first]
        owner, place = grid.owner_and_local(v)
        local = local if sorted_ids else place
        order = np.lexsort((local, u, owner))
        owner, u, local = owner[order], u[order], local[order]
        out = []
        starts = np.flatnonzero(np.diff(owner, prepend=-1))
        for s, e in zip(starts, np.append(starts[1:], len(owner)), strict=True):
            for a in range(s, e, max_edges):
                z = min(e, a + max_edges)
                out.append((int(owner[a]), z - a, _payload(u[a:z], local[a:z], codec)))
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), _FOLD, strict=True)], schema=_FOLD)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        rows = 0
        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(3)])
                rows += batch.num_rows
                if looked is not None:
                    looked.add(batch.num_rows)
            if rows >= COMBINE_ROWS:
                yield send(*[np.concatenate(c) for c in zip(*held, strict=True)])
                held, rows = [], 0
        if rows:
            yield send(*[np.concatenate(c) for c in zip(*held, strict=True)])

    return tuples.select("src", "dst", "local").mapInArrow(run, "owner int, n int, payload binary")


def decode_fold(packets: DataFrame, grid: GridSpec, codec: str = "vlq", sorted_ids: bool = False) -> DataFrame:
    """(v, parent), or (owner, sorted_local, parent) if ``sorted_ids``: the smallest u for each vertex.

    All packets of an owner must be in one partition; what it holds is one pair
    for each vertex met, a part of its own block.
    """
    names = ["owner", "sorted_local", "parent"] if sorted_ids else ["v", "parent"]
    kinds = [pa.int32(), pa.int64(), pa.int64()] if sorted_ids else [pa.int64(), pa.int64()]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            fresh: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
            for owner, data in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                u, local = _unpack(data, codec)
                fresh.setdefault(owner, []).append((local, u))
            for owner, parts in fresh.items():
                parts = [*([best[owner]] if owner in best else []), *parts]
                best[owner] = _smallest(*[np.concatenate(c) for c in zip(*parts, strict=True)])
        for owner, (local, u) in best.items():
            if sorted_ids:
                cols = [np.full(len(u), owner, np.int32), local, u]
            else:
                cols = [grid.ids(np.int64(owner), local), u]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)

    ddl = "owner int, sorted_local long, parent long" if sorted_ids else "v long, parent long"
    return packets.select("owner", "n", "payload").mapInArrow(run, ddl)
