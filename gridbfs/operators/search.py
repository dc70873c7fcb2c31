"""Kernel 2: level-synchronous searches that differ in placement and encoding only.

Every family supplies one ``step``: from a level to candidate (v, parent) rows.
The loop removes visited vertices, keeps the smallest parent, writes the level
and stops when it is empty.  A level is one write; its row count comes from an
observation on that write, so a level costs one job and one round trip.  In a
symmetric graph the neighbours of a level lie in it, the one before or the one
after, so only two levels are read back, whatever the depth.

Results never depend on the family: (v, parent, level) with parent(root) = root,
the smallest possible parent, and unreached vertices absent.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from gridbfs.functions.bitmaps import WORD_BITS, frontier_bitmap, frontier_members
from gridbfs.grid import GridSpec
from gridbfs.operators import codec as coding
from gridbfs.operators.construct import GraphHandle
from gridbfs.operators.expand import choose_form, replicate_rows
from gridbfs.operators.validate import cells_stay
from gridbfs.sources.scratch import materialize, new_path


@dataclass
class Level:
    """What a step sees: the frontier (v) and its size, the vertices that it may meet again, and all visited ones."""

    number: int
    size: int
    frontier: DataFrame
    near: DataFrame
    visited: DataFrame


Step = Callable[[Level], DataFrame]


@dataclass
class BfsResult:
    state: DataFrame
    depth: int
    reached: int
    seconds: float
    level_ms: list[int] = field(default_factory=list)
    scanned: list[int] = field(default_factory=list)  # entries looked at from each level, where the family counts them


def init_state(spark: SparkSession, root: int) -> DataFrame:
    return spark.range(1).select(F.lit(root).cast("long").alias("v"), F.lit(root).cast("long").alias("parent"))


def frontier_is_empty(found: int) -> bool:
    return found == 0


def run_loop(spark: SparkSession, root: int | None, step: Step, max_levels: int | None = None, symmetric: bool = True, unique: bool = False) -> BfsResult:
    """Levels until one is empty.  ``step(level)`` yields (v, parent) candidates, one for each v if ``unique``.

    If they have a column ``hits``, the entries behind a candidate, these are
    summed over visited vertices too: the entries looked at.  ``symmetric`` is right for adjacencies that hold both directions; else all
    levels are read back.  A graph without vertices has no root (None) and no levels.
    """
    if root is None:
        return BfsResult(spark.createDataFrame([], "v long, parent long, level int"), 0, 0, 0.0)
    base = new_path(spark, "bfs")
    began = time.time()
    init_state(spark, root).write.parquet(f"{base}/level=0")
    number, size, reached, paths, times, scanned = 0, 1, 1, [f"{base}/level=0"], [], []

    def read(*files: str) -> DataFrame:
        return spark.read.schema("v long, parent long").parquet(*files).select("v")

    while max_levels is None or number < max_levels:
        t0 = time.time()
        near = read(*paths[-2:]) if symmetric else read(*paths)
        level = Level(number, size, read(paths[-1]), near, read(*paths))
        found = step(level)
        counted = "hits" in found.columns
        if not unique:
            found = found.groupBy("v").agg(F.min("parent").alias("parent"), *([F.sum("hits").alias("hits")] if counted else []))
        marked = found.join(near.withColumn("seen", F.lit(True)), "v", "left")
        looked = [F.coalesce(F.sum("hits"), F.lit(0)).cast("long").alias("looked")] if counted else []
        written = Observation()
        marked = marked.observe(written, F.count_if(F.col("seen").isNull()).alias("n"), *looked)
        marked.filter("seen is null").select("v", "parent").write.parquet(f"{base}/level={number + 1}")
        size = written.get["n"]
        times.append(int((time.time() - t0) * 1000))
        if counted:
            scanned.append(written.get["looked"])
        if frontier_is_empty(size):
            break
        number += 1
        reached += size
        paths.append(f"{base}/level={number}")
    state = spark.read.schema("v long, parent long, level int").parquet(base)
    return BfsResult(state, number, reached, time.time() - began, times, scanned)


def max_degree_root(degrees: DataFrame) -> int | None:
    top = degrees.orderBy(F.desc("degree"), "v").first()
    return None if top is None else top["v"]


def sample_roots(degrees: DataFrame, k: int = 64, seed: int = 42) -> DataFrame:
    """k vertices of degree one or more in a seeded order."""
    order = F.md5(F.concat(F.lit(f"{seed}:"), F.col("v").cast("string")).cast("binary"))
    return degrees.filter("degree >= 1").select("v", order.alias("h")).orderBy("h", "v").limit(k).select("v")


def _neighbours(frontier: DataFrame, adj: DataFrame) -> DataFrame:
    return frontier.select(F.col("v").alias("src")).join(adj, "src").select(F.col("dst").alias("v"), F.col("src").alias("parent"))


# ------------------------------------------------------------------ abstract forms


def bfs_level(adj: DataFrame, root: int, max_levels: int | None = None, symmetric: bool = True) -> BfsResult:
    return run_loop(adj.sparkSession, root, lambda level: _neighbours(level.frontier, adj), max_levels, symmetric)


def spmv(adj: DataFrame, x: DataFrame) -> DataFrame:
    """y = A x for a sparse vector (v, val): val counts how often a vertex is a neighbour."""
    return adj.join(x, adj["src"] == x["v"]).groupBy(F.col("dst").alias("v")).agg(F.sum("val").alias("val"))


def bfs_spmv(adj: DataFrame, root: int, max_levels: int | None = None) -> BfsResult:
    """Levels from y = A x alone; parents are picked once, at the end, from neighbours one level up."""

    def step(level: Level) -> DataFrame:
        x = level.frontier.withColumn("val", F.lit(1).cast("long"))
        return spmv(adj, x).filter("val >= 1").select("v", F.lit(-1).cast("long").alias("parent"))

    out = run_loop(adj.sparkSession, root, step, max_levels)
    levels = out.state.select("v", "level")
    up = levels.select(F.col("v").alias("src"), (F.col("level") + 1).alias("level"))
    parents = adj.join(up, "src").join(levels.withColumnRenamed("v", "dst"), ["dst", "level"]).groupBy(F.col("dst").alias("v"), "level").agg(F.min("src").alias("parent"))
    first = adj.sparkSession.range(1).select(F.lit(root).cast("long").alias("v"), F.lit(root).cast("long").alias("parent"), F.lit(0).alias("level"))
    out.state = parents.select("v", "parent", "level").unionByName(first)
    return out


def _placed(graph: GraphHandle, *places: str) -> DataFrame:
    if graph.place not in places:
        raise ValueError(f"construct the graph with place={' or '.join(places)}")
    return graph.placed


# ------------------------------------------------------------------ replicated baselines


REPLICATE_ROWS = 4_000_000  # ids that one broadcast may hold
BITMAP_IDS = 1 << 26  # ids whose bitmap (8 MB) the row-driven form replicates


def bfs_replicated(graph: GraphHandle, root: int, drive: str = "columns", max_levels: int | None = None, limit: int = REPLICATE_ROWS) -> BfsResult:
    """One-dimensional vertical schemes: a processor owns the rows of its vertices and gets the whole frontier.

    ``columns``: packed columns, bucketed by the owner of the destinations; the
    columns of the frontier are visited, and what is found is already at its
    owner.  A frontier of at most ``limit`` ids is broadcast.  Of a larger one
    every owner is sent a copy, which is sorted and merged with its columns, so
    no memory has to hold it; either way the columns are scanned once and never
    move.  ``rows``: see :func:`bfs_rows`.
    """
    if drive == "rows":
        return bfs_rows(graph, root, max_levels)
    placed = _placed(graph, "vertical")

    def step(level: Level) -> DataFrame:
        if level.size <= limit:
            parts = placed.join(F.broadcast(level.frontier.withColumnRenamed("v", "src")), "src")
        else:
            parts = placed.join(replicate_rows(level.frontier, graph.grid).withColumnRenamed("v", "src").hint("merge"), ["cell_i", "src"])
        found = parts.select("cell_i", "src", F.explode("dsts").alias("v")).groupBy("cell_i", "v")
        return found.agg(F.min("src").alias("parent"), F.count("*").alias("hits")).select("v", "parent", "hits")

    with cells_stay(placed.sparkSession):
        return run_loop(placed.sparkSession, root, step, max_levels, unique=True)  # a vertex has one owner


def _with_counts(out: BfsResult, counts: list[int], looked) -> BfsResult:
    """``out`` with the entries that Python tasks looked at; a task that is repeated counts twice."""
    marks = [*counts, looked.value]
    out.scanned = [b - a for a, b in zip(marks, marks[1:], strict=False)]
    return out


def _first_hits(words: dict[int, bytes], cut: bool = False):
    """A map over packed rows (v, srcs) to (v, parent, hits): the first of a row's ascending sources that is in the bitmap, if any.

    With ``cut`` a row may come in runs, sorted by (v, run); what follows its first hit is not looked at.
    The entries that a batch looked at stand in ``hits`` of one row more, for a vertex of the bitmap, which is visited.
    """
    size = max(words, default=0) + 1
    word, some = next(iter(words.items()))
    member = word * WORD_BITS + int(np.flatnonzero(np.unpackbits(np.frombuffer(some, np.uint8), bitorder="little"))[0])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(size * (WORD_BITS // 8), np.uint8)
        for k, word in words.items():
            bits[k * (WORD_BITS // 8) : (k + 1) * (WORD_BITS // 8)] = np.frombuffer(word, np.uint8)
        done = None  # the row of the last run, if it has its hit
        for batch in batches:
            if not batch.num_rows:
                continue
            lists = batch.column(1)
            at = lists.offsets.to_numpy()
            ids = lists.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]
            at = at - at[0]
            inside = ids < len(bits) * 8
            safe = np.where(inside, ids, 0)
            hit = inside & ((bits[safe >> 3] >> (safe & 7).astype(np.uint8) & 1) == 1)
            places = np.flatnonzero(hit)
            nth = np.searchsorted(places, at[:-1])  # the first hit at or behind the row's start
            first = np.append(places, len(ids))[nth]
            found = first < at[1:]
            seen = np.where(found, first + 1, at[1:]) - at[:-1]
            v = batch.column(0).to_numpy()
            if cut:
                above = np.cumsum(found) - found
                late = above > above[np.searchsorted(v, v)]  # an earlier run of the row has a hit
                if done is not None:
                    late |= v == done
                done = v[-1] if late[-1] or found[-1] else None
                seen[late], found = 0, found & ~late
            hits = np.zeros(np.count_nonzero(found) + 1, np.int64)
            hits[-1] = seen.sum()
            columns = [np.append(v[found], member), np.append(ids[first[found]], member), hits]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], names=["v", "parent", "hits"])

    return run


def bfs_rows(graph: GraphHandle, root: int, max_levels: int | None = None) -> BfsResult:
    """Row-driven search over packed rows bucketed by their vertex, so that they stay where they are.

    Each unvisited row looks through its sorted neighbours and stops at the first
    one in the frontier.  The frontier is replicated as a bitmap while that has at
    most ``BITMAP_IDS`` bits; beyond, or if an id is negative, the rows' elements
    are joined with it, and what a row that stops would look at is counted from
    its parent.  The runs of a row that is cut are taken in order, in the task
    that has the row's bucket.
    """
    placed = _placed(graph, "rows")
    spark = placed.sparkSession
    low, top = (x or 0 for x in graph.degrees.agg(F.min("v"), F.max("v")).first())
    bitmap = low >= 0 and top < BITMAP_IDS
    cut = not placed.filter("run > 0").isEmpty()
    counts: list[int] = []

    def step(level: Level) -> DataFrame:
        todo = placed.withColumnRenamed("dst", "v").join(level.visited, "v", "left_anti")
        if not bitmap:
            hit = todo.select("v", F.explode("srcs").alias("src")).join(level.frontier.withColumnRenamed("v", "src"), "src")
            found = materialize(hit.groupBy("v").agg(F.min("src").alias("parent")), "found")
            seen = F.size(F.filter("srcs", lambda x: F.col("parent").isNull() | (x <= F.col("parent"))))
            counts.append(todo.join(found, "v", "left").agg(F.sum(seen)).first()[0] or 0)
            return found
        words = {r["bucket"]: bytes(r["bits"]) for r in frontier_bitmap(level.frontier).collect()}  # at most BITMAP_IDS bits
        if cut:  # a window keeps the rows in their buckets and sorts each
            todo = todo.withColumn("nth", F.row_number().over(Window.partitionBy("v").orderBy("run"))).select("v", "srcs", "nth")
        else:
            todo = todo.select("v", "srcs")
        return todo.mapInArrow(_first_hits(words, cut), "v long, parent long, hits long")

    out = run_loop(spark, root, step, max_levels)
    if not bitmap:
        out.scanned = counts
    return out


# ------------------------------------------------------------------ column scans


SMALL_FRONTIER = 200


def scan_columns(placed: DataFrame, level: Level, ready: DataFrame, copies: int) -> DataFrame:
    """(src, e) for the entries of the frontier's columns; ``ready`` has src and, for more than one copy of a vertex, cell_i.

    The columns stay in their buckets: a frontier of checked size is broadcast,
    a larger one is shuffled to them.  A handful of ids goes into the scan as a
    filter, which skips row groups, because a bucket is sorted by source.
    """
    if level.size <= SMALL_FRONTIER:
        placed = placed.filter(F.col("src").isin([r["v"] for r in level.frontier.collect()]))
    ready = F.broadcast(ready) if level.size * copies <= REPLICATE_ROWS else ready.hint("merge")
    return placed.join(ready, ["src", "cell_i"] if copies > 1 else "src").select("src", F.explode("dsts").alias("e"))


# ------------------------------------------------------------------ shipping baselines


def bfs_ship(graph: GraphHandle, root: int, mode: str = "send", max_levels: int | None = None) -> BfsResult:
    """One-dimensional horizontal schemes: a processor owns the columns of its vertices, and tuples go to the neighbour's owner.

    ``send``: the owner drops what it has visited, then keeps the smallest
    parent.  ``remote_min``: writes reach the owner as they are and merge by
    minimum into what it holds.  No tuple is combined before it travels.
    """
    placed = _placed(graph, "columns")
    if graph.grid.rows != 1:
        raise ValueError("shipping needs a grid of one row")
    spark = placed.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def step(level: Level) -> DataFrame:
        tuples = scan_columns(placed.drop("cell_i"), level, level.frontier.withColumnRenamed("v", "src"), 1).select(F.col("e").alias("v"), F.col("src").alias("parent"))
        shipped = tuples.repartition(parts, "v")
        return shipped.join(level.near, "v", "left_anti") if mode == "send" else shipped

    return run_loop(spark, root, step, max_levels)


# ------------------------------------------------------------------ grid


def expand(level: Level, grid: GridSpec, form: str = "rows", n: int = 0) -> DataFrame:
    """(src, cell_i): the frontier at every row of its column.

    ``rows`` lists ids, ``bitmap`` gathers one bit a vertex in words of 32,768 and
    unpacks them at each cell, ``auto`` takes ids while they are fewer bytes than
    the bitmap.
    """
    if form == "auto":
        form = choose_form(level.size, n)
    frontier = frontier_members(frontier_bitmap(level.frontier)) if form == "bitmap" else level.frontier
    return replicate_rows(frontier, grid).withColumnRenamed("v", "src")


def bfs_grid(graph: GraphHandle, root: int, codec: str = "vlq", form: str = "rows", max_levels: int | None = None, combine: bool = True) -> BfsResult:
    """Two-dimensional search: expand along columns, scan, fold along rows, discover.

    If the graph was built with a vertex map, receivers work on (owner, sorted
    number) and only discovered vertices are turned back into ids.  ``raw`` folds
    rows and lets the optimiser combine them by minimum before they travel.  The
    other codecs fold coded packets of tuples that the sender has combined in the
    same way; without ``combine`` every scanned tuple is coded and sent.
    """
    grid, placed = graph.grid, _placed(graph, "columns")
    spark = placed.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sorted_ids = graph.mapping is not None
    n = graph.degrees.agg(F.max("v")).first()[0] or 0 if form == "auto" else 0

    def scan(level: Level) -> DataFrame:
        ready = expand(level, grid, form, n)
        if grid.rows == 1:
            return scan_columns(placed.drop("cell_i"), level, ready.select("src"), 1)
        return scan_columns(placed, level, ready, grid.rows)

    def unsorted(best: DataFrame) -> DataFrame:
        """(owner, sorted_local, parent) to (v, parent); the map stays in its buckets."""
        return best.join(graph.mapping.select("owner", "sorted_local", "v"), ["owner", "sorted_local"]).drop("owner", "sorted_local")

    def raw(level: Level) -> DataFrame:
        tuples = scan(level)
        best = [F.min("src").alias("parent"), F.count("*").alias("hits")]
        if not sorted_ids:
            return tuples.groupBy(F.col("e").alias("v")).agg(*best)
        place = [grid.owner(F.col("e.dst")).alias("owner"), F.col("e.dst_sorted").alias("sorted_local")]
        return unsorted(tuples.groupBy(*place).agg(*best))

    def coded(level: Level) -> DataFrame:
        if sorted_ids:
            tuples = scan(level).select("src", "e.dst", F.col("e.dst_sorted").alias("local"))
        else:
            tuples = scan(level).select("src", F.col("e").alias("dst"), F.lit(-1).cast("long").alias("local"))
        counts.append(looked.value)
        packets = coding.encode_fold(tuples, grid, codec, sorted_ids, combine, looked=looked).repartition(parts, "owner")
        got = coding.decode_fold(packets, grid, codec, sorted_ids)
        return unsorted(got) if sorted_ids else got

    looked, counts = spark.sparkContext.accumulator(0), []
    out = run_loop(spark, root, raw if codec == "raw" else coded, max_levels, unique=True)
    return out if codec == "raw" else _with_counts(out, counts, looked)


# ------------------------------------------------------------------ many roots, small graphs, SQL


def bfs_multi(adj: DataFrame, roots: DataFrame, max_levels: int | None = None) -> DataFrame:
    """(root_id, v, parent, level) for all ``roots`` (v) in one loop of as many rounds as the deepest search; ``adj`` is symmetric."""
    spark = adj.sparkSession
    base = new_path(spark, "bfs-multi")
    roots.select(F.col("v").alias("root_id"), "v", F.col("v").alias("parent")).write.parquet(f"{base}/level=0")
    schema, paths, level = "root_id long, v long, parent long", [f"{base}/level=0"], 0
    while max_levels is None or level < max_levels:
        frontier = spark.read.schema(schema).parquet(paths[-1]).select("root_id", F.col("v").alias("src"))
        visited = spark.read.schema(schema).parquet(*paths[-2:]).select("root_id", "v")
        found = frontier.join(adj, "src").groupBy("root_id", F.col("dst").alias("v")).agg(F.min("src").alias("parent"))
        seen = Observation()
        fresh = found.join(visited, ["root_id", "v"], "left_anti").observe(seen, F.count(F.lit(1)).alias("n"))
        fresh.write.parquet(f"{base}/level={level + 1}")
        if frontier_is_empty(seen.get["n"]):
            break
        level += 1
        paths.append(f"{base}/level={level}")
    return spark.read.schema(f"{schema}, level int").parquet(base)


LOCAL_ENTRIES = 2_000_000


def bfs_small(adj: DataFrame, root: int, limit: int = LOCAL_ENTRIES) -> DataFrame:
    """The whole search in one task for a graph of at most ``limit`` entries, in the distributed loop for larger ones.

    Deep and narrow graphs cost a job a level in the loop; below this checked
    size all levels fit one executor.
    """
    if adj.limit(limit + 1).count() > limit:
        return bfs_level(adj, root).state

    def run(_, pdf):
        import pandas as pd

        order = np.lexsort((pdf["dst"].to_numpy(), pdf["src"].to_numpy()))
        src, dst = pdf["src"].to_numpy()[order], pdf["dst"].to_numpy()[order]
        known, ids = {root: (root, 0)}, np.array([root])
        level = 0
        while len(ids):
            level += 1
            low, high = np.searchsorted(src, ids, "left"), np.searchsorted(src, ids, "right")
            fresh = {}
            for u, a, b in zip(ids.tolist(), low, high, strict=True):
                for v in dst[a:b].tolist():
                    if v not in known and v not in fresh:
                        fresh[v] = u  # ids rise, so the first parent is the smallest
            known.update({v: (u, level) for v, u in fresh.items()})
            ids = np.array(sorted(fresh), np.int64)
        return pd.DataFrame([(v, p, lev) for v, (p, lev) in known.items()], columns=["v", "parent", "level"])

    rows = adj.select("src", "dst").unionByName(adj.sparkSession.range(1).select(F.lit(-1).cast("long").alias("src"), F.lit(-1).cast("long").alias("dst")))
    return rows.groupBy(F.lit(0).alias("g")).applyInPandas(run, "v long, parent long, level int")


def bfs_sql(spark: SparkSession, view: str, root: int, max_depth: int) -> DataFrame:
    """Recursive SQL over a view (src, dst), for shallow graphs: it walks every path of up to max_depth steps.

    No path turns back at once, so a tree has one path to each vertex; the number of rows is not bounded.
    """
    return spark.sql(f"""
        with recursive walk(v, came, level) as (
          select cast({root} as bigint), cast(null as bigint), 0
          union all
          select e.dst, w.v, w.level + 1 from walk w join {view} e on e.src = w.v where w.level < {max_depth} and not (e.dst <=> w.came)
        )
        select v, min(level) as level from (select * from walk limit all) group by v
    """)
