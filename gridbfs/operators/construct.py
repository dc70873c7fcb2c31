"""Kernel 1: from raw tuples to a placed, optionally degree-sorted adjacency."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridbfs.functions.ranking import dense_ids, running_totals
from gridbfs.grid import GridSpec, whole_div, with_cells
from gridbfs.sources.scratch import materialize, new_path, release


def symmetrize(edges: DataFrame, drop_loops: bool = True, dedup: bool = True) -> DataFrame:
    """(src, dst): every tuple in both directions."""
    kept = edges.filter("u <> v") if drop_loops else edges
    if dedup and drop_loops:  # repeats go before a tuple is doubled; neither end is null here
        kept = kept.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).dropDuplicates()
    there = F.struct(F.col("u").alias("src"), F.col("v").alias("dst"))
    back = F.struct(F.col("v").alias("src"), F.col("u").alias("dst"))
    both = kept.select(F.explode(F.array(there, back)).alias("e")).select("e.src", "e.dst")  # one scan of the source
    return both.dropDuplicates() if dedup and not drop_loops else both


def column_counts(adj: DataFrame, grid: GridSpec) -> DataFrame:
    """Entries of each matrix column in each cell."""
    return with_cells(adj, grid).groupBy("cell_i", "cell_j", "src").agg(F.count("*").alias("cnt"))


def degrees(adj: DataFrame) -> DataFrame:
    return adj.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree"))


def csc_pointers(counts: DataFrame) -> DataFrame:
    """Half-open range of each column's entries in its cell's index array."""
    cell = ["cell_i", "cell_j"]
    run = materialize(running_totals(counts, "cnt", *cell, "src"), "pointers")
    first = run.groupBy(*cell).agg(F.min("before").alias("first"))  # a row for each cell
    begin = F.col("before") - F.col("first")
    return run.join(F.broadcast(first), cell).select(*cell, "src", begin.alias("begin"), (begin + F.col("cnt")).alias("end"))


def degree_sort(deg: DataFrame, grid: GridSpec, order: str = "degree") -> DataFrame:
    """(owner, sorted_local, v, degree): numbering inside each owner's block.

    ``degree``: by falling degree, ties by id; ``none``: by id; ``global``: the
    place in one order of all vertices by degree.  All are range sorts; an
    owner's block starts at its smallest number.
    """
    owned = deg.withColumns({"owner": grid.owner(F.col("v")), "down": -F.col("degree")})
    if order == "global":
        return dense_ids(owned, "down", "v", name="sorted_local").select("owner", "sorted_local", "v", "degree")
    by = ["owner", "down", "v"] if order == "degree" else ["owner", "v"]
    ranked = materialize(dense_ids(owned, *by, name="place"), "ranked")
    first = ranked.groupBy("owner").agg(F.min("place").alias("first"))  # a row for each processor
    return ranked.join(F.broadcast(first), "owner").select("owner", (F.col("place") - F.col("first")).alias("sorted_local"), "v", "degree")


def apply_map(adj: DataFrame, mapping: DataFrame, sides: str = "rows") -> DataFrame:
    """``adj`` with dst_sorted; with ``sides='both'`` also src_sorted (parents then need unmapping)."""
    dst = mapping.select(F.col("v").alias("dst"), F.col("sorted_local").alias("dst_sorted"))
    out = adj.join(dst, "dst")
    if sides == "both":
        out = out.join(mapping.select(F.col("v").alias("src"), F.col("sorted_local").alias("src_sorted"), F.col("owner").alias("src_owner")), "src")
    return out


def unmap_parents(state: DataFrame, mapping: DataFrame) -> DataFrame:
    """Parents given as (parent_owner, parent_sorted) back to ids: the extra exchange of sorting both sides."""
    back = mapping.select(F.col("owner").alias("parent_owner"), F.col("sorted_local").alias("parent_sorted"), F.col("v").alias("parent"))
    return state.join(back, ["parent_owner", "parent_sorted"]).select("v", "parent", "level")


def csc(adj: DataFrame, grid: GridSpec, max_run: int = 1 << 16) -> DataFrame:
    """Packed columns: sorted neighbour arrays of each (cell, src), cut into runs of at most ``max_run`` ids."""
    placed = with_cells(adj, grid).withColumn("run", whole_div(grid.local(F.col("dst")), max_run))
    return placed.groupBy("cell_i", "cell_j", "src", "run").agg(F.sort_array(F.collect_list("dst")).alias("dsts"))


def csr(adj: DataFrame, grid: GridSpec, max_run: int = 1 << 16) -> DataFrame:
    """Packed rows: sorted neighbour arrays of each (cell, dst)."""
    placed = with_cells(adj, grid).withColumn("run", whole_div(grid.local(F.col("src")), max_run))
    return placed.groupBy("cell_i", "cell_j", "dst", "run").agg(F.sort_array(F.collect_list("src")).alias("srcs"))


def partition_edges(edges: DataFrame, grid: GridSpec) -> DataFrame:
    """(cell_i, cell_j, u, v): raw tuples where row and column hold the owners of their ends, for validation."""
    return edges.select(grid.row(F.col("u")).alias("cell_i"), grid.col(F.col("v")).alias("cell_j"), "u", "v")


def write_bucketed(df: DataFrame, buckets: int, *keys: str, sort: str, dealt: bool = False) -> tuple[DataFrame, str]:
    """(scan, name) of a table bucketed by ``keys``, one file a bucket, in the shared folder; ``dealt`` if ``df`` is partitioned so already."""
    spark = df.sparkSession
    name, path = f"placed_{uuid.uuid4().hex}", new_path(spark, "placed")
    (df if dealt else df.repartition(buckets, *keys)).write.option("path", path).bucketBy(buckets, *keys).sortBy(sort).saveAsTable(name)
    out = spark.table(name)
    out.scratch_path = path  # for release()
    return out, name


def place_edges(edges: DataFrame, grid: GridSpec) -> tuple[DataFrame, str]:
    """Raw tuples as a table with a bucket for each cell: validation then moves vertex levels only."""
    return write_bucketed(partition_edges(edges, grid), grid.size, "cell_i", "cell_j", sort="u")


@dataclass
class GraphHandle:
    """A constructed graph.  ``adj`` has src and dst; ``placed`` is what the searches scan and never move.

    ``place`` tells how ``placed`` is laid out:

    ``columns``   packed columns (src, cell_i, dsts) bucketed by (src, cell_i);
                  with one processor row by src, the horizontal scheme
    ``vertical``  packed columns bucketed by cell_i, the row block of the destinations
    ``rows``      packed rows (dst, srcs) bucketed by dst

    With a vertex map each element of dsts is (dst, dst_sorted), and ``mapping``
    is bucketed by (owner, sorted_local).
    """

    edges: DataFrame
    adj: DataFrame
    degrees: DataFrame
    grid: GridSpec
    mapping: DataFrame | None = None
    placed: DataFrame | None = None
    place: str | None = None
    tables: list[str] = field(default_factory=list)
    stats: dict = field(default_factory=dict)

    def drop(self) -> None:
        """Delete what the searches scan, tables and files; ``adj`` and ``degrees`` stay."""
        for name in self.tables:
            self.adj.sparkSession.sql(f"drop table if exists {name}")
        release(*(x for x in (self.placed, self.mapping) if x is not None))


def construct(
    edges: DataFrame, grid: GridSpec | None = None, vertex_sort: bool = False, place: str | None = "columns", buckets: int | None = None, max_run: int = 1 << 16, known: GraphHandle | None = None
) -> GraphHandle:
    """Kernel 1, timed.  ``place`` None leaves out the placed table, for uses that need the adjacency alone.

    ``known`` is a handle of the same edges, placed otherwise, whose adjacency and degrees are taken over.
    """
    grid = grid or GridSpec(1, 1)
    began = time.time()
    spark = edges.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    adj = known.adj if known else materialize(symmetrize(edges), "adjacency")
    deg = known.degrees if known else materialize(degrees(adj), "degrees")
    entries, mapping, tables, placed = adj, None, [], None
    if vertex_sort:
        mapping, name = write_bucketed(degree_sort(deg, grid), n, "owner", "sorted_local", sort="sorted_local")
        tables.append(name)
        entries = apply_map(adj, mapping)
    if place == "rows":
        placed, name = write_bucketed(csr(entries.select("src", "dst"), GridSpec(1, 1), max_run).select("dst", "run", "srcs"), n, "dst", sort="dst")
    elif place:
        keys = ["cell_i"] if place == "vertical" else ["src", "cell_i"] if grid.rows > 1 else ["src"]
        element = F.struct("dst", "dst_sorted") if vertex_sort else F.col("dst")
        run = whole_div(grid.local(F.col("dst")), max_run)
        cells = with_cells(entries, grid)
        if dealt := place == "columns":  # a few row blocks would make too few tasks
            cells = cells.repartition(n, *keys)
        packed = cells.groupBy("src", "cell_i", run.alias("run")).agg(F.sort_array(F.collect_list(element)).alias("dsts"))
        placed, name = write_bucketed(packed, n if dealt else grid.rows, *keys, sort="src", dealt=dealt)
    if place:
        tables.append(name)
    return GraphHandle(edges, adj, deg, grid, mapping, placed, place, tables, {"construct_s": time.time() - began})
