"""Rules that a search must satisfy, instead of a reference answer.

1 the parents form a tree (every vertex hangs one level below its parent)
2 tree edges join consecutive levels
3 an input edge spans at most one level, or neither end is in the tree
4 the tree spans the root's component (no edge leaves it)
5 every child-parent pair is an input edge
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs.grid import GridSpec
from gridbfs.sources.scratch import materialize, release

REPLICATE_ROWS = 4_000_000  # levels that one broadcast may hold

# Rule numbers and names.
NAMES = {1: "tree", 2: "tree_levels", 3: "edge_levels", 4: "component", 5: "parent_edges"}


def levels_from_parents(parents: DataFrame, root: int) -> DataFrame:
    """(v, level) from (v, parent) by pointer doubling: log2(depth) joins.  Vertices that never reach the root are absent."""
    jump = materialize(parents.select("v", F.col("parent").alias("up"), F.when(F.col("v") == root, 0).otherwise(1).cast("long").alias("steps")), "jumps")
    while True:
        far = jump.select(F.col("v").alias("up"), F.col("up").alias("up2"), F.col("steps").alias("more"))
        nxt = materialize(jump.join(far, "up").select("v", F.col("up2").alias("up"), (F.col("steps") + F.col("more")).alias("steps")), "jumps")
        moved = nxt.filter(F.col("up") != root).limit(1).count()
        grown = nxt.agg(F.max("steps")).first()[0]
        release(jump)
        jump = nxt
        if not moved or grown is None or grown > (1 << 40):
            break
    return jump.filter(F.col("up") == root).select("v", F.col("steps").cast("int").alias("level"))


def _with_parent_level(state: DataFrame) -> DataFrame:
    up = state.select(F.col("v").alias("parent"), F.col("level").alias("parent_level"))
    return state.join(up, "parent", "left")


def check_tree(state: DataFrame, root: int) -> DataFrame:
    """Vertices that break the tree: no parent in the tree, not one level below it, or a second root."""
    bad = F.when(F.col("v") == root, (F.col("parent") != root) | (F.col("level") != 0)).otherwise(
        F.col("parent_level").isNull() | (F.col("parent") == F.col("v")) | (F.col("parent_level") >= F.col("level"))
    )
    return _rule(1, _with_parent_level(state).agg(F.count_if(bad).alias("n")))


def check_tree_levels(state: DataFrame) -> DataFrame:
    bad = (F.col("v") != F.col("parent")) & ~(F.col("level") == F.col("parent_level") + 1).eqNullSafe(F.lit(True))
    return _rule(2, _with_parent_level(state).agg(F.count_if(bad).alias("n")))


def levels_fit(state: DataFrame) -> bool:
    """Whether the levels are few enough to be broadcast."""
    return state.limit(REPLICATE_ROWS + 1).count() <= REPLICATE_ROWS


def edge_levels(edges: DataFrame, state: DataFrame, method: str = "naive", grid: GridSpec | None = None, fit: bool | None = None) -> DataFrame:
    """(u, v, lu, lv): each raw edge with the levels of its ends, null if not reached.

    ``naive`` moves the edges twice.  ``grid`` takes edges that
    :func:`construct.place_edges` has put into their cells and sends only vertex
    levels: to all if they ``fit`` a broadcast, else along rows and columns; run
    it inside :func:`cells_stay`.
    """
    lu = state.select(F.col("v").alias("u"), F.col("level").alias("lu"))
    lv = state.select("v", F.col("level").alias("lv"))
    if method == "naive":
        return edges.select("u", "v").join(lu, "u", "left").join(lv, "v", "left")
    if levels_fit(state) if fit is None else fit:
        return edges.select("u", "v").join(F.broadcast(lu), "u", "left").join(F.broadcast(lv), "v", "left")
    grid = grid or GridSpec(1, 1)
    v = F.col("v")
    along_row = state.select(grid.row(v).alias("cell_i"), F.explode(F.sequence(F.lit(0), F.lit(grid.cols - 1))).alias("cell_j"), v.alias("u"), F.col("level").alias("lu"))
    along_col = state.select(F.explode(F.sequence(F.lit(0), F.lit(grid.rows - 1))).alias("cell_i"), grid.col(v).alias("cell_j"), "v", F.col("level").alias("lv"))
    placed = edges.join(along_row.hint("merge"), ["cell_i", "cell_j", "u"], "left").join(along_col.hint("merge"), ["cell_i", "cell_j", "v"], "left")
    return placed.select("u", "v", "lu", "lv")


@contextmanager
def cells_stay(spark: SparkSession) -> Iterator[None]:
    """Joins on a cell and a vertex accept tables that are dealt by cell alone, so placed edges are not dealt anew."""
    name = "spark.sql.requireAllClusterKeysForCoPartition"
    before = spark.conf.get(name)
    spark.conf.set(name, "false")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def _spans(lu: Column, lv: Column) -> Column:
    both = lu.isNotNull() & lv.isNotNull()
    return (both & (F.abs(lu - lv) > 1)) | (lu.isNull() != lv.isNull())


def check_edges(levels: DataFrame) -> DataFrame:
    """Rule 3 on the result of :func:`edge_levels`."""
    return _rule(3, levels.agg(F.count_if(_spans(F.col("lu"), F.col("lv"))).alias("n")))


def check_span(levels: DataFrame) -> DataFrame:
    """Rule 4: edges with exactly one end in the tree."""
    return _rule(4, levels.agg(F.count_if(F.col("lu").isNull() != F.col("lv").isNull()).alias("n")))


def check_parent_edges(edges: DataFrame, state: DataFrame, method: str = "naive", grid: GridSpec | None = None, fit: bool | None = None) -> DataFrame:
    """Rule 5: tree edges that are no input edges; in the grid form a tree edge is looked up in the cells of its two directions."""
    pairs = state.filter("v <> parent")
    if method == "naive":
        named = pairs.select(F.least("v", "parent").alias("x"), F.greatest("v", "parent").alias("y"))
        known = edges.select(F.least("u", "v").alias("x"), F.greatest("u", "v").alias("y")).distinct()
        return _rule(5, named.join(known, ["x", "y"], "left_anti").agg(F.count("*").alias("n")))
    grid = grid or GridSpec(1, 1)
    both = pairs.select(F.col("v").alias("child"), F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("parent").alias("v")), F.struct(F.col("parent").alias("u"), F.col("v").alias("v")))).alias("e"))
    asked = both.select("child", "e.u", "e.v", grid.row(F.col("e.u")).alias("cell_i"), grid.col(F.col("e.v")).alias("cell_j"))
    if levels_fit(state) if fit is None else fit:
        held = edges.select("u", "v").join(F.broadcast(asked.select("child", "u", "v")), ["u", "v"]).agg(F.countDistinct("child").alias("held"))
        return _rule(5, pairs.agg(F.count("*").alias("all")).crossJoin(held).select((F.col("all") - F.col("held")).alias("n")))
    held = asked.hint("merge").join(edges.select("cell_i", "cell_j", "u", "v"), ["cell_i", "cell_j", "u", "v"], "left_semi").agg(F.countDistinct("child").alias("held"))
    return _rule(5, pairs.agg(F.count("*").alias("all")).crossJoin(held).select((F.col("all") - F.col("held")).alias("n")))


def _rule(number: int, counted: DataFrame) -> DataFrame:
    return counted.select(F.lit(number).alias("rule"), F.lit(NAMES[number]).alias("name"), F.col("n").alias("violations"), (F.col("n") == 0).alias("ok"))


def validate(edges: DataFrame, state: DataFrame, root: int, method: str = "naive", grid: GridSpec | None = None) -> DataFrame:
    """RULES: one row for each rule.  With ``grid`` give edges placed by place_edges; the five rows are then computed at once."""
    fit = method == "grid" and levels_fit(state)
    levels = edge_levels(edges, state, method, grid, fit)
    ends = levels.agg(F.count_if(_spans(F.col("lu"), F.col("lv"))).alias("r3"), F.count_if(F.col("lu").isNull() != F.col("lv").isNull()).alias("r4"))
    both = ends.select(F.explode(F.array(F.struct(F.lit(3).alias("k"), F.col("r3").alias("n")), F.struct(F.lit(4).alias("k"), F.col("r4").alias("n")))).alias("x"))
    name = F.when(F.col("x.k") == 3, NAMES[3]).otherwise(NAMES[4])
    edge_rules = both.select(F.col("x.k").alias("rule"), name.alias("name"), F.col("x.n").alias("violations"), (F.col("x.n") == 0).alias("ok"))
    out = check_tree(state, root).unionByName(check_tree_levels(state)).unionByName(edge_rules).unionByName(check_parent_edges(edges, state, method, grid, fit))
    if method == "naive":
        return out
    with cells_stay(state.sparkSession):
        rows = out.collect()  # five
    return state.sparkSession.createDataFrame(rows, out.schema)


FAULTS = ("broken_parent", "skipped_level", "cycle", "foreign_edge", "missing_branch")


def corrupt(state: DataFrame, kind: str, victim: int) -> DataFrame:
    """``state`` with one fault at ``victim`` (not the root), to see that a rule catches it."""
    hit = F.col("v") == victim
    if kind == "missing_branch":
        return state.filter(~hit)
    if kind == "skipped_level":
        return state.withColumn("level", F.when(hit, F.col("level") + 2).otherwise(F.col("level")).cast("int"))
    if kind == "broken_parent":
        return state.withColumn("parent", F.when(hit, F.lit(-7)).otherwise(F.col("parent")).cast("long"))
    if kind == "cycle":
        return state.withColumn("parent", F.when(hit, F.col("v")).otherwise(F.col("parent")))
    if kind == "foreign_edge":  # a parent of the right level that is no neighbour: the caller picks a victim that has one
        level = state.filter(hit).select((F.col("level") - 1).alias("level"))
        other = state.join(level, "level", "left_semi").agg(F.max("v").alias("far"))
        return state.crossJoin(other).withColumn("parent", F.when(hit, F.col("far")).otherwise(F.col("parent"))).drop("far")
    raise ValueError(kind)
