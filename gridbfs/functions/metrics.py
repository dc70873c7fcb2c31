"""Measures of cost.  Byte counts are logical: what the processors of a grid would send.

They follow from the finished search and the adjacency, by the same expressions
for every family, so families differ only where their placement does.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.functions.ranking import dense_ids
from gridbfs.grid import TABULATED, GridSpec
from gridbfs.operators.codec import codec_report, fold_tuples


def scanned_tuples(state: DataFrame, adj: DataFrame) -> DataFrame:
    """(level, u, v): every entry visited from a frontier vertex."""
    return state.select(F.col("v").alias("src"), "level").join(adj.select("src", "dst"), "src").select("level", F.col("src").alias("u"), F.col("dst").alias("v"))


def level_stats(state: DataFrame, adj: DataFrame, grid: GridSpec, n: int, form: str = "bitmap", max_edges: int | None = None) -> DataFrame:
    """(level, frontier, scanned, tuples, discovered, expand_bytes, fold_raw_bytes, fold_bytes); a row for each expanded level."""
    tuples = scanned_tuples(state, adj)
    scanned = tuples.groupBy("level").agg(F.count("*").alias("scanned"))
    folded = codec_report(fold_tuples(tuples, grid), max_edges)
    sizes = state.groupBy("level").agg(F.count("*").alias("frontier"))
    following = sizes.select((F.col("level") - 1).alias("level"), F.col("frontier").alias("discovered"))
    bitmap = F.lit((grid.rows - 1) * grid.bitmap_bytes(n)).cast("long")
    rows = (F.col("frontier") * 8 * (grid.rows - 1)).cast("long")
    sent = {"bitmap": bitmap, "rows": rows, "auto": F.least(bitmap, rows)}[form]
    zero = F.lit(0).cast("long")
    return sizes.join(scanned, "level", "left").join(folded, "level", "left").join(following, "level", "left").select(
        "level", "frontier", F.coalesce("scanned", zero).alias("scanned"), F.coalesce("tuples", zero).alias("tuples"),
        F.coalesce("discovered", zero).alias("discovered"), sent.alias("expand_bytes"),
        F.coalesce("raw_bytes", zero).alias("fold_raw_bytes"), F.coalesce("vlq_bytes", zero).alias("fold_bytes"),
    )


def rows_scanned(state: DataFrame, adj: DataFrame) -> DataFrame:
    """(level, scanned, scanned_early): entries a row-driven search looks at, all or up to the first hit in ascending order."""
    up = state.select(F.col("v").alias("src"), F.col("level").alias("ls"))
    down = state.select(F.col("v").alias("dst"), F.col("level").alias("ld"))
    w = Window.partitionBy("dst").orderBy("src")
    placed = adj.select("src", "dst").withColumn("at", F.row_number().over(w)).join(up, "src", "left").join(down, "dst", "left")
    depth = state.agg(F.max("level").alias("depth"))
    # at level l the row of every vertex not yet reached is scanned; it stops at its first neighbour of level l
    per = placed.groupBy("dst", "ld").agg(F.count("*").alias("deg"), F.min(F.when(F.col("ls") == F.col("ld") - 1, F.col("at"))).alias("hit"))
    todo = per.crossJoin(F.broadcast(depth)).select("deg", "hit", F.coalesce("ld", F.lit(-1)).alias("ld"), F.explode(F.sequence(F.lit(0), F.when(F.col("ld").isNull(), F.col("depth")).otherwise(F.greatest(F.col("ld") - 1, F.lit(0))))).alias("level")).filter("ld <> 0")
    early = F.when(F.col("level") == F.col("ld") - 1, F.col("hit")).otherwise(F.col("deg"))
    return todo.groupBy("level").agg(F.sum("deg").alias("scanned"), F.sum(early).cast("long").alias("scanned_early"))


def comm_by_level(stats: DataFrame, coded: bool = True) -> DataFrame:
    fold = "fold_bytes" if coded else "fold_raw_bytes"
    return stats.select("level", "expand_bytes", F.col(fold).alias("fold_bytes"), (F.col("expand_bytes") + F.col(fold)).alias("bytes"))


def comm_volume(stats: DataFrame, grid: GridSpec, procs_per_node: int = 2, coded: bool = True) -> DataFrame:
    """(total_bytes, bytes_per_node) of one search."""
    total = F.sum("bytes")
    return comm_by_level(stats, coded).agg(total.alias("total_bytes"), F.floor(total * procs_per_node / grid.size).cast("long").alias("bytes_per_node"))


def replicated_bytes(n: int, p: int, levels: int, procs_per_node: int = 2) -> int:
    """Bytes that a node sends if every processor's part of the frontier bitmap goes to all others."""
    return procs_per_node * (p - 1) * GridSpec(p, 1).bitmap_bytes(n) // p * levels


def replicated_table(spark, scale_per_node: int = 26, levels: int = 8, procs_per_node: int = 2) -> DataFrame:
    """Weak scaling: vertices grow with the nodes."""
    rows = []
    for p in TABULATED:
        n = max(1, p // procs_per_node) << scale_per_node
        rows.append((p, n, replicated_bytes(n, p, levels, procs_per_node)))
    return spark.createDataFrame(rows, "p int, n long, bytes_per_node long")


def partners_table(spark) -> DataFrame:
    rows = [(p, p - 1, GridSpec.for_processes(p).partners()) for p in TABULATED]
    return spark.createDataFrame(rows, "p int, flat int, grid int")


def traversed_edges(edges: DataFrame, state: DataFrame, distinct: bool = False) -> DataFrame:
    """(n): input tuples with both ends reached; repeats and loops count unless ``distinct``."""
    if distinct:
        edges = edges.filter("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    seen = state.select(F.col("v").alias("w"))
    return edges.join(seen, F.col("u") == F.col("w"), "left_semi").join(seen, F.col("v") == F.col("w"), "left_semi").agg(F.count("*").alias("n"))


def teps(edges: DataFrame, state: DataFrame, seconds: float) -> float:
    return traversed_edges(edges, state).first()[0] / seconds


def degree_histogram(degrees: DataFrame) -> DataFrame:
    return degrees.groupBy("degree").agg(F.count("*").alias("vertices"))


def zipf_slope(degrees: DataFrame) -> DataFrame:
    """(slope) of log(count) over log(degree)."""
    return degree_histogram(degrees).agg(F.regr_slope(F.ln("vertices"), F.ln("degree")).alias("slope"))


def visited_locality(degrees: DataFrame, grid: GridSpec, mapping: DataFrame | None = None, line_bits: int = 512, shares=(50, 90, 99)) -> DataFrame:
    """(share, lines, all_lines): fewest lines of bits that take a share of the accesses; a vertex is accessed as often as its degree.

    Lines are ranked by a range sort, so no window sees them all in one task.
    """
    if mapping is None:
        placed = degrees.select(grid.owner(F.col("v")).alias("owner"), grid.local(F.col("v")).alias("at"), "degree")
    else:
        placed = mapping.select("owner", F.col("sorted_local").alias("at"), "degree")
    lines = placed.groupBy("owner", F.floor(F.col("at") / line_bits).alias("line")).agg(F.sum("degree").alias("hits"))
    # accesses are summed over equal hit counts first: as many rows as there are different counts
    by_hits = lines.groupBy("hits").agg(F.count("*").alias("n"))
    ranked = dense_ids(by_hits.withColumn("down", -F.col("hits")), "down", name="r")
    w = Window.orderBy("r").rowsBetween(Window.unboundedPreceding, 0)
    run = ranked.withColumns({"seen": F.sum(F.col("hits") * F.col("n")).over(w), "lines_upto": F.sum("n").over(w)})
    total = by_hits.agg(F.sum(F.col("hits") * F.col("n")).alias("total"), F.sum("n").alias("all_lines"))
    cross = run.crossJoin(F.broadcast(total)).select("*", F.explode(F.array(*[F.lit(s) for s in shares])).alias("share"))
    need = F.ceil(F.greatest(F.lit(0), F.col("total") * F.col("share") - (F.col("seen") - F.col("hits") * F.col("n")) * 100) / (F.col("hits") * 100))
    inside = F.col("seen") * 100 >= F.col("total") * F.col("share")
    return cross.filter(inside).groupBy("share").agg(F.min(F.col("lines_upto") - F.col("n") + F.least(need, F.col("n"))).cast("long").alias("lines"), F.first("all_lines").alias("all_lines"))


def alltoall_share(buffer_bytes: int, processes: int) -> int:
    """Bytes for each pair when a buffer is split over all processes."""
    return buffer_bytes // processes


def summarize(runs: DataFrame) -> DataFrame:
    """(method, runs, best, q1, median, q3, worst, harmonic_mean) of rates, and the best of the first 16."""
    return runs.groupBy("method").agg(
        F.count("*").alias("runs"), F.max("teps").alias("best"), F.percentile("teps", F.lit(0.25)).alias("q1"), F.percentile("teps", F.lit(0.5)).alias("median"),
        F.percentile("teps", F.lit(0.75)).alias("q3"), F.min("teps").alias("worst"), (F.count("*") / F.sum(1 / F.col("teps"))).alias("harmonic_mean"),
    )


def data_rate(total_bytes: float, seconds: float, nodes: int) -> float:
    return total_bytes / seconds / nodes


def efficiency(rates: list[tuple[int, float]]) -> list[tuple[int, float]]:
    """Rate per node relative to the smallest run, for (nodes, rate)."""
    base = rates[0][1] / rates[0][0]
    return [(n, r / n / base) for n, r in rates]


