"""The whole benchmark: construct, search from many roots, validate, summarise."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame

from gridbfs import conf
from gridbfs.functions import metrics
from gridbfs.grid import GridSpec
from gridbfs.operators import construct, search, validate
from gridbfs.sources.scratch import materialize

METHODS = {
    "rep_cols": (lambda g, r: search.bfs_replicated(g, r, "columns"), {"place": "vertical"}),
    "rep_rows": (lambda g, r: search.bfs_replicated(g, r, "rows"), {"place": "rows"}),
    "ship": (lambda g, r: search.bfs_ship(g, r), {}),
    "ship_remote": (lambda g, r: search.bfs_ship(g, r, "remote_min"), {}),
    "grid_base": (lambda g, r: search.bfs_grid(g, r, "raw"), {}),
    "grid_codec": (lambda g, r: search.bfs_grid(g, r, "vlq"), {}),
    "grid_pinned": (lambda g, r: conf.receivers_first(g.adj.sparkSession, lambda: search.bfs_grid(g, r, "vlq")), {}),
    "grid_full": (lambda g, r: conf.receivers_first(g.adj.sparkSession, lambda: search.bfs_grid(g, r, "vlq")), {"vertex_sort": True}),
}


def grid_for(method: str, p: int) -> GridSpec:
    if method.startswith("rep"):
        return GridSpec.vertical(p)
    return GridSpec.horizontal(p) if method.startswith("ship") else GridSpec.for_processes(p)


def run_benchmark(edges: DataFrame, p: int = 16, method: str = "grid_full", k: int = 64, check: bool = True, seed: int = 42) -> tuple[DataFrame, DataFrame, dict]:
    """(RUNS, summary, times): k searches from seeded roots, each timed and validated by the rules."""
    spark = edges.sparkSession
    run, options = METHODS[method]
    grid = grid_for(method, p)
    edges = materialize(edges, "edges")
    handle = construct.construct(edges, grid, **options)
    placed, table = construct.place_edges(edges, grid) if check else (None, None)
    rows, validate_s = [], 0.0
    for r in search.sample_roots(handle.degrees, k, seed).collect():
        out = run(handle, r["v"])
        traversed = metrics.traversed_edges(edges, out.state).first()[0]
        ok = True
        if check:
            began = time.time()
            ok = validate.validate(placed, out.state, r["v"], "grid", grid).filter("not ok").isEmpty()
            validate_s += time.time() - began
        rows.append((method, r["v"], p, out.depth, traversed, out.seconds, traversed / out.seconds, ok))
    handle.drop()
    if table:
        spark.sql(f"drop table if exists {table}")
    runs = spark.createDataFrame(rows, "method string, root_id long, p int, depth int, edges long, seconds double, teps double, ok boolean")
    return runs, metrics.summarize(runs), {"construct_s": handle.stats["construct_s"], "validate_s": validate_s}
