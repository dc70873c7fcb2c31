"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from gridbfs.functions import metrics
    from gridbfs.functions.stage_metrics import measured
    from gridbfs.grid import GridSpec
    from gridbfs.operators import construct, search, validate
    from gridbfs.plans.benchmark import METHODS, grid_for
    from gridbfs.sources import generator
    from gridbfs.sources.graphs import extract_edges
    from gridbfs.sources.scratch import materialize

    took: dict[str, float] = {}
    rates: dict[str, float] = {}

    def timed(name, work, repeats=2, seconds=None):
        """Best of some runs after a warm-up on a small graph; ``seconds`` reads the time that a run itself reports."""
        best, out = None, None
        for _ in range(repeats):
            began = time.time()
            out = work()
            spent = seconds(out) if seconds else time.time() - began
            best = spent if best is None else min(best, spent)
        took[name] = round(best, 3)
        return out

    def whole(edges):
        """Everything once on a small graph, so that plans are compiled and workers are up."""
        for m, (run, options) in METHODS.items():
            h = construct.construct(edges, grid_for(m, 16), **options)
            run(h, search.max_degree_root(h.degrees))
            h.drop()

    whole(generator.kronecker(spark, 9))
    edges = timed("extract_cust_supp", lambda: materialize(extract_edges(spark, sf_dir, "cust_supp"), "edges"))
    timed("construct_baseline_rows", lambda: construct.construct(edges, GridSpec(16, 1), place="rows"))
    timed("construct_plain", lambda: construct.construct(edges, GridSpec(4, 4)))
    timed("construct_sorted", lambda: construct.construct(edges, GridSpec(4, 4), vertex_sort=True))
    handles = {m: construct.construct(edges, grid_for(m, 16), **o) for m, (_, o) in METHODS.items()}
    root = search.max_degree_root(handles["grid_base"].degrees)
    n = 0
    for m, (run, _) in METHODS.items():
        out = timed(f"bfs_{m}", lambda m=m, run=run: run(handles[m], root), 3, lambda x: x.seconds)
        n = n or metrics.traversed_edges(edges, out.state).first()[0]
        rates[m] = round(n / took[f"bfs_{m}"])
    timed("bfs_grid_codec_uncombined", lambda: search.bfs_grid(handles["grid_codec"], root, combine=False), 2, lambda x: x.seconds)
    state = materialize(out.state, "state")
    placed, _ = construct.place_edges(edges, GridSpec(4, 4))
    rules = {}
    for name, given in (("grid", placed), ("naive", edges)):
        bad, cost = measured(spark, lambda: timed(f"validate_{name}", lambda: validate.validate(given, state, root, name, GridSpec(4, 4)).agg({"violations": "sum"}).first()[0]))  # noqa: B023
        rules[name] = {"violations": bad, "shuffle_bytes": cost.shuffle_bytes // 2}
    top = handles["grid_base"].degrees.agg({"v": "max"}).first()[0] + 1
    stats = metrics.level_stats(state, handles["grid_base"].adj, GridSpec(4, 4), top).agg({"expand_bytes": "sum", "fold_raw_bytes": "sum", "fold_bytes": "sum"}).first()
    volume = {k[4:-1]: stats[k] for k in stats.asDict()}
    kron = materialize(extract_edges(spark, sf_dir, "kron"), "kron")
    g = construct.construct(kron, GridSpec(4, 4))
    timed("bfs_kron", lambda: search.bfs_grid(g, search.max_degree_root(g.degrees), "raw"), 2, lambda x: x.seconds)
    bad = sum(r["violations"] for r in rules.values())
    print(json.dumps({
        "metric": "breadth-first search suite", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1],
        "edges_traversed": n, "edges_per_second": rates, "logical_bytes": volume, "validation": rules, "violations": bad,
    }))
    spark.stop()


if __name__ == "__main__":
    main()
