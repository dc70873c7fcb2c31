"""Experiment workloads on the given tables.

A registered query returns what does not depend on the machine: the sizes, depths,
entries looked at, logical bytes and violations, which SQL derives as well.  The
seconds, rates and shuffled bytes of the same runs are kept in :data:`TIMED`
under the query's name; ``bench.py`` reports them.  ``p`` counts logical processors.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs.functions import metrics
from gridbfs.functions.stage_metrics import measured
from gridbfs.grid import GridSpec
from gridbfs.operators import codec, construct, search, validate
from gridbfs.plans import graph_sql as gs
from gridbfs.plans.benchmark import METHODS, grid_for, run_benchmark
from gridbfs.plans.bfs_queries import column_scans_sql, graph_of, row_scans_sql, vertex_count
from gridbfs.plans.registry import ORACLES, query
from gridbfs.sources import generator
from gridbfs.sources.graphs import extract_edges
from gridbfs.sources.scratch import clearing, materialize, temporaries
from gridbfs.sources.tables import load_table

#: Rows of the last run of each experiment with its times: {query: [{column: value}]}.
TIMED: dict[str, list[dict]] = {}


def _result(spark: SparkSession, name: str, ddl: str, rows: list[dict]) -> DataFrame:
    """Keep ``rows`` whole; return their columns in ``ddl``."""
    TIMED[name] = rows
    names = [c.split()[0] for c in ddl.split(", ")]
    return spark.createDataFrame([tuple(r[c] for c in names) for r in rows], ddl)


def _union(parts: list[str]) -> str:
    return " union all ".join(f"select * from ({x})" for x in parts)


def _run(edges: DataFrame, method: str, p: int) -> tuple[search.BfsResult, construct.GraphHandle, int]:
    run, options = METHODS[method]
    handle = construct.construct(edges, grid_for(method, p), **options)
    root = search.max_degree_root(handle.degrees)
    return run(handle, root), handle, root


PARTITION_TUPLES = 1 << 16  # raw tuples that are worth a shuffle partition of their own


def fitting(spark: SparkSession, tuples: DataFrame, each: int | None = None) -> int:
    """Shuffle partitions that the tuples fill (``each``, or PARTITION_TUPLES), at least one for each core, at most the session's: an empty task costs as much as a small one."""
    return min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(spark.sparkContext.defaultParallelism, -(-tuples.count() // (each or PARTITION_TUPLES))))


@contextmanager
def shuffle_partitions(spark: SparkSession, n: int) -> Iterator[None]:
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        spark.conf.set("spark.sql.shuffle.partitions", n)
        yield
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


_TRAVERSED = "(select count(*)::bigint from raw join lev a on a.v = raw.u join lev b on b.v = raw.v)"
_DEPTH = "(select max(level)::int from lev)"
_REACHED = "(select count(*)::bigint from lev)"

query("e1_replicated_volume", ORACLES["m_replicated_bytes"])(lambda spark, sf_dir: metrics.replicated_table(spark, 26))


# ------------------------------------------------------------------ all to all

PARTS = (4, 8, 16, 32, 64)


def alltoall(rows: DataFrame, parts: int) -> float:
    """Seconds of one exchange of the rows (sender, receiver, ...) in which every part sends to every other."""
    began = time.time()
    rows.repartition(parts, F.pmod("receiver", F.lit(parts))).agg(F.sum("receiver")).collect()
    return time.time() - began


def _exchanged(spark, sf_dir) -> DataFrame:
    items = load_table(spark, sf_dir, "lineitem")
    return items.select(F.col("l_orderkey").alias("sender"), F.col("l_suppkey").alias("receiver"), "l_partkey", "l_extendedprice")


_E2 = [
    f"""select {p}::int as parts, count(*)::bigint as pairs, sum(n)::bigint as moved, max(n)::bigint as most, (1048576 // {p})::bigint as share
    from (select l_orderkey % {p} as s, l_suppkey % {p} as r, count(*) as n from lineitem group by all) where s <> r"""
    for p in PARTS
]


@query("e2_alltoall", _union(_E2))
def e2_alltoall(spark, sf_dir, parts=PARTS):
    """Tuples between pairs of parts, and the share of a buffer of a megabyte that a pair gets."""
    rows = materialize(_exchanged(spark, sf_dir), "items")
    out = []
    for p in parts:
        pairs = rows.groupBy(F.pmod("sender", F.lit(p)).alias("s"), F.pmod("receiver", F.lit(p)).alias("r")).agg(F.count("*").alias("n")).filter("s <> r")
        n, moved, most = pairs.agg(F.count("*"), F.sum("n"), F.max("n")).first()
        seconds = alltoall(rows, p)
        out.append({"parts": p, "pairs": n, "moved": moved, "most": most, "share": metrics.alltoall_share(1 << 20, p), "seconds": seconds, "tuples_per_second": moved / seconds})
    return _result(spark, "e2_alltoall", "parts int, pairs long, moved long, most long, share long", out)


# ------------------------------------------------------------------ scaling

BASELINES = ("rep_rows", "rep_cols", "ship", "ship_remote", "grid_full")
LADDER_P = (1, 4, 16)


def weak_scaling(spark: SparkSession, name: str, per_processor: int, ps=LADDER_P, methods=BASELINES) -> DataFrame:
    """Kronecker graphs that grow with the processors: one more scale for each doubling."""
    rows = []
    for p in ps:
        scale = per_processor + p.bit_length() - 1
        edges = materialize(generator.kronecker(spark, scale), "kron")
        for m in methods:
            out, handle, _ = _run(edges, m, p)
            n = metrics.traversed_edges(edges, out.state).first()[0]
            handle.drop()
            rows.append({"method": m, "p": p, "scale": scale, "edges": n, "depth": out.depth, "reached": out.reached, "seconds": out.seconds, "teps": n / out.seconds, "teps_per_p": n / out.seconds / p})
    first = {m: next(r["teps_per_p"] for r in rows if r["method"] == m) for m in methods}
    for r in rows:
        r["efficiency"] = r["teps_per_p"] / first[r["method"]]
    return _result(spark, name, _SCALING, rows)


_SCALING = "method string, p int, scale int, edges long, depth int, reached long"


def _scaling_sql(per_processor: int, methods=BASELINES, ps=LADDER_P) -> str:
    names = ", ".join(f"('{m}')" for m in methods)
    parts = []
    for p in ps:
        scale = per_processor + p.bit_length() - 1
        parts.append(gs.ctes(f"kron{scale}") + f" select m as method, {p}::int as p, {scale}::int as scale, {_TRAVERSED} as edges, {_DEPTH} as depth, {_REACHED} as reached from (values {names}) t(m)")
    return _union(parts)


query("e4_weak_scaling", _scaling_sql(7, ("grid_full",), (1, 2, 4, 8, 16)))(lambda spark, sf_dir: weak_scaling(spark, "e4_weak_scaling", 7, (1, 2, 4, 8, 16), ("grid_full",)))
query("e5_baselines_small", _scaling_sql(6))(lambda spark, sf_dir: weak_scaling(spark, "e5_baselines_small", 6))
query("e6_baselines_large", _scaling_sql(8))(lambda spark, sf_dir: weak_scaling(spark, "e6_baselines_large", 8))


LADDER_ENTRIES = 1 << 20  # entries in a partition: its sender combines more tuples of a neighbour before they travel
LADDER = ("ship", "grid_base", "grid_codec", "grid_pinned", "grid_full")


def _ladder_sql() -> str:
    parts = []
    for g in ("cust_supp", "doc_word"):
        for m in LADDER:
            r, c = (1, 16) if m == "ship" else (4, 4)
            col = "fold_raw_bytes" if m in ("ship", "grid_base") else "fold_bytes"
            parts.append(gs.level_stats(g, r, c) + f" select '{g}' as graph, '{m}' as step, {_DEPTH} as depth, sum({col})::bigint as fold_bytes from stats")
    return _union(parts)


def _same_answer(state: DataFrame) -> tuple:
    """A digest of (v, parent, level) that does not depend on the order of rows."""
    key = F.xxhash64("v", "parent", "level")
    return tuple(state.agg(F.count("*"), F.bit_xor(key), F.sum(F.shiftright(key, 32))).first())


@query("e7_ablation", _ladder_sql())
def e7_ablation(spark, sf_dir, graphs=("cust_supp", "doc_word"), p=16):
    """The ladder of steps; bytes are of uncombined tuples, as the processors of a grid would send them.

    Each step searches by itself and must find what the first one found.  Steps of one placement share its tables, all
    share the adjacency, and the bytes of a grid, which follow from the answer, are counted once.
    """
    rows = []
    for g in graphs:
        with temporaries(), clearing(spark):
            known = construct.construct(extract_edges(spark, sf_dir, g), place=None)
            with shuffle_partitions(spark, fitting(spark, known.adj, LADDER_ENTRIES)):
                rows += _climb(known, g, p)
    return _result(spark, "e7_ablation", "graph string, step string, depth int, fold_bytes long", rows)


def _climb(known: construct.GraphHandle, graph: str, p: int) -> list[dict]:
    """The steps' rows on a graph whose adjacency and degrees are known."""
    rows, sent = [], {}
    handle, placement, answer = known, None, None
    root = search.max_degree_root(known.degrees)
    for m in LADDER:
        (run, options), grid = METHODS[m], grid_for(m, p)
        if placement != (grid, options):
            handle.drop()
            handle, placement = construct.construct(known.edges, grid, known=known, **options), (grid, options)
        out = run(handle, root)
        found = _same_answer(out.state)
        if found != (answer := answer or found):
            raise RuntimeError(f"{m} found another tree on {graph} than {LADDER[0]}")
        kind = "raw_bytes" if m in ("ship", "grid_base") else "vlq_bytes"
        if out.reached and (grid, kind) not in sent:
            sent[grid, kind] = _folded(codec.fold_tuples(metrics.scanned_tuples(out.state, handle.adj), grid), kind)
        rows.append({"graph": graph, "step": m, "depth": out.depth if out.reached else None, "fold_bytes": sent.get((grid, kind)), "seconds": out.seconds, "speedup": rows[0]["seconds"] / out.seconds if rows and out.reached else 1.0})
    handle.drop()
    return rows


def _folded(tuples: DataFrame, kind: str) -> int:
    """Bytes of all levels' tuples, as they are or coded; the former need no order."""
    if kind == "raw_bytes":
        return 16 * tuples.count()
    return codec.codec_report(tuples).agg(F.sum(kind)).first()[0] or 0


def _volume_sql() -> str:
    total = "select '{}' as method, sum({})::bigint as bytes from ({})"
    grid, rep, ship = (gs.level_stats("cust_supp", r, c) + " select * from stats" for r, c in ((4, 4), (16, 1), (1, 16)))
    parts = [
        total.format("grid_base", "expand_bytes + fold_raw_bytes", grid), total.format("grid_codec", "expand_bytes + fold_bytes", grid),
        total.format("replicated", "expand_bytes", rep), total.format("ship", "fold_raw_bytes", ship),
    ]
    return " union all ".join(parts)


@query("e8_volume", _volume_sql())
def e8_volume(spark, sf_dir):
    """Bytes of one search: replicated, shipped, grid without and with coding."""
    handle, root = graph_of(spark, sf_dir)
    state = materialize(search.bfs_level(handle.adj, root).state, "state")
    out = None
    for name, grid, cols in (
        ("grid_base", GridSpec(4, 4), ("expand_bytes", "fold_raw_bytes")), ("grid_codec", GridSpec(4, 4), ("expand_bytes", "fold_bytes")),
        ("replicated", GridSpec(16, 1), ("expand_bytes",)), ("ship", GridSpec(1, 16), ("fold_raw_bytes",)),
    ):
        total = sum((F.col(c) for c in cols[1:]), F.col(cols[0]))
        one = metrics.level_stats(state, handle.adj, grid, vertex_count(handle)).agg(F.sum(total).alias("bytes")).select(F.lit(name).alias("method"), "bytes")
        out = one if out is None else out.unionByName(one)
    return out


# ------------------------------------------------------------------ breakdown

_BREAKDOWN = "method string, p int, rounds int, scanned long"


def breakdown(spark: SparkSession, edges: DataFrame, method: str, p: int) -> dict:
    """One search with its cost: work of the tasks, waiting for blocks, writing blocks, and what the driver adds between stages.

    A stage's map side is expand and send, its reduce side receives; the part of
    the wall time in which no task runs is synchronisation.
    """
    run, options = METHODS[method]
    handle = construct.construct(edges, grid_for(method, p), **options)
    root = search.max_degree_root(handle.degrees)
    out, c = measured(spark, lambda: run(handle, root))
    cores = spark.sparkContext.defaultParallelism
    handle.drop()
    return {
        "method": method, "p": p, "rounds": out.depth + 1, "scanned": sum(out.scanned), "reached": out.reached, "wall_ms": c.wall_ms, "run_ms": c.run_ms, "compute_ms": c.compute_ms,
        "cpu_ms": c.cpu_ms, "receive_wait_ms": c.fetch_wait_ms, "send_ms": c.write_ms, "synchronise_ms": max(0, c.wall_ms - c.run_ms // cores), "shuffle_bytes": c.shuffle_bytes, "stages": c.stages,
    }


def _breakdown_sql(methods, p: int = 16, graph: str = "cust_supp") -> str:
    names = ", ".join(f"('{m}')" for m in methods)
    return gs.ctes(graph) + f""" select m as method, {p}::int as p, {_DEPTH} + 1 as rounds, (select count(*)::bigint from lev join adj on adj.src = lev.v) as scanned from (values {names}) t(m)"""


def _breakdown_query(name: str, methods: tuple[str, ...]) -> None:
    @query(name, _breakdown_sql(methods))
    def _(spark, sf_dir):
        edges = materialize(extract_edges(spark, sf_dir, "cust_supp"), "edges")
        return _result(spark, name, _BREAKDOWN, [breakdown(spark, edges, m, 16) for m in methods])


_breakdown_query("e9_breakdown", ("grid_full",))
_breakdown_query("e10_compute_only", ("grid_base", "grid_codec", "grid_pinned", "grid_full"))

PER_NODE = (1, 2, 4, 8)


def _per_node_sql() -> str:
    parts = []
    for k in PER_NODE:
        g = GridSpec.for_processes(4 * k)
        parts.append(
            gs.level_stats("cust_supp", g.rows, g.cols)
            + f" select {k}::int as processes_per_node, {4 * k}::int as p, {_DEPTH} + 1 as rounds, (sum(expand_bytes + fold_bytes) * {k} // {4 * k})::bigint as bytes_per_node from stats"
        )
    return _union(parts)


@query("e11_e12_processes_per_node", _per_node_sql())
def processes_per_node(spark, sf_dir, ks=PER_NODE, nodes: int = 4) -> DataFrame:
    """The same work cut into k processors a node: k times as many shuffle partitions of a k-th of the size."""
    before = spark.conf.get("spark.sql.shuffle.partitions")
    edges = materialize(extract_edges(spark, sf_dir, "cust_supp"), "edges")
    handle, root = graph_of(spark, sf_dir)
    state = materialize(search.bfs_level(handle.adj, root).state, "state")
    rows = []
    try:
        for k in ks:
            spark.conf.set("spark.sql.shuffle.partitions", nodes * k)
            grid = GridSpec.for_processes(nodes * k)
            stats = metrics.level_stats(state, handle.adj, grid, vertex_count(handle))
            sent = metrics.comm_volume(stats, grid, k).first()["bytes_per_node"]
            one = breakdown(spark, edges, "grid_full", nodes * k)
            rows.append({**one, "processes_per_node": k, "bytes_per_node": sent, "bytes_per_second_node": sent * 1000 / max(1, one["wall_ms"])})
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    return _result(spark, "e11_e12_processes_per_node", "processes_per_node int, p int, rounds int, bytes_per_node long", rows)


SCALES = tuple(range(8, 15))


@query("e13_problem_size", _union([gs.ctes(f"kron{s}") + f" select {s}::int as scale, 16::int as p, {_TRAVERSED} as edges, {_DEPTH} as depth, {_REACHED} as reached" for s in SCALES]))
def e13_problem_size(spark, sf_dir, scales=SCALES, p=16):
    rows = []
    for s in scales:
        edges = materialize(generator.kronecker(spark, s), "kron")
        out, handle, _ = _run(edges, "grid_base", p)
        n = metrics.traversed_edges(edges, out.state).first()[0]
        handle.drop()
        rows.append({"scale": s, "p": p, "edges": n, "depth": out.depth, "reached": out.reached, "seconds": out.seconds, "teps": n / out.seconds})
    return _result(spark, "e13_problem_size", "scale int, p int, edges long, depth int, reached long", rows)


# ------------------------------------------------------------------ levels

PROFILED = (("cust_supp", "rep_rows"), ("cust_supp", "rep_cols"), ("cust_supp", "grid_base"), ("doc_word", "rep_rows"), ("doc_word", "rep_cols"), ("doc_word", "grid_base"), ("event_mesh", "grid_base"))


@query("e14_level_profile", _union([f"select '{g}' as graph, '{m}' as method, level, scanned from ({(row_scans_sql if m == 'rep_rows' else column_scans_sql)(g)})" for g, m in PROFILED]))
def e14_level_profile(spark, sf_dir, profiled=PROFILED):
    """Entries that the engine looked at in each level, counted while it searched, by drive and graph.

    A small graph gets as many buckets and shuffle partitions as its tuples fill, at least one for each core: an empty task costs as much as a small one.
    """
    rows, edges = [], {}
    for g, m in profiled:
        if g not in edges:
            raw = materialize(extract_edges(spark, sf_dir, g), "edges")
            edges[g] = raw, fitting(spark, raw)
        raw, partitions = edges[g]
        with shuffle_partitions(spark, partitions):
            out, handle, _ = _run(raw, m, 16)
        handle.drop()
        rows += [{"graph": g, "method": m, "level": k, "scanned": n, "ms": ms} for k, (n, ms) in enumerate(zip(out.scanned, out.level_ms, strict=True))]
    return _result(spark, "e14_level_profile", "graph string, method string, level int, scanned long", rows)


def _by_level_sql() -> str:
    rep, grid = (gs.level_stats("cust_supp", r, c) + " select * from stats" for r, c in ((16, 1), (4, 4)))
    return f"select 'replicated' as method, level, expand_bytes as bytes from ({rep}) union all select 'grid', level, fold_bytes from ({grid})"


@query("e15_bytes_by_level", _by_level_sql())
def e15_bytes_by_level(spark, sf_dir):
    """Replication sends the same at every level, the grid in proportion to the frontier's neighbours."""
    handle, root = graph_of(spark, sf_dir)
    state = materialize(search.bfs_level(handle.adj, root).state, "state")
    n = vertex_count(handle)
    rep = metrics.level_stats(state, handle.adj, GridSpec(16, 1), n).select(F.lit("replicated").alias("method"), "level", F.col("expand_bytes").alias("bytes"))
    return rep.unionByName(metrics.level_stats(state, handle.adj, GridSpec(4, 4), n).select(F.lit("grid").alias("method"), "level", F.col("fold_bytes").alias("bytes")))


# ------------------------------------------------------------------ construction, validation

VARIANTS = (("baseline_rows", {"place": "rows"}), ("baseline_columns", {"place": "vertical"}), ("plain", {}), ("sorted", {"vertex_sort": True}))


@query(
    "e16_construction",
    gs.ctes("part_supp", search=False) + f""" select n as variant, (select count(*)::bigint from adj) as entries, (select count(*)::bigint from deg) as vertices
    from (values {', '.join(f"('{n}')" for n, _ in VARIANTS)}) t(n)""",
)
def e16_construction(spark, sf_dir, graph="part_supp"):
    """Construction with and without vertex sorting, and for the vertical baselines."""
    edges = materialize(extract_edges(spark, sf_dir, graph), "edges")
    rows = []
    for name, options in VARIANTS:
        handle = construct.construct(edges, GridSpec.vertical(16) if name.startswith("baseline") else GridSpec(4, 4), **options)
        packed = "srcs" if name == "baseline_rows" else "dsts"
        entries = handle.placed.agg(F.sum(F.size(packed))).first()[0]
        rows.append({"variant": name, "entries": entries, "vertices": handle.degrees.count(), "seconds": handle.stats["construct_s"]})
        handle.drop()
    return _result(spark, "e16_construction", "variant string, entries long, vertices long", rows)


@query("e17_validation", "select 'naive' as method, 0::bigint as violations, false as fewer_bytes union all select 'grid', 0, true")
def e17_validation(spark, sf_dir, graph="cust_supp"):
    """All five rules with all edges moved twice, and with placed edges and levels sent along rows and columns."""
    handle, root = graph_of(spark, sf_dir, graph)
    state = materialize(search.bfs_level(handle.adj, root).state, "state")
    placed, table = construct.place_edges(handle.edges, handle.grid)
    rows = []
    limit = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "-1")  # as with levels that are too many to broadcast
    try:
        for name, edges in (("naive", handle.edges), ("grid", placed)):
            bad, c = measured(spark, lambda e=edges, k=name: validate.validate(e, state, root, k, handle.grid).agg(F.sum("violations")).first()[0])
            rows.append({"method": name, "violations": bad, "wall_ms": c.wall_ms, "run_ms": c.run_ms, "shuffle_bytes": c.shuffle_bytes})
    finally:
        spark.conf.set(limit, before)
    spark.sql(f"drop table {table}")
    for r, other in zip(rows, reversed(rows), strict=True):
        r["fewer_bytes"] = r["shuffle_bytes"] < other["shuffle_bytes"]
    return _result(spark, "e17_validation", "method string, violations long, fewer_bytes boolean", rows)


RATED = (1, 4, 16, 64)


def _rate_sql() -> str:
    parts = []
    for p in RATED:
        g = GridSpec.for_processes(p)
        parts.append(gs.level_stats("cust_supp", g.rows, g.cols) + f" select {p}::int as p, sum(expand_bytes + fold_bytes)::bigint as bytes from stats")
    return _union(parts)


@query("e18_data_rate", _rate_sql())
def e18_data_rate(spark, sf_dir, ps=RATED):
    edges = materialize(extract_edges(spark, sf_dir, "cust_supp"), "edges")
    rows = []
    for p in ps:
        out, handle, _ = _run(edges, "grid_full", p)
        total = metrics.comm_volume(metrics.level_stats(out.state, handle.adj, handle.grid, vertex_count(handle)), handle.grid).first()["total_bytes"]
        handle.drop()
        rows.append({"p": p, "bytes": total, "seconds": out.seconds, "bytes_per_second_node": metrics.data_rate(total, out.seconds, max(1, p // 2))})
    return _result(spark, "e18_data_rate", "p int, bytes long", rows)


@query("e19_interference", "select g::int as groups, m::int as member, (select count(*)::bigint from lineitem) as tuples from (values (1), (2), (4)) a(g), range(0, 4) b(m) where m < g")
def e19_interference(spark, sf_dir, groups=(1, 2, 4), parts=32):
    """Several groups exchange at once, each in its own pool; each group's rate is kept."""
    rows = materialize(_exchanged(spark, sf_dir), "items")
    n = rows.count()

    def member(k: int) -> float:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"group{k}")
        return alltoall(rows, parts)

    out = []
    for g in groups:
        with ThreadPoolExecutor(g) as pool:
            out += [{"groups": g, "member": k, "tuples": n, "seconds": s, "tuples_per_second": n / s} for k, s in enumerate(pool.map(member, range(g)))]
    return _result(spark, "e19_interference", "groups int, member int, tuples long", out)


SEARCHES = 16


@query(
    "e20_full_run",
    gs.ctes("kron7", search=False) + f""", roots as materialized (select v from (select v, md5('42:' || v) as h from deg order by h, v limit {SEARCHES})),
    walk(r, v) as (select v, v from roots union select w.r, a.dst from walk w join adj a on a.src = w.v),
    each as (select r, (select count(*) from raw where u in (select v from walk x where x.r = roots.v) and raw.v in (select v from walk x where x.r = roots.v)) as n from roots, lateral (select roots.v as r))
    select 'grid_full' as method, count(*)::bigint as runs, 0::bigint as failed, sum(n)::bigint as edges from each""",
)
def e20_full_run(spark, sf_dir, k=SEARCHES, method="grid_full"):
    """Construction, ``k`` searches from seeded roots, each validated by the five rules; rates are kept."""
    runs, summary, times = run_benchmark(generator.kronecker(spark, 7), 16, method, k)
    failed, edges, n = runs.agg(F.count_if(~F.col("ok")), F.sum("edges"), F.count("*")).first()
    row = {"method": method, "runs": n, "failed": failed, "edges": edges, **times, **{c: v for c, v in summary.first().asDict().items() if c not in ("method", "runs")}}
    return _result(spark, "e20_full_run", "method string, runs long, failed long, edges long", [row])


# ------------------------------------------------------------------ diameter, skew, published rates


def _diameter_sql() -> str:
    mesh = "select i as u, i + 1 as v from range(0, {n}) t(i) where i % {w} < {w} - 1 union all select i, i + {w} from range(0, {n} - {w}) t(i)"
    parts = []
    for name, raw, forms, bound in (
        ("mesh16", mesh.format(n=256, w=16), ("loop", "one_task"), 40), ("mesh40", mesh.format(n=1600, w=40), ("one_task",), 90),
        ("uniform", ORACLES["gen_uniform"], ("loop", "one_task"), 20), ("event_chain", gs.RAW["event_chain"], ("one_task",), 400),
    ):
        for form in forms:
            parts.append(gs.ctes(name, bound=bound, raw_sql=raw) + f" select '{name}' as graph, '{form}' as form, {_DEPTH} as depth, {_REACHED} as reached")
    return _union(parts)


@query("e21_large_diameter", _diameter_sql())
def e21_large_diameter(spark, sf_dir):
    """Depth against rounds on graphs of bounded degree: the loop pays for each level, the one-task search does not."""
    rows = []
    for name, edges, forms in (
        ("mesh16", generator.mesh_edges(spark, 16, 16), ("loop", "one_task")), ("mesh40", generator.mesh_edges(spark, 40, 40), ("one_task",)),
        ("uniform", generator.uniform_edges(spark, 1000, 8000), ("loop", "one_task")), ("event_chain", extract_edges(spark, sf_dir, "event_chain"), ("one_task",)),
    ):
        adj = materialize(construct.symmetrize(edges), "adj")
        root = search.max_degree_root(construct.degrees(adj))
        for form in forms:
            began = time.time()
            state = search.bfs_level(adj, root).state if form == "loop" else search.bfs_small(adj, root)
            depth, n = state.agg(F.max("level"), F.count("*")).first()
            rows.append({"graph": name, "form": form, "depth": depth, "reached": n, "seconds": time.time() - began})
    return _result(spark, "e21_large_diameter", "graph string, form string, depth int, reached long", rows)


SKEWED = ("kron", "cust_part", "doc_word")


@query("e22_degree_skew", "with g as (" + " union all ".join(f"select '{g}' as graph, degree, n from ({gs.ctes(g, search=False)} select degree, count(*)::bigint as n from deg group by degree)" for g in SKEWED) + ") select * from g")
def e22_degree_skew(spark, sf_dir):
    out = None
    for g in SKEWED:
        hist = metrics.degree_histogram(construct.degrees(construct.symmetrize(extract_edges(spark, sf_dir, g))))
        one = hist.select(F.lit(g).alias("graph"), "degree", F.col("vertices").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


# Rates and sizes that published lists report for other machines.
PUBLISHED = ((254.3, 32, 4096), (113.4, 37, 1800), (103.9, 36, 1366))
query("e23_published_rates", "select r::double as giga_edges_per_second, s::int as scale, n::int as nodes from (values (254.3, 32, 4096), (113.4, 37, 1800), (103.9, 36, 1366)) t(r, s, n)")(
    lambda spark, sf_dir: spark.createDataFrame(PUBLISHED, "giga_edges_per_second double, scale int, nodes int")
)
