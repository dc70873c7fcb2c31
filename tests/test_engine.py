import collections

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridbfs import conf, grid, schemas
from gridbfs.functions import bitmaps, metrics
from gridbfs.functions.ranking import dense_ids
from gridbfs.grid import GridSpec
from gridbfs.operators import codec, construct, search, validate
from gridbfs.operators.expand import choose_form
from gridbfs.plans import ORACLES, QUERIES, experiments
from gridbfs.plans.benchmark import METHODS, grid_for, run_benchmark
from gridbfs.sources import generator

SMALL = "/root/testdata/sf0.001"


def frame(spark, pairs):
    return spark.createDataFrame(pairs, schemas.EDGES)


def brute(pairs, root):
    near = collections.defaultdict(set)
    for u, v in pairs:
        if u != v:
            near[u].add(v)
            near[v].add(u)
    out, front, level = {root: (root, 0)}, [root], 0
    while front:
        level += 1
        fresh = {}
        for u in sorted(front):
            for v in near[u]:
                if v not in out:
                    fresh.setdefault(v, u)
        out.update({v: (u, level) for v, u in fresh.items()})
        front = list(fresh)
    return out


HAND = {
    "path4": ([(0, 1), (1, 2), (2, 3)], 0, {0: (0, 0), 1: (0, 1), 2: (1, 2), 3: (2, 3)}),
    "star": ([(0, k) for k in range(1, 10)], 3, {3: (3, 0), 0: (3, 1), **{k: (0, 2) for k in (1, 2, 4, 5, 6, 7, 8, 9)}}),
    "cycle6": ([(k, (k + 1) % 6) for k in range(6)], 0, {0: (0, 0), 1: (0, 1), 5: (0, 1), 2: (1, 2), 4: (5, 2), 3: (2, 3)}),
    "two_parts": ([(0, 1), (2, 3)], 0, {0: (0, 0), 1: (0, 1)}),
    "loops_dups": ([(1, 1), (1, 2), (2, 1), (1, 2)], 1, {1: (1, 0), 2: (1, 1)}),
    "lone_root": ([], 0, {0: (0, 0)}),
    "complete": ([(a, b) for a in range(5) for b in range(a)], 4, {4: (4, 0), **{k: (4, 1) for k in range(4)}}),
}


@pytest.mark.parametrize("name", HAND)
def test_hand_graphs(spark, name):
    pairs, root, want = HAND[name]
    adj = construct.symmetrize(frame(spark, pairs))
    got = {r["v"]: (r["parent"], r["level"]) for r in search.bfs_level(adj, root).state.collect()}
    assert got == want
    got = {r["v"]: (r["parent"], r["level"]) for r in search.bfs_small(adj, root).collect()}
    assert got == want


@pytest.mark.parametrize("name", ["star", "cycle6", "two_parts"])
def test_small_search_beyond_its_bound(spark, name):
    pairs, root, want = HAND[name]
    got = search.bfs_small(construct.symmetrize(frame(spark, pairs)), root, limit=2)
    assert {r["v"]: (r["parent"], r["level"]) for r in got.collect()} == want


def test_small_search_queries_beyond_their_bound(spark, monkeypatch):
    from gridbfs.operators import relational_scalar
    from gridbfs.plans import bfs_queries

    run = search.bfs_small
    whole = relational_scalar.eccentricity(spark, SMALL).first()
    monkeypatch.setattr(search, "bfs_small", lambda adj, root: run(adj, root, 100))
    assert relational_scalar.eccentricity(spark, SMALL).first() == whole
    assert bfs_queries.val_levels_from_parents(spark, SMALL).agg(F.max("level")).first()[0] == whole["depth"]


def test_sql_search_reaches_the_whole_tree(spark):
    rows = QUERIES["bfs_sql"](spark, "/root/testdata/sf0.01").groupBy("level").count().collect()
    assert dict(rows) == {0: 1, 1: 81, 2: 737, 3: 247, 4: 2286}


@pytest.mark.parametrize("name", HAND)
def test_sql_search_on_hand_graphs(spark, name):
    pairs, root, want = HAND[name]
    construct.symmetrize(frame(spark, pairs)).createOrReplaceTempView("hand_edges")
    assert dict(search.bfs_sql(spark, "hand_edges", root, 4).collect()) == {v: level for v, (_, level) in want.items()}


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("p", [1, 8])
def test_methods_agree(spark, method, p):
    pairs = [(r["u"], r["v"]) for r in generator.kronecker(spark, 6, 4).collect()]
    run, options = METHODS[method]
    handle = construct.construct(frame(spark, pairs), grid_for(method, p), **options)
    root = search.max_degree_root(handle.degrees)
    got = {r["v"]: (r["parent"], r["level"]) for r in run(handle, root).state.collect()}
    assert got == brute(pairs, root)


def exchanges_above(plan: str, leaf: str) -> list[str]:
    """Exchange nodes between the root of a formatted tree and the scan line that holds ``leaf``."""
    lines = plan.splitlines()
    at = next(k for k, x in enumerate(lines) if leaf in x)
    depth = lambda x: len(x) - len(x.lstrip(" :|+-*()0123456789"))
    out, now = [], depth(lines[at])
    for x in reversed(lines[:at]):
        if depth(x) < now:
            now = depth(x)
            out.append(x)
    return [x for x in out if "Exchange" in x]


@pytest.mark.parametrize("method", ["rep_cols", "ship", "grid_base", "grid_codec", "grid_full"])
@pytest.mark.parametrize("limit", [0, 4_000_000])
def test_placed_columns_never_move(spark, monkeypatch, method, limit):
    """Neither with a broadcast nor with a shuffled frontier is there an exchange between the columns' scan and their explosion."""
    if method == "rep_cols" and not limit:
        pytest.skip("replication broadcasts by definition")
    monkeypatch.setattr(search, "REPLICATE_ROWS", limit)
    monkeypatch.setattr(search, "SMALL_FRONTIER", -1)
    run, options = METHODS[method]
    handle = construct.construct(generator.kronecker(spark, 8), grid_for(method, 4), **options)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    plans = []
    real = search.run_loop

    def spy(spark, root, step, *args, **kwargs):
        def seen(level):
            out = step(level)
            plans.append(out._jdf.queryExecution().executedPlan().toString())
            return out

        return real(spark, root, seen, *args, **kwargs)

    monkeypatch.setattr(search, "run_loop", spy)
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        assert run(handle, search.max_degree_root(handle.degrees)).reached > 10
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        handle.drop()
    assert plans
    for plan in plans:
        above = exchanges_above(plan.split("Generate explode(dsts", 1)[1], next(x for x in plan.splitlines() if "FileScan parquet" in x and "dsts" in x))
        assert not above, plan


@pytest.mark.parametrize("max_run", [8, 1 << 16])
def test_replicated_frontier_beyond_a_broadcast(spark, monkeypatch, max_run):
    """However many ids the frontier has beyond the limit, the columns are scanned once a level, stay in place, and nothing is broadcast."""
    pairs = [(r["u"], r["v"]) for r in generator.kronecker(spark, 8).collect()]
    handle = construct.construct(frame(spark, pairs), GridSpec.vertical(4), place="vertical", max_run=max_run)
    root = search.max_degree_root(handle.degrees)
    names = ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.requireAllClusterKeysForCoPartition")
    before = {k: spark.conf.get(k) for k in names}
    plans, real = [], search.run_loop

    def spy(spark, root, step, *args, **kwargs):
        def seen(level):
            out = step(level)
            plans.append((level.size, out._jdf.queryExecution().executedPlan().toString()))
            return out

        return real(spark, root, seen, *args, **kwargs)

    monkeypatch.setattr(search, "run_loop", spy)
    try:
        spark.conf.set(names[0], "-1")
        out = search.bfs_replicated(handle, root, limit=2)
        assert spark.conf.get(names[1]) == before[names[1]]
        assert {r["v"]: (r["parent"], r["level"]) for r in out.state.collect()} == brute(pairs, root)
        assert out.scanned == search.bfs_replicated(handle, root).scanned
    finally:
        spark.conf.set(names[0], before[names[0]])
        handle.drop()
    assert max(size for size, _ in plans) > 50
    for size, plan in plans[: out.depth + 1]:
        scans = [x for x in plan.splitlines() if "FileScan parquet" in x and "dsts" in x]
        assert len(scans) == 1 and not exchanges_above(plan, scans[0]), plan
        assert ("BroadcastExchange" in plan) == (size <= 2), plan


@pytest.mark.parametrize("limit", [0, 4_000_000])
def test_placed_edges_never_move(spark, monkeypatch, limit):
    monkeypatch.setattr(validate, "REPLICATE_ROWS", limit)
    edges = generator.kronecker(spark, 8)
    adj = construct.symmetrize(edges)
    root = search.max_degree_root(construct.degrees(adj))
    state = search.bfs_level(adj, root).state
    grid_ = GridSpec(2, 2)
    placed, table = construct.place_edges(edges, grid_)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        with validate.cells_stay(spark):
            plan = validate.edge_levels(placed, state, "grid", grid_)._jdf.queryExecution().executedPlan().toString()
            scan = next(x for x in plan.splitlines() if "FileScan parquet" in x and "placed_" in x)
            assert not exchanges_above(plan, scan) and (limit or "Bucketed: true" in scan)
            plan = validate.check_parent_edges(placed, state, "grid", grid_)._jdf.queryExecution().executedPlan().toString()
            assert limit or "Bucketed: true" in plan
        assert all(r["ok"] for r in validate.validate(placed, state, root, "grid", grid_).collect())
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        spark.sql(f"drop table {table}")


@pytest.mark.parametrize("name", HAND)
@pytest.mark.parametrize("method", ["rep_cols", "rep_rows", "ship_remote", "grid_full"])
def test_methods_on_hand_graphs(spark, name, method):
    pairs, root, want = HAND[name]
    run, options = METHODS[method]
    handle = construct.construct(frame(spark, pairs), grid_for(method, 4), **options)
    got = {r["v"]: (r["parent"], r["level"]) for r in run(handle, root).state.collect()}
    assert got == want
    handle.drop()


def test_rows_beyond_the_bitmap(spark, monkeypatch):
    pairs = [(r["u"], r["v"]) for r in generator.kronecker(spark, 6, 4).collect()]
    handle = construct.construct(frame(spark, pairs), GridSpec.vertical(4), place="rows", max_run=16)
    root = search.max_degree_root(handle.degrees)
    want = brute(pairs, root)
    for bits in (search.BITMAP_IDS, 1):
        monkeypatch.setattr(search, "BITMAP_IDS", bits)
        assert {r["v"]: (r["parent"], r["level"]) for r in search.bfs_rows(handle, root).state.collect()} == want


@pytest.mark.parametrize("bits", [search.BITMAP_IDS, 1])
@pytest.mark.parametrize("batch", ["2", "10000"])
def test_cut_rows_stop_at_their_first_hit(spark, monkeypatch, bits, batch):
    """A row in runs looks no further than its first hit, across runs and batches, and stays in its bucket."""
    pairs = [(r["u"], r["v"]) for r in generator.kronecker(spark, 6, 4).collect()]
    handle = construct.construct(frame(spark, pairs), GridSpec.vertical(4), place="rows", max_run=4)
    root = search.max_degree_root(handle.degrees)
    want = brute(pairs, root)
    near = collections.defaultdict(set)
    for u, v in pairs:
        if u != v:
            near[u].add(v)
            near[v].add(u)
    scanned = [0] * (max(level for _, level in want.values()) + 1)
    for level in range(len(scanned)):
        for v, all_of in near.items():
            own = want[v][1] if v in want else len(scanned) + 1
            if own > level:
                scanned[level] += sum(u <= want[v][0] for u in all_of) if own == level + 1 else len(all_of)
    monkeypatch.setattr(search, "BITMAP_IDS", bits)
    before = {k: spark.conf.get(k) for k in ("spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.autoBroadcastJoinThreshold")}
    plans = []
    real = search.run_loop

    def spy(spark, root, step, *args, **kwargs):
        def seen(level):
            out = step(level)
            plans.append(out._jdf.queryExecution().executedPlan().toString())
            return out

        return real(spark, root, seen, *args, **kwargs)

    monkeypatch.setattr(search, "run_loop", spy)
    try:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        out = search.bfs_rows(handle, root)
        assert out.scanned == scanned
        assert {r["v"]: (r["parent"], r["level"]) for r in out.state.collect()} == want
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
        handle.drop()
    for plan in plans if bits > 1 else []:
        assert not exchanges_above(plan, next(x for x in plan.splitlines() if "FileScan parquet" in x and "srcs" in x)), plan


def test_level_profile_of_wide_ids(spark, tmp_path):
    """Rows whose sources span more ids than a run holds count as the SQL counts them."""
    duckdb = pytest.importorskip("duckdb")
    docs = [(70_000 * k, " ".join(f"w{x}" for x in range(k, 9, 1 + k % 3)), "en", "web", 0) for k in range(8)]
    path = f"{tmp_path}/documents.parquet"
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").coalesce(1).write.parquet(path)
    got = experiments.e14_level_profile(spark, str(tmp_path), profiled=(("doc_word", "rep_rows"),)).collect()
    con = duckdb.connect()
    con.execute(f"create view documents as select * from read_parquet('{path}/*.parquet')")
    want = con.execute(f"select level, scanned from ({experiments.row_scans_sql('doc_word')}) order by level").fetchall()
    assert [(r["level"], r["scanned"]) for r in got] == want


def profile_against_sql(spark, con, folder, graph):
    """The three drives' profiles of a graph, each with what its SQL counts."""
    got = experiments.e14_level_profile(spark, folder, profiled=tuple((graph, m) for m in ("rep_rows", "rep_cols", "grid_base"))).collect()
    for m, sql in (("rep_rows", experiments.row_scans_sql), ("rep_cols", experiments.column_scans_sql), ("grid_base", experiments.column_scans_sql)):
        want = con.execute(f"select level, scanned from ({sql(graph)}) order by level").fetchall()
        yield m, [(r["level"], r["scanned"]) for r in got if r["method"] == m], want


@pytest.mark.parametrize("docs", [[], [(3 * k - 9, " ".join(f"w{x}" for x in range(k, 9, 1 + k % 3)), "en", "web", 0) for k in range(8)]], ids=["none", "negative"])
def test_level_profile_of_odd_documents(spark, tmp_path, docs):
    """No documents make no levels; negative ids, which no bitmap holds, are found and counted as the SQL has them."""
    duckdb = pytest.importorskip("duckdb")
    path = f"{tmp_path}/documents.parquet"
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").coalesce(1).write.parquet(path)
    con = duckdb.connect()
    con.execute(f"create view documents as select * from read_parquet('{path}/*.parquet')")
    for m, got, want in profile_against_sql(spark, con, str(tmp_path), "doc_word"):
        assert got == want and bool(want) == bool(docs), m


@pytest.mark.parametrize("max_run", [4, 1 << 16])
def test_repeated_tasks_count_once(spark, monkeypatch, max_run):
    """Counts belong to the rows of a level, so a task that runs again changes none."""
    handle = construct.construct(generator.kronecker(spark, 6, 4), GridSpec.vertical(4), place="rows", max_run=max_run)
    root = search.max_degree_root(handle.degrees)
    once = search.bfs_rows(handle, root).scanned
    real = search.run_loop

    def twice(spark, root, step, *args, **kwargs):
        def again(level):
            out = step(level)
            out.collect()
            return out

        return real(spark, root, again, *args, **kwargs)

    monkeypatch.setattr(search, "run_loop", twice)
    assert search.bfs_rows(handle, root).scanned == once and sum(once)
    handle.drop()


def test_level_profile_fits_partitions_to_the_graph(spark, monkeypatch, tmp_path):
    """A small graph has a bucket for each core, a larger one for each share of its tuples, none more than the session has."""
    docs = [(k, " ".join(f"w{x}" for x in range(k, 9)), "en", "web", 0) for k in range(8)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    seen, real = [], experiments._run
    monkeypatch.setattr(experiments, "_run", lambda *a: seen.append(int(spark.conf.get("spark.sql.shuffle.partitions"))) or real(*a))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    cores, profiles = spark.sparkContext.defaultParallelism, []
    try:
        spark.conf.set("spark.sql.shuffle.partitions", 4 * cores)
        for tuples in (1 << 16, 4, 1):
            monkeypatch.setattr(experiments, "PARTITION_TUPLES", tuples)
            profiles.append(sorted(experiments.e14_level_profile(spark, str(tmp_path), profiled=(("doc_word", "rep_rows"),)).collect()))
            assert spark.conf.get("spark.sql.shuffle.partitions") == str(4 * cores)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert seen == [cores, 11, 4 * cores] and profiles[0] == profiles[1] == profiles[2]


@pytest.mark.parametrize("docs", [0, 12])
def test_ablation_builds_a_graph_once(spark, monkeypatch, tmp_path, docs):
    """Steps of one placement share it, all share one adjacency, partitions fit the graph, and the rows are those of SQL; no tuples, no tree."""
    duckdb = pytest.importorskip("duckdb")
    texts = [(k, " ".join(f"w{x}" for x in range(k, 40, 1 + k % 3)), "en", "web", 0) for k in range(docs)]
    path = f"{tmp_path}/documents.parquet"
    spark.createDataFrame(texts, "doc_id long, text string, lang string, source string, n_chars long").coalesce(1).write.parquet(path)
    built, placed, real, write = [], [], construct.symmetrize, construct.write_bucketed
    monkeypatch.setattr(construct, "symmetrize", lambda *a, **k: built.append(1) or real(*a, **k))
    monkeypatch.setattr(construct, "write_bucketed", lambda df, n, *a, **k: placed.append(n) or write(df, n, *a, **k))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        spark.conf.set("spark.sql.shuffle.partitions", 4 * spark.sparkContext.defaultParallelism)
        got = [tuple(r) for r in experiments.e7_ablation(spark, str(tmp_path), graphs=("doc_word",)).collect()]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    con = duckdb.connect()
    con.execute(f"create view documents as select * from read_parquet('{path}/*.parquet')")
    monkeypatch.setattr(experiments, "_union", lambda parts: parts)
    want = [con.execute(x).fetchone() for x in experiments._ladder_sql()[len(experiments.LADDER) :]]
    assert got == want
    assert len(built) == 1 and placed == [spark.sparkContext.defaultParallelism] * 4  # by source, in cells, the vertex map, in cells with it


def test_directed_adjacency_reads_all_levels(spark):
    adj = frame(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (3, 1)]).select(F.col("u").alias("src"), F.col("v").alias("dst"))
    out = search.bfs_level(adj, 0, symmetric=False)
    assert out.depth == 3 and out.reached == 4


def test_scan_pushes_filters_and_prunes(spark):
    from gridbfs.sources.tables import load_table

    df = load_table(spark, SMALL, "orders").filter("o_custkey = 7").select("o_orderkey")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(o_custkey,7)" in plan and "o_totalprice" not in plan


# ------------------------------------------------------------------ grid


def test_tabulated_grids():
    want = [(1, 1), (1, 2), (2, 2), (2, 4), (4, 4), (4, 8), (8, 8), (8, 16), (16, 16), (16, 32), (32, 32), (32, 64)]
    assert [(g.rows, g.cols) for g in map(GridSpec.for_processes, grid.TABULATED)] == want
    with pytest.raises(ValueError):
        GridSpec.for_processes(6)
    assert GridSpec(4, 8).partners() == 10 and GridSpec.vertical(8).partners() == 7
    g = grid.choose_grid(1 << 30, 1 << 34, 64)
    assert g.size == 64


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 9), st.integers(1, 9), st.integers(1, 500))
def test_owned_counts(r, c, n):
    g = GridSpec(r, c)
    counts = collections.Counter(v % g.size for v in range(n))
    assert all(g.owned(p, n) == counts[p] for p in range(g.size))
    assert g.bitmap_bytes(n) == sum(-(-counts[p] // 8) for p in range(g.size))


@pytest.mark.parametrize("layout", ["round_robin", "block"])
def test_placement(spark, layout):
    g = GridSpec(3, 4, layout, 100)
    v = F.col("v")
    rows = spark.range(100).select(F.col("id").alias("v")).select("v", g.owner(v).alias("o"), g.local(v).alias("l"), g.row(v).alias("i"), g.col(v).alias("j"), g.global_id(g.owner(v), g.local(v)).alias("back")).collect()
    assert all(r["back"] == r["v"] and r["o"] == r["j"] * 3 + r["i"] and 0 <= r["o"] < 12 for r in rows)


def test_degenerate_grids_move_one_way(spark):
    edges = generator.kronecker(spark, 7)
    adj = construct.symmetrize(edges)
    state = search.bfs_level(adj, search.max_degree_root(construct.degrees(adj))).state
    flat = metrics.level_stats(state, adj, GridSpec(8, 1), 128).collect()
    wide = metrics.level_stats(state, adj, GridSpec(1, 8), 128).collect()
    square = metrics.level_stats(state, adj, GridSpec(2, 4), 128).collect()
    assert all(r["fold_bytes"] == 0 and r["expand_bytes"] > 0 for r in flat) and len({r["expand_bytes"] for r in flat}) == 1
    assert all(r["expand_bytes"] == 0 for r in wide) and sum(r["fold_bytes"] for r in wide) > 0
    assert all(r["fold_bytes"] <= r["fold_raw_bytes"] for r in square)
    assert sum(r["tuples"] for r in square) < sum(r["tuples"] for r in wide)
    assert sum(r["scanned"] for r in square) == adj.join(state.withColumnRenamed("v", "src"), "src").count()


# ------------------------------------------------------------------ construction


def test_degree_sort_is_a_bijection(spark):
    adj = construct.symmetrize(generator.kronecker(spark, 8))
    rows = construct.degree_sort(construct.degrees(adj), GridSpec(2, 2)).collect()
    by = collections.defaultdict(list)
    for r in rows:
        by[r["owner"]].append((r["sorted_local"], r["degree"], r["v"]))
    for own in by.values():
        own.sort()
        assert [x[0] for x in own] == list(range(len(own)))
        assert [x[1] for x in own] == sorted((x[1] for x in own), reverse=True)


def test_pointers_cover_cells(spark):
    adj = construct.symmetrize(generator.kronecker(spark, 7))
    g = GridSpec(2, 2)
    cells = {(r["cell_i"], r["cell_j"]): r["entries"] for r in grid.grid_report(adj, g).collect()}
    ends = collections.Counter()
    for r in construct.csc_pointers(construct.column_counts(adj, g)).collect():
        ends[r["cell_i"], r["cell_j"]] = max(ends[r["cell_i"], r["cell_j"]], r["end"])
    assert ends == collections.Counter(cells) and sum(cells.values()) == adj.count()


def test_dense_ids_follow_order(spark):
    keys = [("b",), ("a",), ("é",), ("",), ("Z",), ("aa",)] + [(f"k{i:04d}",) for i in range(500)]
    got = {r["key"]: r["vid"] for r in dense_ids(spark.createDataFrame(keys, "key string").repartition(5), "key").collect()}
    assert got == {k: i for i, k in enumerate(sorted(k for k, in keys))}


# ------------------------------------------------------------------ codec


def test_worked_codes():
    for x, want in ((0, "00"), (127, "7F"), (128, "8001"), (300, "AC02"), (16383, "FF7F"), (16384, "808001")):
        assert codec.vlq_encode_array(np.array([x])).hex().upper() == want
    assert codec.vlq_encode_array(np.array([300, 1, 0, 2])).hex().upper() == "AC02010002"
    bits, degree = "01100001", {1: 2, 2: 1, 7: 3}
    u = [k for k, b in enumerate(bits) if b == "1" for _ in range(degree[k])]
    assert u == [1, 1, 2, 7, 7, 7]
    assert codec.vlq_encode_array(np.diff(u, prepend=0)).hex() == "010001050000"
    assert [(v // 64, v % 64) for v in (533, 12, 63, 1222)] == [(8, 21), (0, 12), (0, 63), (19, 6)]
    assert metrics.alltoall_share(1024 << 20, 256) == 4 << 20


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, (1 << 62) - 1), max_size=50))
def test_codes_round_trip(values):
    assert codec.vlq_decode_array(codec.vlq_encode_array(np.array(values, np.uint64))).tolist() == values


@pytest.mark.parametrize("packet", [1, 3, 4096])
@pytest.mark.parametrize("kind", ["vlq", "vlq_sorted"])
def test_packets_round_trip(spark, packet, kind):
    adj = construct.symmetrize(generator.kronecker(spark, 7))
    g = GridSpec(2, 4)
    rows = adj.select(F.lit(1).alias("level"), F.col("src").alias("u"), F.col("dst").alias("v"))
    tuples = codec.fold_tuples(rows, g)
    packets = codec.encode_packets(tuples, kind, packet)
    assert packets.agg(F.max("n")).first()[0] <= packet
    key = ["level", "snd_i", "snd_j", "rcv_i", "rcv_j", "u", "local"]
    assert sorted(map(tuple, codec.decode_packets(packets, kind).select(key).collect())) == sorted(map(tuple, tuples.select(key).collect()))
    alone = codec.decode_packets(packets.orderBy("n").limit(1), kind)
    assert alone.count() >= 1


# ------------------------------------------------------------------ validation


@pytest.fixture(scope="module")
def solved(spark):
    from gridbfs.sources.scratch import materialize

    edges = materialize(frame(spark, [(0, 1), (0, 2), (1, 3), (2, 4), (3, 5), (1, 4), (6, 7), (2, 5)]), "edges")
    adj = construct.symmetrize(edges)
    return edges, materialize(search.bfs_level(adj, 0).state, "state")


@pytest.mark.parametrize("method", ["naive", "grid"])
def test_valid_search_passes(spark, solved, method):
    edges, state = solved
    g = GridSpec(2, 2)
    given_edges = edges if method == "naive" else construct.place_edges(edges, g)[0]
    rows = validate.validate(given_edges, state, 0, method, g).collect()
    assert {r["rule"] for r in rows} == {1, 2, 3, 4, 5} and all(r["ok"] for r in rows)


@pytest.mark.parametrize(("fault", "victim", "rule"), [("broken_parent", 3, 1), ("skipped_level", 3, 2), ("cycle", 3, 1), ("foreign_edge", 3, 5), ("missing_branch", 5, 4)])
def test_faults_are_caught(spark, solved, fault, victim, rule):
    edges, state = solved
    rows = {r["rule"]: r["violations"] for r in validate.validate(edges, validate.corrupt(state, fault, victim), 0).collect()}
    assert rows[rule] > 0


def test_levels_from_parents(spark, solved):
    _, state = solved
    got = {r["v"]: r["level"] for r in validate.levels_from_parents(state.select("v", "parent"), 0).collect()}
    assert got == {r["v"]: r["level"] for r in state.collect()}


# ------------------------------------------------------------------ measures and profiles


def test_problem_sizes():
    sizes = {n: generator.problem_class(n) for n, _ in generator.CLASSES}
    assert sizes["toy"].bytes == 17_179_869_184 and round(sizes["huge"].bytes / 1e15, 2) == 1.13
    assert round((1 << 40) / 10.58 / 1e9, 1) == 103.9


def test_replicated_volume_is_linear():
    a, b = metrics.replicated_bytes(1 << 30, 64, 8), metrics.replicated_bytes(1 << 31, 128, 8)
    assert 1.9 < b / a < 2.1


def test_profiles():
    assert conf.thread_plan(12) == {"senders": 11, "receivers": 11, "communication": 1, "total": 23}
    assert conf.profile("pinned", 24, 2)["spark.executor.cores"] == "12"
    assert conf.shuffle_partitions(1 << 40) == 4096
    assert choose_form(10, 1 << 20) == "rows" and choose_form(1 << 18, 1 << 20) == "bitmap"


def test_bitmaps(spark):
    ids = [0, 1, 7, 8, 32767, 32768, 100_000]
    bits = bitmaps.frontier_bitmap(spark.createDataFrame([(i,) for i in ids], "v long"))
    assert sorted(r["v"] for r in bitmaps.frontier_members(bits).collect()) == ids


def test_whole_benchmark(spark):
    runs, summary, times = run_benchmark(generator.kronecker(spark, 6), 4, "grid_full", 2)
    rows = runs.collect()
    assert len(rows) == 2 and all(r["ok"] for r in rows) and times["construct_s"] > 0
    assert summary.first()["best"] == max(r["teps"] for r in rows)


def test_locality_gains_from_sorting(spark):
    deg = construct.degrees(construct.symmetrize(generator.kronecker(spark, 11)))
    g = GridSpec(1, 1)
    plain = {r["share"]: r["lines"] for r in metrics.visited_locality(deg, g, line_bits=64).collect()}
    ranked = {r["share"]: r["lines"] for r in metrics.visited_locality(deg, g, construct.degree_sort(deg, g), line_bits=64).collect()}
    assert ranked[90] < plain[90]


# ------------------------------------------------------------------ registry


def test_registry():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 200
    import __spark_entry__ as e

    assert set(QUERIES) <= set(e.queries()) and set(ORACLES) <= set(e.oracle_sql())


def test_entry(spark):
    import __spark_entry__ as e

    assert sum(r["vertices"] for r in e.entry(spark).collect()) == 210
