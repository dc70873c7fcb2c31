"""Registered queries of the graph methods: extraction, construction, searches, validation, codec, measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs import grid as grids
from gridbfs.functions import metrics
from gridbfs.grid import GridSpec
from gridbfs.operators import codec, construct, search, validate
from gridbfs.plans import graph_sql as gs
from gridbfs.plans.benchmark import METHODS
from gridbfs.plans.registry import query
from gridbfs.sources import generator
from gridbfs.sources.graphs import GRAPHS, extract_edges
from gridbfs.sources.scratch import materialize

GRID = GridSpec(4, 4)
DEEP = ("event_chain",)


def edges_of(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    return extract_edges(spark, sf_dir, graph)


def graph_of(spark: SparkSession, sf_dir: str, graph: str = "cust_supp", grid: GridSpec = GRID, place: str | None = None, **options) -> tuple[construct.GraphHandle, int]:
    """A constructed graph and its root; searches name the place that they scan, measures need none."""
    handle = construct.construct(materialize(edges_of(spark, sf_dir, graph), "edges"), grid, place=place, **options)
    return handle, search.max_degree_root(handle.degrees)


def vertex_count(handle: construct.GraphHandle) -> int:
    top = handle.degrees.agg(F.max("v")).first()[0]
    return 0 if top is None else top + 1


# ------------------------------------------------------------------ graphs


def _register_graph(name: str) -> None:
    sql = f"select u::bigint as u, v::bigint as v from ({gs.raw(name)})"

    @query(f"graph_{name}", sql)
    def _(spark, sf_dir):
        return edges_of(spark, sf_dir, name)


for _name in GRAPHS:
    _register_graph(_name)

query("kron_edges", f"select u, v from ({gs.kron()})")(lambda spark, sf_dir: generator.kronecker(spark, 10))
query("kron_degree_hist", gs.ctes("kron", search=False) + " select degree, count(*)::bigint as vertices from deg group by degree")(
    lambda spark, sf_dir: metrics.degree_histogram(construct.degrees(construct.symmetrize(generator.kronecker(spark, 10))))
)


@query("kron_scrambled", f"select (u * {0x9E3779B1 % 1024 | 1} + 42) % 1024 as u, (v * {0x9E3779B1 % 1024 | 1} + 42) % 1024 as v from ({gs.kron()})")
def kron_scrambled(spark, sf_dir):
    return generator.kronecker(spark, 10, scramble=True)


@query("gen_mesh", "select i as u, i + 1 as v from range(0, 600) t(i) where i % 30 < 29 union all select i, i + 30 from range(0, 570) t(i)")
def gen_mesh(spark, sf_dir):
    return generator.mesh_edges(spark, 30, 20)


_DRAW = "('0x' || substr(md5('42:{}:' || e), 1, 8))::bigint % 1000"
query("gen_uniform", f"select {_DRAW.format('u')} as u, {_DRAW.format('v')} as v from range(0, 8000) t(e)")(lambda spark, sf_dir: generator.uniform_edges(spark, 1000, 8000))

_CLASSES = ", ".join(f"('{n}', {s})" for n, s in generator.CLASSES)


@query(
    "m_problem_classes",
    f"select name, scale::int as scale, (2::hugeint ** scale)::bigint as vertices, (16 * 2::hugeint ** scale)::bigint as edges, (256 * 2::hugeint ** scale)::bigint as bytes from (values {_CLASSES}) t(name, scale)",
)
def m_problem_classes(spark, sf_dir):
    return generator.problem_classes(spark)


# ------------------------------------------------------------------ construction


_G = gs.place(4, 4)
_PS = gs.ctes("part_supp", search=False)


def _adj(spark, sf_dir, graph="part_supp"):
    return construct.symmetrize(edges_of(spark, sf_dir, graph))


query("k1_symmetrize", _PS + " select src, dst from adj")(lambda spark, sf_dir: _adj(spark, sf_dir))
query(
    "k1_symmetrize_raw",
    _PS + " select u as src, v as dst from raw union all select v, u from raw",
)(lambda spark, sf_dir: construct.symmetrize(edges_of(spark, sf_dir, "part_supp"), drop_loops=False, dedup=False))

_COUNTS = f"select {_G['row'].format('dst')} as cell_i, {_G['col'].format('src')} as cell_j, src, count(*)::bigint as cnt from adj group by all"
query("k1_counts", f"{_PS} {_COUNTS}")(lambda spark, sf_dir: construct.column_counts(_adj(spark, sf_dir), GRID))
query("k1_degrees", _PS + " select v, degree from deg")(lambda spark, sf_dir: construct.degrees(_adj(spark, sf_dir)))


@query(
    "k1_pointers",
    f"""{_PS}, c as ({_COUNTS}), e as (select *, sum(cnt) over (partition by cell_i, cell_j order by src) as e from c)
    select cell_i, cell_j, src, (e - cnt)::bigint as "begin", e::bigint as "end" from e""",
)
def k1_pointers(spark, sf_dir):
    return construct.csc_pointers(construct.column_counts(_adj(spark, sf_dir), GRID))


def _packed_sql(key: str, other: str) -> str:
    return f"""{_PS} select {_G['row'].format('dst')} as cell_i, {_G['col'].format('src')} as cell_j, {key}, count(*)::bigint as entries,
      sum({other} * (rn + 1))::bigint as checksum from (
        select *, row_number() over (partition by {_G['row'].format('dst')}, {_G['col'].format('src')}, {key} order by {other}) - 1 as rn from adj) group by all"""


def _packed(packed: DataFrame, key: str, array: str) -> DataFrame:
    weighted = F.aggregate(F.transform(array, lambda x, i: x * (i + 1)), F.lit(0).cast("long"), lambda a, x: a + x)
    return packed.select("cell_i", "cell_j", key, F.size(array).cast("long").alias("entries"), weighted.alias("checksum"))


query("k1_csc_checksum", _packed_sql("src", "dst"))(lambda spark, sf_dir: _packed(construct.csc(_adj(spark, sf_dir), GRID), "src", "dsts"))
query("k1_csr_checksum", _packed_sql("dst", "src"))(lambda spark, sf_dir: _packed(construct.csr(_adj(spark, sf_dir), GRID), "dst", "srcs"))

_MAP = f"select {_G['owner'].format('v')} as owner, (row_number() over (partition by v % 16 order by degree desc, v) - 1)::bigint as sorted_local, v, degree from deg"
query("k1_degree_sort", f"{_PS} {_MAP}")(lambda spark, sf_dir: construct.degree_sort(construct.degrees(_adj(spark, sf_dir)), GRID))
query(
    "k1_degree_sort_none",
    f"{_PS} {_MAP.replace('degree desc, v', 'v')}",
)(lambda spark, sf_dir: construct.degree_sort(construct.degrees(_adj(spark, sf_dir)), GRID, "none"))
query(
    "k1_degree_sort_global",
    f"{_PS} select {_G['owner'].format('v')} as owner, (row_number() over (order by degree desc, v) - 1)::bigint as sorted_local, v, degree from deg",
)(lambda spark, sf_dir: construct.degree_sort(construct.degrees(_adj(spark, sf_dir)), GRID, "global"))


@query("k1_apply_map", f"{_PS}, m as ({_MAP}) select src, dst, m.sorted_local as dst_sorted from adj join m on m.v = dst")
def k1_apply_map(spark, sf_dir):
    adj = materialize(_adj(spark, sf_dir), "adj")
    return construct.apply_map(adj, construct.degree_sort(construct.degrees(adj), GRID)).select("src", "dst", "dst_sorted")


@query("k1_partition_edges", f"{_PS} select {_G['row'].format('u')} as cell_i, {_G['col'].format('v')} as cell_j, count(*)::bigint as edges from raw group by all")
def k1_partition_edges(spark, sf_dir):
    return construct.partition_edges(edges_of(spark, sf_dir, "part_supp"), GRID).groupBy("cell_i", "cell_j").agg(F.count("*").alias("edges"))


@query("k1_construct", f"{_PS}, m as ({_MAP}) select count(*)::bigint as entries, sum(src)::bigint as s, sum(dst)::bigint as d, sum(m.sorted_local)::bigint as m from adj join m on m.v = dst")
def k1_construct(spark, sf_dir):
    handle, _ = graph_of(spark, sf_dir, "part_supp", place="columns", vertex_sort=True)
    entries = handle.placed.select("src", F.explode("dsts").alias("e")).select("src", "e.dst", "e.dst_sorted")
    return entries.agg(F.count("*").alias("entries"), F.sum("src").alias("s"), F.sum("dst").alias("d"), F.sum("dst_sorted").alias("m"))


# ------------------------------------------------------------------ partitioning


def _cells_sql(r: int, c: int) -> str:
    g = gs.place(r, c)
    return f"{_PS} select {g['row'].format('dst')} as cell_i, {g['col'].format('src')} as cell_j, count(*)::bigint as entries from adj group by all"


def _cells(spark, sf_dir, grid):
    return grids.with_cells(_adj(spark, sf_dir), grid).groupBy("cell_i", "cell_j").agg(F.count("*").alias("entries"))


query("part_vertical", _cells_sql(16, 1))(lambda spark, sf_dir: _cells(spark, sf_dir, GridSpec.vertical(16)))
query("part_horizontal", _cells_sql(1, 16))(lambda spark, sf_dir: _cells(spark, sf_dir, GridSpec.horizontal(16)))
query("part_grid", _cells_sql(4, 4))(lambda spark, sf_dir: _cells(spark, sf_dir, GRID))


@query(
    "part_block_layout",
    f"""{_PS}, n as (select max(v) + 1 as n, (max(v) + 16) // 16 as b from deg)
    select ((dst // b) % 4)::int as cell_i, ((src // b) // 4)::int as cell_j, count(*)::bigint as entries from adj, n group by all""",
)
def part_block_layout(spark, sf_dir):
    adj = materialize(_adj(spark, sf_dir), "adj")
    n = adj.agg(F.max("src")).first()[0] + 1
    return grids.with_cells(adj, GridSpec(4, 4, "block", n)).groupBy("cell_i", "cell_j").agg(F.count("*").alias("entries"))


_TABULATED = ", ".join(f"({1 << k}, {k})" for k in range(12))
query("part_table1", f"select p::int as p, (1 << (k // 2))::int as r, (1 << (k - k // 2))::int as c from (values {_TABULATED}) t(p, k)")(lambda spark, sf_dir: grids.grid_table(spark))
query(
    "m_partners",
    f"select p::int as p, (p - 1)::int as flat, ((1 << (k // 2)) + (1 << (k - k // 2)) - 2)::int as grid from (values {_TABULATED}) t(p, k)",
)(lambda spark, sf_dir: metrics.partners_table(spark))


@query(
    "part_report",
    f"""{_PS} select {_G['row'].format('dst')} as cell_i, {_G['col'].format('src')} as cell_j, count(*)::bigint as entries, count(distinct src)::bigint as sources,
      count(distinct case when {_G['row'].format('src')} <> {_G['row'].format('dst')} then {_G['row'].format('src')} end)::bigint as expand_partners,
      count(distinct case when {_G['col'].format('dst')} <> {_G['col'].format('src')} then {_G['col'].format('dst')} end)::bigint as fold_partners from adj group by all""",
)
def part_report(spark, sf_dir):
    return grids.grid_report(_adj(spark, sf_dir), GRID)


# ------------------------------------------------------------------ searches


def _state_sql(graph: str) -> str:
    return gs.ctes(graph) + " select v, parent, level from state"


def _search(name: str, run, graph: str = "cust_supp", **options) -> None:
    @query(name, _state_sql(graph))
    def _(spark, sf_dir):
        handle, root = graph_of(spark, sf_dir, graph, **options)
        out = run(handle, root)
        return out.state if isinstance(out, search.BfsResult) else out


@query("spmv_step", gs.ctes("cust_supp") + " select dst as v, count(*)::bigint as val from adj join lev on lev.v = src and level = 1 group by dst")
def spmv_step(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir)
    first = handle.adj.filter(F.col("src") == root).select(F.col("dst").alias("v"), F.lit(1).cast("long").alias("val"))
    return search.spmv(handle.adj, first)


_COLS = {"place": "columns"}
_search("bfs_level", lambda g, r: search.bfs_level(g.adj, r))
_search("bfs_spmv", lambda g, r: search.bfs_spmv(g.adj, r))
_search("bfs_rep_cols", lambda g, r: search.bfs_replicated(g, r, "columns"), grid=GridSpec.vertical(16), place="vertical")
_search("bfs_rep_cols_slices", lambda g, r: search.bfs_replicated(g, r, "columns", limit=100), grid=GridSpec.vertical(16), place="vertical")
_search("bfs_rep_rows", lambda g, r: search.bfs_replicated(g, r, "rows"), grid=GridSpec.vertical(16), place="rows")
_search("bfs_rep_rows_doc_word", lambda g, r: search.bfs_replicated(g, r, "rows"), graph="doc_word", grid=GridSpec.vertical(16), place="rows")
_search("bfs_ship", lambda g, r: search.bfs_ship(g, r), grid=GridSpec.horizontal(16), **_COLS)
_search("bfs_ship_remote", lambda g, r: search.bfs_ship(g, r, "remote_min"), grid=GridSpec.horizontal(16), **_COLS)
_search("bfs_grid_base", lambda g, r: search.bfs_grid(g, r, "raw"), **_COLS)
_search("bfs_grid_codec", lambda g, r: search.bfs_grid(g, r, "vlq"), **_COLS)
_search("bfs_grid_codec_uncombined", lambda g, r: search.bfs_grid(g, r, "vlq", combine=False), **_COLS)
_search("bfs_grid_pinned", lambda g, r: METHODS["grid_pinned"][0](g, r), **_COLS)
_search("bfs_grid_full", lambda g, r: METHODS["grid_full"][0](g, r), vertex_sort=True, **_COLS)
_search("bfs_grid_sorted_raw", lambda g, r: search.bfs_grid(g, r, "raw"), vertex_sort=True, **_COLS)
_search("bfs_grid_vlq_sorted", lambda g, r: search.bfs_grid(g, r, "vlq_sorted"), vertex_sort=True, **_COLS)
_search("bfs_grid_bitmap", lambda g, r: search.bfs_grid(g, r, "raw", "bitmap"), **_COLS)
_search("bfs_grid_auto", lambda g, r: search.bfs_grid(g, r, "raw", "auto"), **_COLS)
_search("bfs_grid_r1", lambda g, r: search.bfs_grid(g, r), grid=GridSpec(1, 16), vertex_sort=True, **_COLS)
_search("bfs_grid_c1", lambda g, r: search.bfs_grid(g, r), grid=GridSpec(16, 1), vertex_sort=True, **_COLS)
_search("bfs_grid_p1", lambda g, r: search.bfs_grid(g, r), grid=GridSpec(1, 1), **_COLS)
for _name in ("doc_word", "geo_tree", "page_link", "conv_chain", "kron", "part_supp", "doc_line"):
    _search(f"bfs_grid_full_{_name}", lambda g, r: METHODS["grid_full"][0](g, r), graph=_name, vertex_sort=True, **_COLS)


def _scanned_query(name: str, graph: str, run, sql: str, **options) -> None:
    @query(name, sql)
    def _(spark, sf_dir):
        """Entries that the engine looked at, counted while it searched."""
        handle, root = graph_of(spark, sf_dir, graph, **options)
        return spark.createDataFrame(list(enumerate(run(handle, root).scanned)), "level int, scanned long")


def column_scans_sql(graph: str) -> str:
    return gs.ctes(graph) + """ select l.level, coalesce(count(a.dst), 0)::bigint as scanned from lev l left join adj a on a.src = l.v group by l.level"""


def row_scans_sql(graph: str) -> str:
    return gs.ctes(graph) + """, hit as (select a.dst as v, min(rn) as hit from (select *, row_number() over (partition by dst order by src) as rn from adj) a
      join lev x on x.v = a.dst join lev p on p.v = a.src and p.level = x.level - 1 group by a.dst),
    todo as (select l.level, d.v, d.degree, x.level as own from (select distinct level from lev) l, deg d left join lev x on x.v = d.v where coalesce(x.level, 1000000) > l.level)
    select l.level, coalesce(sum(case when own = l.level + 1 then hit else degree end), 0)::bigint as scanned
    from (select distinct level from lev) l left join todo on todo.level = l.level left join hit using (v) group by l.level"""


for _name in ("cust_supp", "doc_word", "event_mesh"):
    _scanned_query(f"bfs_scanned_columns_{_name}", _name, lambda g, r: search.bfs_grid(g, r, "raw"), column_scans_sql(_name), **_COLS)
for _name in ("cust_supp", "doc_word"):
    _scanned_query(f"bfs_scanned_rows_{_name}", _name, lambda g, r: search.bfs_rows(g, r), row_scans_sql(_name), place="rows")
_search("bfs_level_event_mesh", lambda g, r: search.bfs_level(g.adj, r), graph="event_mesh")
_search("bfs_small_event_mesh", lambda g, r: search.bfs_small(g.adj, r), graph="event_mesh")


@query("bfs_small_event_chain", gs.ctes("event_chain", bound=400) + " select v, parent, level from state")
def bfs_small_event_chain(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir, "event_chain")
    return search.bfs_small(handle.adj, root)


_ROOTS = "select v from (select v, md5('42:' || v) as h from deg order by h, v limit 4)"


@query("bfs_roots", gs.ctes("cust_supp", search=False) + f" {_ROOTS}")
def bfs_roots(spark, sf_dir):
    handle, _ = graph_of(spark, sf_dir)
    return search.sample_roots(handle.degrees, 4)


@query(
    "bfs_multi",
    gs.ctes("cust_supp", search=False) + f""", roots as materialized ({_ROOTS}),
    walk(r, v, level) as (select v, v, 0 from roots union select w.r, a.dst, w.level + 1 from walk w join adj a on a.src = w.v where w.level < 6),
    lev as materialized (select r, v, min(level)::int as level from walk group by r, v),
    up as (select x.r, a.dst as v, min(a.src) as parent from adj a join lev x on x.v = a.dst join lev p on p.r = x.r and p.v = a.src and p.level = x.level - 1 group by all)
    select lev.r as root_id, lev.v, coalesce(up.parent, lev.v) as parent, lev.level from lev left join up on up.r = lev.r and up.v = lev.v""",
)
def bfs_multi(spark, sf_dir):
    handle, _ = graph_of(spark, sf_dir)
    return search.bfs_multi(handle.adj, search.sample_roots(handle.degrees, 4))


@query("bfs_sql", gs.ctes("geo_tree") + " select v, level from lev")
def bfs_sql(spark, sf_dir):
    """The recursion is as deep as the search by levels finds the table to be."""
    handle, root = graph_of(spark, sf_dir, "geo_tree")
    depth = search.bfs_level(handle.adj, root).depth
    handle.adj.select("src", "dst").createOrReplaceTempView("search_edges")
    return search.bfs_sql(spark, "search_edges", root, depth)


@query("bfs_both_sides_sorted", _state_sql("cust_supp"))
def bfs_both_sides_sorted(spark, sf_dir):
    """The rejected variant: parents come out as sorted numbers and cost one more exchange to turn back."""
    handle, root = graph_of(spark, sf_dir, place="columns", vertex_sort=True)
    state = search.bfs_grid(handle, root).state
    there = handle.mapping.select(F.col("v").alias("parent"), F.col("owner").alias("parent_owner"), F.col("sorted_local").alias("parent_sorted"))
    return construct.unmap_parents(state.join(there, "parent").drop("parent"), handle.mapping)


@query("bfs_expand_bitmap", gs.ctes("cust_supp") + " select v // 32768 as bucket, count(*)::bigint as bits from lev where level = 1 group by all")
def bfs_expand_bitmap(spark, sf_dir):
    from gridbfs.functions.bitmaps import frontier_bitmap

    handle, root = graph_of(spark, sf_dir)
    first = handle.adj.filter(F.col("src") == root).select(F.col("dst").alias("v"))
    return frontier_bitmap(first).select("bucket", F.bitmap_count("bits").alias("bits"))


# ------------------------------------------------------------------ validation


def _report_sql(graph: str = "cust_supp") -> str:
    return "select rule::int as rule, name, 0::bigint as violations, true as ok from (values " + ", ".join(f"({k}, '{n}')" for k, n in validate.NAMES.items()) + ") t(rule, name)"


def _checked(method: str, graph: str = "cust_supp"):
    def run(spark, sf_dir):
        handle, root = graph_of(spark, sf_dir, graph)
        state = search.bfs_level(handle.adj, root).state
        edges = handle.edges if method == "naive" else construct.place_edges(handle.edges, GRID)[0]
        return validate.validate(edges, state, root, method, GRID)

    return run


# one fault each, at a vertex that SQL finds too: the reached one of largest number that is no parent
_VICTIM = "victim as materialized (select max(v) as v from state where v <> parent and v not in (select parent from state))"
_BAD_STATES = {
    "broken_parent": "select s.v, case when s.v = x.v then -7 else s.parent end as parent, s.level from state s, victim x",
    "skipped_level": "select s.v, s.parent, case when s.v = x.v then s.level + 2 else s.level end as level from state s, victim x",
    "cycle": "select s.v, case when s.v = x.v then s.v else s.parent end as parent, s.level from state s, victim x",
    "missing_branch": "select s.v, s.parent, s.level from state s, victim x where s.v <> x.v",
}


def _rules_sql(bad: str) -> str:
    """The five rules over a state with a fault, in SQL."""
    return gs.ctes("geo_tree") + f""", {_VICTIM}, bad as materialized ({bad}),
    tree as (select b.*, p.level as up from bad b left join bad p on p.v = b.parent),
    ends as (select a.level as lu, b.level as lv from raw left join bad a on a.v = raw.u left join bad b on b.v = raw.v),
    n as (select 1 as rule, count(*) filter (case when v = (select v from root) then parent <> v or level <> 0 else up is null or parent = v or up >= level end) as n from tree
      union all select 2, count(*) filter (v <> parent and coalesce(level <> up + 1, true)) from tree
      union all select 3, count(*) filter ((lu is null) <> (lv is null) or abs(lu - lv) > 1) from ends
      union all select 4, count(*) filter ((lu is null) <> (lv is null)) from ends
      union all select 5, count(*) from bad b where v <> parent and not exists (select 1 from adj where src = b.v and dst = b.parent))
    select rule::int as rule, n::bigint as violations from n"""


def _register_fault(kind: str, method: str) -> None:
    @query(f"val_fault_{kind}_{method}", _rules_sql(_BAD_STATES[kind]))
    def _(spark, sf_dir):
        handle, root = graph_of(spark, sf_dir, "geo_tree")
        state = materialize(search.bfs_level(handle.adj, root).state, "state")
        leaves = state.filter("v <> parent").join(state.select(F.col("parent").alias("v")).distinct(), "v", "left_anti")
        bad = materialize(validate.corrupt(state, kind, leaves.agg(F.max("v")).first()[0]), "bad-state")
        edges = handle.edges if method == "naive" else construct.place_edges(handle.edges, GRID)[0]
        return validate.validate(edges, bad, root, method, GRID).select("rule", "violations")


for _name in _BAD_STATES:
    _register_fault(_name, "naive")
    _register_fault(_name, "grid")


query("val_naive", _report_sql())(_checked("naive"))
query("val_grid", _report_sql())(_checked("grid"))
query("val_geo_tree", _report_sql())(_checked("grid", "geo_tree"))


def _edge_levels_sql() -> str:
    return gs.ctes("geo_tree") + """ select a.level as lu, b.level as lv, count(*)::bigint as edges from raw
      left join lev a on a.v = raw.u left join lev b on b.v = raw.v group by all"""


@query("val_edge_levels", _edge_levels_sql())
def val_edge_levels(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir, "geo_tree")
    state = search.bfs_level(handle.adj, root).state
    placed, _ = construct.place_edges(handle.edges, GRID)
    with validate.cells_stay(spark):
        return materialize(validate.edge_levels(placed, state, "grid", GRID).groupBy("lu", "lv").agg(F.count("*").alias("edges")), "edge-levels")


@query("val_levels_from_parents", gs.ctes("event_mesh") + " select v, level from lev")
def val_levels_from_parents(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir, "event_mesh")
    return validate.levels_from_parents(search.bfs_small(handle.adj, root).select("v", "parent"), root)


# ------------------------------------------------------------------ codec


def _tuples(spark, sf_dir, graph="cust_supp"):
    handle, root = graph_of(spark, sf_dir, graph)
    state = search.bfs_level(handle.adj, root).state
    return codec.fold_tuples(metrics.scanned_tuples(state, handle.adj), GRID)


_SENT = gs.level_stats("cust_supp", 4, 4)
query("codec_delta", _SENT + " select level, d as du, count(*)::bigint as n from du group by all")(
    lambda spark, sf_dir: codec.delta_u(_tuples(spark, sf_dir)).groupBy("level", "du").agg(F.count("*").alias("n"))
)
_REPORT = _SENT + f""" select level, count(*)::bigint as tuples, (16 * count(*))::bigint as raw_bytes, (12 * count(*))::bigint as local_bytes,
  (8 * count(*) + sum({gs.vlq('d')}))::bigint as delta_bytes, (4 * count(*) + sum({gs.vlq('d')}))::bigint as vlq_bytes from du group by level"""
query("codec_report", _REPORT)(lambda spark, sf_dir: codec.codec_report(_tuples(spark, sf_dir)))


@query("codec_roundtrip", _SENT + " select level, si as snd_i, sj as snd_j, si as rcv_i, rj as rcv_j, u, loc as local from sent")
def codec_roundtrip(spark, sf_dir):
    return codec.decode_packets(codec.encode_packets(_tuples(spark, sf_dir), max_edges=100))


@query(
    "codec_lengths",
    f"select x::bigint as x, {gs.vlq('x')} as bytes from (select (1::hugeint << (7 * k)) - d as x from range(1, 9) t(k), range(0, 3) u(d))",
)
def codec_lengths(spark, sf_dir):
    base = spark.range(1, 9).crossJoin(spark.range(0, 3).withColumnRenamed("id", "d"))
    x = F.expr("shiftleft(1L, cast(id * 7 as int))") - F.col("d")
    return base.select(x.alias("x"), codec.vlq_len(x).alias("bytes"))


@query("codec_udf_bytes", f"select c_custkey as x, {gs.vlq('c_custkey * c_custkey')} as bytes, c_custkey * c_custkey as back from customer")
def codec_udf_bytes(spark, sf_dir):
    encode, decode = codec.vlq_udfs()
    rows = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("x"), encode(F.col("c_custkey") * F.col("c_custkey")).alias("b"))
    return rows.select("x", F.octet_length("b").cast("long").alias("bytes"), decode("b").alias("back"))


# ------------------------------------------------------------------ measures


def _stats(spark, sf_dir, graph="cust_supp", grid=GRID, form="bitmap"):
    handle, root = graph_of(spark, sf_dir, graph, grid)
    state = search.bfs_level(handle.adj, root).state
    return metrics.level_stats(state, handle.adj, grid, vertex_count(handle), form)


_ALL = " select level, frontier, scanned, tuples, discovered, expand_bytes, fold_raw_bytes, fold_bytes from stats"
query("m_level_stats", gs.level_stats("cust_supp", 4, 4) + _ALL)(lambda spark, sf_dir: _stats(spark, sf_dir))
query("m_level_stats_replicated", gs.level_stats("cust_supp", 16, 1) + _ALL)(lambda spark, sf_dir: _stats(spark, sf_dir, grid=GridSpec.vertical(16)))
query("m_level_stats_shipping", gs.level_stats("cust_supp", 1, 16) + _ALL)(lambda spark, sf_dir: _stats(spark, sf_dir, grid=GridSpec.horizontal(16)))
query("m_level_stats_doc_word", gs.level_stats("doc_word", 4, 4) + _ALL)(lambda spark, sf_dir: _stats(spark, sf_dir, "doc_word"))
query("m_comm_by_level", gs.level_stats("cust_supp", 4, 4) + " select level, expand_bytes, fold_bytes, expand_bytes + fold_bytes as bytes from stats")(
    lambda spark, sf_dir: metrics.comm_by_level(_stats(spark, sf_dir))
)
query(
    "m_comm_volume",
    gs.level_stats("cust_supp", 4, 4) + " select sum(expand_bytes + fold_bytes)::bigint as total_bytes, (sum(expand_bytes + fold_bytes) * 2 // 16)::bigint as bytes_per_node from stats",
)(lambda spark, sf_dir: metrics.comm_volume(_stats(spark, sf_dir), GRID))
query(
    "m_expand_auto",
    gs.level_stats("doc_word", 4, 4) + " select level, least(expand_bytes, 24 * frontier)::bigint as expand_bytes from stats",
)(lambda spark, sf_dir: _stats(spark, sf_dir, "doc_word", form="auto").select("level", "expand_bytes"))


@query(
    "m_rows_scanned",
    gs.ctes("cust_supp") + """, hit as (select a.dst as v, min(rn) as hit from (select *, row_number() over (partition by dst order by src) as rn from adj) a
      join lev x on x.v = a.dst join lev p on p.v = a.src and p.level = x.level - 1 group by a.dst),
    todo as (select l.level, d.v, d.degree, x.level as own from (select distinct level from lev) l, deg d left join lev x on x.v = d.v where coalesce(x.level, 1000000) > l.level)
    select level, sum(degree)::bigint as scanned, sum(case when own = level + 1 then hit else degree end)::bigint as scanned_early from todo left join hit using (v) group by level""",
)
def m_rows_scanned(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir)
    return metrics.rows_scanned(search.bfs_level(handle.adj, root).state, handle.adj)


_REP = ", ".join(f"({1 << k})" for k in range(12))


@query(
    "m_replicated_bytes",
    f"""select p::int as p, n::bigint as n, (2 * (p - 1) * ((n % p) * ((n // p + 1 + 7) // 8) + (p - n % p) * ((n // p + 7) // 8)) // p * 8)::bigint as bytes_per_node
    from (select p, greatest(1, p // 2)::hugeint * 67108864 as n from (values {_REP}) t(p))""",
)
def m_replicated_bytes(spark, sf_dir):
    return metrics.replicated_table(spark)


query("m_degree_hist", gs.ctes("doc_word", search=False) + " select degree, count(*)::bigint as vertices from deg group by degree")(
    lambda spark, sf_dir: metrics.degree_histogram(construct.degrees(_adj(spark, sf_dir, "doc_word")))
)
query(
    "m_zipf_slope",
    gs.ctes("doc_word", search=False) + " select round(regr_slope(ln(n), ln(degree)), 6) as slope from (select degree, count(*) as n from deg group by degree)",
)(lambda spark, sf_dir: metrics.zipf_slope(construct.degrees(_adj(spark, sf_dir, "doc_word"))).select(F.round("slope", 6).alias("slope")))


def _locality_sql(at: str) -> str:
    return gs.ctes("doc_word", search=False) + f""", m as (select v % 16 as owner, {at} as pos, degree from deg),
    line as (select owner, pos // 512 as line, sum(degree) as hits from m group by all),
    run as (select hits, sum(hits) over (order by hits desc, owner, line rows unbounded preceding) as seen, row_number() over (order by hits desc, owner, line) as k from line),
    tot as (select sum(hits) as total, count(*) as n from line)
    select s::int as share, min(k)::bigint as lines, any_value(n)::bigint as all_lines from run, tot, (values (50), (90), (99)) t(s) where seen * 100 >= total * s group by s"""


@query("m_locality", _locality_sql("v // 16"))
def m_locality(spark, sf_dir):
    return metrics.visited_locality(construct.degrees(_adj(spark, sf_dir, "doc_word")), GRID)


@query("m_locality_sorted", _locality_sql("row_number() over (partition by v % 16 order by degree desc, v) - 1"))
def m_locality_sorted(spark, sf_dir):
    deg = materialize(construct.degrees(_adj(spark, sf_dir, "doc_word")), "degrees")
    return metrics.visited_locality(deg, GRID, construct.degree_sort(deg, GRID))


def _traversed(distinct: bool):
    def run(spark, sf_dir):
        handle, root = graph_of(spark, sf_dir, "geo_tree")
        return metrics.traversed_edges(handle.edges, search.bfs_level(handle.adj, root).state, distinct)

    return run


query("m_traversed_edges", gs.ctes("geo_tree") + " select count(*)::bigint as n from raw join lev a on a.v = u join lev b on b.v = raw.v")(_traversed(False))
query(
    "m_traversed_distinct",
    gs.ctes("geo_tree") + " select count(*)::bigint as n from (select distinct least(u, v) as u, greatest(u, v) as v from raw where u <> v) e join lev a on a.v = u join lev b on b.v = e.v",
)(_traversed(True))

_RUNS = ", ".join(f"('m{k % 2}', {(k * 37 % 64 + 1) * 1.5})" for k in range(64))


@query(
    "m_summary",
    f"""select method, count(*)::bigint as runs, max(t) as best, quantile_cont(t, 0.25) as q1, median(t) as median, quantile_cont(t, 0.75) as q3, min(t) as worst,
      round(count(*) / sum(1 / t), 6) as harmonic_mean from (select method, t::double as t from (values {_RUNS}) x(method, t)) group by method""",
)
def m_summary(spark, sf_dir):
    runs = spark.createDataFrame([(f"m{k % 2}", (k * 37 % 64 + 1) * 1.5) for k in range(64)], "method string, teps double")
    return metrics.summarize(runs).withColumn("harmonic_mean", F.round("harmonic_mean", 6))


@query("bfs_level_histogram", gs.ctes("part_supp") + " select level, count(*)::bigint as vertices from lev group by level")
def bfs_level_histogram(spark, sf_dir):
    handle, root = graph_of(spark, sf_dir, "part_supp", place="columns", vertex_sort=True)
    return search.bfs_grid(handle, root).state.groupBy("level").agg(F.count("*").alias("vertices"))
