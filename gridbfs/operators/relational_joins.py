"""Scans, filters, joins and set operations around the graphs, each with its oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.grid import GridSpec
from gridbfs.operators import construct, search
from gridbfs.operators.expand import replicate_rows
from gridbfs.plans import graph_sql as gs
from gridbfs.plans.registry import query
from gridbfs.sources.graphs import extract_edges, offset_after
from gridbfs.sources.scratch import materialize, new_path
from gridbfs.sources.tables import load_table


def geo_state(spark, sf_dir) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(raw edges, degrees, search state) of the geographic forest from its largest vertex."""
    edges = materialize(extract_edges(spark, sf_dir, "geo_tree"), "edges")
    adj = materialize(construct.symmetrize(edges), "adj")
    deg = materialize(construct.degrees(adj), "deg")
    return edges, deg, search.bfs_level(adj, search.max_degree_root(deg)).state


GEO_KIND = """case when v < n0 then 'region' when v < n0 + n1 then 'nation' when v < n0 + n1 + n2 then 'customer' when v < n0 + n1 + n2 + n3 then 'supplier' else 'order' end"""
GEO_OFF = """o as (select (select max(r_regionkey) + 1 from region) as n0, (select max(n_nationkey) + 1 from nation) as n1,
  (select max(c_custkey) + 1 from customer) as n2, (select max(s_suppkey) + 1 from supplier) as n3)"""


def geo_kind(spark, sf_dir):
    bounds, total = [], F.lit(0).cast("long")
    for name, key in (("region", "r_regionkey"), ("nation", "n_nationkey"), ("customer", "c_custkey"), ("supplier", "s_suppkey")):
        total = total + offset_after(load_table(spark, sf_dir, name), key)
        bounds.append((name, total))
    out = F.lit("order")
    for name, top in reversed(bounds):
        out = F.when(F.col("v") < top, name).otherwise(out)
    return out


# ------------------------------------------------------------------ scans and sinks


@query("op_scan_schema", "select count(*)::bigint as n, sum(l_partkey)::bigint as s from lineitem")
def scan_schema(spark, sf_dir):
    schema = "l_partkey long, l_suppkey long"
    return spark.read.schema(schema).parquet(f"{sf_dir}/lineitem.parquet").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("s"))


@query("op_scan_partitioned", gs.ctes("geo_tree") + " select v, level from lev where level <= 1")
def scan_partitioned(spark, sf_dir):
    _, _, state = geo_state(spark, sf_dir)  # written by level; the filter prunes partitions
    return state.filter("level <= 1").select("v", "level")


def _roundtrip(kind: str):
    def run(spark, sf_dir):
        path = new_path(spark, kind)
        extract_edges(spark, sf_dir, "user_prop").write.format(kind).save(path)
        return spark.read.format(kind).schema("u long, v long").load(path)

    return run


for _kind in ("csv", "json", "orc", "parquet"):
    query(f"op_{_kind}_roundtrip", f"select u::bigint as u, v::bigint as v from ({gs.raw('user_prop')})")(_roundtrip(_kind))


@query("op_text_roundtrip", f"select u::bigint as u, v::bigint as v from ({gs.raw('user_prop')})")
def text_roundtrip(spark, sf_dir):
    """Blank-separated edge lists, the usual exchange format of graphs."""
    path = new_path(spark, "text")
    extract_edges(spark, sf_dir, "user_prop").select(F.concat_ws(" ", "u", "v").alias("value")).write.text(path)
    ends = F.split("value", " ")
    return spark.read.text(path).select(ends[0].cast("long").alias("u"), ends[1].cast("long").alias("v"))


@query("op_bucketed_table", gs.ctes("part_supp", search=False) + " select v, degree from deg")
def bucketed_table(spark, sf_dir):
    handle = construct.construct(extract_edges(spark, sf_dir, "part_supp"), GridSpec(1, 4))
    out = materialize(handle.placed.groupBy(F.col("src").alias("v")).agg(F.sum(F.size("dsts")).alias("degree")), "bucketed-degrees")
    handle.drop()
    return out


@query(
    "op_project_dictionary",
    """select c_custkey::bigint as vid, 'customer' as kind, c_name as key from customer union all select (select max(c_custkey) + 1 from customer) + s_suppkey, 'supplier', s_name from supplier
    union all select (select max(c_custkey) + 1 from customer) + (select max(s_suppkey) + 1 from supplier) + p_partkey, 'part', p_name from part""",
)
def project_dictionary(spark, sf_dir):
    c, s, p = (load_table(spark, sf_dir, n) for n in ("customer", "supplier", "part"))
    first, second = offset_after(c, "c_custkey"), offset_after(s, "s_suppkey")
    rows = [c.select(F.col("c_custkey").alias("vid"), F.lit("customer").alias("kind"), F.col("c_name").alias("key"))]
    rows.append(s.select((first + F.col("s_suppkey")).alias("vid"), F.lit("supplier").alias("kind"), F.col("s_name").alias("key")))
    rows.append(p.select((first + second + F.col("p_partkey")).alias("vid"), F.lit("part").alias("kind"), F.col("p_name").alias("key")))
    return rows[0].unionAll(rows[1]).unionAll(rows[2])


# ------------------------------------------------------------------ filters


@query(
    "op_filter_time_slice",
    "select o_custkey as u, l_suppkey as v from orders join lineitem on o_orderkey = l_orderkey where o_orderdate >= timestamp '1997-01-01' and o_orderdate < timestamp '1998-01-01'",
)
def filter_time_slice(spark, sf_dir):
    orders = load_table(spark, sf_dir, "orders").filter("o_orderdate >= timestamp_ntz '1997-01-01' and o_orderdate < timestamp_ntz '1998-01-01'")
    return orders.join(load_table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("u"), F.col("l_suppkey").alias("v"))


@query(
    "op_filter_in_like_null",
    """select c_custkey, c_mktsegment from customer where c_mktsegment in ('BUILDING', 'MACHINERY') and c_name like '%1%' and c_acctbal between -500 and 9000
      and regexp_matches(c_name, '[0-9]+$') and c_nationkey is not null and c_mktsegment is distinct from 'X'""",
)
def filter_in_like_null(spark, sf_dir):
    c = load_table(spark, sf_dir, "customer")
    keep = F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & F.col("c_name").like("%1%") & F.col("c_acctbal").between(-500, 9000)
    keep = keep & F.col("c_name").rlike("[0-9]+$") & F.col("c_nationkey").isNotNull() & ~F.col("c_mktsegment").eqNullSafe(F.lit("X"))
    return c.filter(keep).select("c_custkey", "c_mktsegment")


# ------------------------------------------------------------------ joins

_PER_SUPP = "select l_suppkey, count(*)::bigint as edges, count(distinct o_custkey)::bigint as customers from orders join lineitem on o_orderkey = l_orderkey group by l_suppkey"


def _hinted(hint: str):
    def run(spark, sf_dir):
        orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
        lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
        both = lines.join(orders.hint(hint), F.col("o_orderkey") == F.col("l_orderkey"))
        return both.groupBy("l_suppkey").agg(F.count("*").alias("edges"), F.countDistinct("o_custkey").alias("customers"))

    return run


for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge")):
    query(f"op_join_{_name}", _PER_SUPP)(_hinted(_hint))


@query("op_join_left", gs.ctes("geo_tree") + " select deg.v, lev.level from deg left join lev using (v)")
def join_left(spark, sf_dir):
    _, deg, state = geo_state(spark, sf_dir)
    return deg.join(state.select("v", "level"), "v", "left").select("v", "level")


@query("op_join_right", "select c_custkey, count(o_orderkey)::bigint as orders from orders right join customer on o_custkey = c_custkey group by c_custkey")
def join_right(spark, sf_dir):
    orders, customer = load_table(spark, sf_dir, "orders"), load_table(spark, sf_dir, "customer")
    return orders.join(customer, F.col("o_custkey") == F.col("c_custkey"), "right").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


_YEAR = "select o_custkey as v, count(distinct l_suppkey)::bigint as degree from orders join lineitem on o_orderkey = l_orderkey where year(o_orderdate) = {} group by o_custkey"


@query("op_join_full", f"select v, coalesce(b.degree, 0) - coalesce(a.degree, 0) as change from ({_YEAR.format(1996)}) a full join ({_YEAR.format(1997)}) b using (v)")
def join_full(spark, sf_dir):
    both = load_table(spark, sf_dir, "orders").join(load_table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))

    def year(y, name):
        return both.filter(F.year("o_orderdate") == y).groupBy(F.col("o_custkey").alias("v")).agg(F.countDistinct("l_suppkey").alias(name))

    change = F.coalesce("b", F.lit(0)) - F.coalesce("a", F.lit(0))
    return year(1996, "a").join(year(1997, "b"), "v", "full").select("v", change.cast("long").alias("change"))


@query("op_join_semi", gs.ctes("geo_tree") + " select u, v from raw where exists (select 1 from lev where lev.v = raw.u)")
def join_semi(spark, sf_dir):
    edges, _, state = geo_state(spark, sf_dir)
    return edges.join(state.select(F.col("v").alias("u")), "u", "left_semi").select("u", "v")


@query("op_join_anti", "select doc_id, source from documents d where not exists (select 1 from labels l where l.doc_id = d.doc_id)")
def join_anti(spark, sf_dir):
    return load_table(spark, sf_dir, "documents").join(load_table(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id", "source")


@query("op_join_cross_grid", "select s_suppkey as v, i::int as cell_i from supplier, range(0, 4) t(i)")
def join_cross_grid(spark, sf_dir):
    return replicate_rows(load_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("v")), GridSpec(4, 4))


@query("op_join_theta", "select a.s_suppkey as s1, b.s_suppkey as s2 from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey and abs(a.s_acctbal - b.s_acctbal) < 2000")
def join_theta(spark, sf_dir):
    s = load_table(spark, sf_dir, "supplier")
    a = s.select(F.col("s_suppkey").alias("s1"), "s_nationkey", F.col("s_acctbal").alias("x"))
    b = s.select(F.col("s_suppkey").alias("s2"), F.col("s_nationkey").alias("n2"), F.col("s_acctbal").alias("y"))
    return a.join(b, (F.col("s_nationkey") == F.col("n2")) & (F.col("s1") < F.col("s2")) & (F.abs(F.col("x") - F.col("y")) < 2000)).select("s1", "s2")


@query(
    "op_join_range",
    gs.ctes("doc_word", search=False) + " select b.lo, b.hi, count(*)::bigint as vertices from deg join (select (1 << k)::bigint as lo, ((2 << k) - 1)::bigint as hi from range(0, 20) t(k)) b on degree between lo and hi group by all",
)
def join_range(spark, sf_dir):
    """Vertices in degree bands: the band table is 20 rows, so the range join is a broadcast."""
    deg = construct.degrees(construct.symmetrize(extract_edges(spark, sf_dir, "doc_word")))
    bands = spark.range(20).selectExpr("shiftleft(1L, cast(id as int)) as lo", "shiftleft(2L, cast(id as int)) - 1 as hi")
    return deg.join(F.broadcast(bands), F.col("degree").between(F.col("lo"), F.col("hi"))).groupBy("lo", "hi").agg(F.count("*").alias("vertices"))


@query(
    "op_join_interval",
    "select a.event_id as e1, b.event_id as e2 from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 60 minute",
)
def join_interval(spark, sf_dir):
    """Time bands make it an equality join: an event meets its own hour band and the next."""
    e = load_table(spark, sf_dir, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").cast("long").alias("s"), F.col("ts"))
    band = F.floor(F.col("s") / 3600)
    a = e.select(F.col("event_id").alias("e1"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(band, band + 1)).alias("band"))
    b = e.select(F.col("event_id").alias("e2"), "user_id", F.col("ts").alias("t2"), band.alias("band"))
    near = (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("interval 60 minutes"))
    return a.join(b, ["user_id", "band"]).filter(near).select("e1", "e2")


@query(
    "op_join_asof",
    """select a.event_id, b.event_id as last_view from (select * from events where event_type = 'purchase') a
    asof left join (select * from events where event_type = 'view') b on a.user_id = b.user_id and a.event_id >= b.event_id""",
)
def join_asof(spark, sf_dir):
    """Latest view at or before each purchase of a user: a window over the tagged union, one sort."""
    e = load_table(spark, sf_dir, "events").filter(F.col("event_type").isin("view", "purchase"))
    upto = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(upto)
    return e.withColumn("last_view", seen).filter("event_type = 'purchase'").select("event_id", "last_view")


@query(
    "op_join_self_two_hop",
    gs.ctes("geo_tree", search=False) + " select a.src as v, count(distinct b.dst)::bigint as two_hop from adj a join adj b on a.dst = b.src and b.dst <> a.src where a.src < 2000 group by a.src",
)
def self_two_hop(spark, sf_dir):
    adj = materialize(construct.symmetrize(extract_edges(spark, sf_dir, "geo_tree")), "adj")
    b = adj.select(F.col("src").alias("mid"), F.col("dst").alias("far"))
    two = adj.filter("src < 2000").join(b, (F.col("dst") == F.col("mid")) & (F.col("far") != F.col("src")))
    return two.groupBy(F.col("src").alias("v")).agg(F.countDistinct("far").alias("two_hop"))


@query(
    "op_triangles",
    gs.ctes("event_mesh", search=False) + " select count(*)::bigint as triangles from adj a join adj b on a.dst = b.src and a.src < a.dst and b.src < b.dst join adj c on c.src = a.src and c.dst = b.dst",
)
def triangles(spark, sf_dir):
    """Edges point from the lower to the higher degree, which bounds the wedges of a hub."""
    adj = materialize(construct.symmetrize(extract_edges(spark, sf_dir, "event_mesh")), "adj")
    deg = construct.degrees(adj)
    d1, d2 = deg.select(F.col("v").alias("src"), F.col("degree").alias("a")), deg.select(F.col("v").alias("dst"), F.col("degree").alias("b"))
    up = materialize(adj.join(d1, "src").join(d2, "dst").filter("(a, src) < (b, dst)").select("src", "dst"), "oriented")
    second = up.select(F.col("src").alias("s"), F.col("dst").alias("far"))
    wedge = up.join(second, F.col("dst") == F.col("s")).select("src", "far")
    return wedge.join(up.select("src", F.col("dst").alias("far")), ["src", "far"]).agg(F.count("*").alias("triangles"))


# ------------------------------------------------------------------ set operations


def _year_edges(spark, sf_dir, y: int) -> DataFrame:
    both = load_table(spark, sf_dir, "orders").join(load_table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.filter(F.year("o_orderdate") == y).select(F.pmod("o_custkey", F.lit(50)).alias("u"), F.pmod("l_suppkey", F.lit(20)).alias("v"))


_YE = "(select o_custkey % 50 as u, l_suppkey % 20 as v from orders join lineitem on o_orderkey = l_orderkey where year(o_orderdate) = {})"


def _sets(name: str, sql: str, f) -> None:
    query(f"op_{name}", f"select u, v from {_YE.format(1996)} {sql} select u, v from {_YE.format(1997)}")(
        lambda spark, sf_dir: f(_year_edges(spark, sf_dir, 1996), _year_edges(spark, sf_dir, 1997))
    )


_sets("union_all", "union all", lambda a, b: a.unionAll(b))
_sets("union_distinct", "union", lambda a, b: a.union(b).distinct())
_sets("intersect", "intersect", lambda a, b: a.intersect(b))
_sets("intersect_all", "intersect all", lambda a, b: a.intersectAll(b))
_sets("except", "except", lambda a, b: a.subtract(b))
_sets("except_all", "except all", lambda a, b: a.exceptAll(b))


@query("op_lines_in_benchmark", "select distinct line from (select unnest(string_split(text, chr(10))) as line from documents) where line in (select unnest(string_split(text, chr(10))) from benchmark) and line <> ''")
def lines_in_benchmark(spark, sf_dir):
    lines = load_table(spark, sf_dir, "documents").select(F.explode(F.split("text", "\n")).alias("line")).filter("line <> ''")
    return lines.intersect(load_table(spark, sf_dir, "benchmark").select(F.explode(F.split("text", "\n")).alias("line")))
