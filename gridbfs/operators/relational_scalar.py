"""Scalar, nested, SQL-text and Python-surface operators around the graphs, each with its oracle."""

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Window
from pyspark.sql import functions as F

from gridbfs.grid import GridSpec
from gridbfs.operators import codec, construct, search
from gridbfs.operators.relational_joins import GEO_KIND, GEO_OFF, geo_kind, geo_state
from gridbfs.plans import graph_sql as gs
from gridbfs.plans.registry import query
from gridbfs.plans.sql_surface import register_functions
from gridbfs.sources.graphs import extract_edges
from gridbfs.sources.scratch import materialize
from gridbfs.sources.tables import load_table

# ------------------------------------------------------------------ text, dates, numbers


@query("op_str_tokens", "select word, count(*)::bigint as n from (select unnest(string_split(lower(text), ' ')) as word from documents) where word <> '' group by word")
def str_tokens(spark, sf_dir):
    return load_table(spark, sf_dir, "documents").select(F.explode(F.split(F.lower("text"), " ")).alias("word")).filter("word <> ''").groupBy("word").agg(F.count("*").alias("n"))


@query("op_str_regex_extract", """select page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as href from pages""")
def str_regex_extract(spark, sf_dir):
    return load_table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


@query(
    "op_str_misc",
    """select c_custkey, upper(c_name) as u, lpad(c_custkey::varchar, 8, '0') as p, replace(c_name, '#', '-') as r, translate(c_mktsegment, 'AEIOU', '12345') as t,
      levenshtein(c_mktsegment, 'BUILDING')::int as d, split_part(c_name, '#', 2) as s, reverse(c_name) as v, length(trim(c_name))::int as l, substr(c_name, 3, 5) as b, concat_ws('/', c_name, c_mktsegment) as c from customer""",
)
def str_misc(spark, sf_dir):
    n = F.col("c_name")
    return load_table(spark, sf_dir, "customer").select(
        "c_custkey", F.upper(n).alias("u"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.replace(n, F.lit("#"), F.lit("-")).alias("r"),
        F.translate("c_mktsegment", "AEIOU", "12345").alias("t"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).alias("d"), F.split_part(n, F.lit("#"), F.lit(2)).alias("s"),
        F.reverse(n).alias("v"), F.length(F.trim(n)).alias("l"), F.substring(n, 3, 5).alias("b"), F.concat_ws("/", n, "c_mktsegment").alias("c"),
    )


@query("op_url_parts", "select page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host, regexp_extract(url, '^[a-z]+://[^/]+(/[^?#]*)', 1) as path from pages")
def url_parts(spark, sf_dir):
    pages = load_table(spark, sf_dir, "pages")
    return pages.select("page_id", F.coalesce(F.parse_url("url", F.lit("HOST")), F.lit("")).alias("host"), F.coalesce(F.parse_url("url", F.lit("PATH")), F.lit("")).alias("path"))


@query("op_date_parts", "select year(o_orderdate)::int as y, month(o_orderdate)::int as m, quarter(o_orderdate)::int as q, count(*)::bigint as n, min(dayofyear(o_orderdate))::int as d from orders group by 1, 2, 3")
def date_parts(spark, sf_dir):
    o, d = load_table(spark, sf_dir, "orders"), F.col("o_orderdate")
    return o.groupBy(F.year(d).alias("y"), F.month(d).alias("m"), F.quarter(d).alias("q")).agg(F.count("*").alias("n"), F.min(F.dayofyear(d)).alias("d"))


@query(
    "op_date_arith",
    "select o_orderkey, date_diff('day', o_orderdate, l_shipdate)::int as days, (o_orderdate + interval 2 month)::date::varchar as later, last_day(o_orderdate)::varchar as eom from orders join lineitem on o_orderkey = l_orderkey",
)
def date_arith(spark, sf_dir):
    both = load_table(spark, sf_dir, "orders").join(load_table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.select(
        "o_orderkey", F.datediff("l_shipdate", "o_orderdate").alias("days"), F.add_months("o_orderdate", 2).cast("string").alias("later"), F.last_day("o_orderdate").cast("string").alias("eom")
    )


@query("op_time_bucket", "select date_trunc('day', ts)::date::varchar as day, event_type, count(*)::bigint as n from events group by all")
def time_bucket(spark, sf_dir):
    return load_table(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").cast("date").cast("string").alias("day"), "event_type").agg(F.count("*").alias("n"))


_G = gs.place(4, 4)


@query("op_math_placement", f"select c_custkey as v, {_G['owner'].format('c_custkey')} as owner, {_G['local'].format('c_custkey')} as local, {_G['row'].format('c_custkey')} as i, {_G['col'].format('c_custkey')} as j from customer")
def math_placement(spark, sf_dir):
    g, v = GridSpec(4, 4), F.col("c_custkey")
    return load_table(spark, sf_dir, "customer").select(v.alias("v"), g.owner(v).alias("owner"), g.local(v).alias("local"), g.row(v).alias("i"), g.col(v).alias("j"))


@query("op_math_bits", "select c_custkey as v, c_custkey & 255 as a, c_custkey | 1 as o, xor(c_custkey, 170) as x, c_custkey << 3 as l, c_custkey >> 2 as r, bit_count(c_custkey)::int as b, ceil(log2(c_custkey + 1))::bigint as g from customer")
def math_bits(spark, sf_dir):
    v = F.col("c_custkey")
    return load_table(spark, sf_dir, "customer").select(
        v.alias("v"), v.bitwiseAND(F.lit(255)).alias("a"), v.bitwiseOR(F.lit(1)).alias("o"), v.bitwiseXOR(F.lit(170)).alias("x"), F.shiftleft(v, 3).alias("l"), F.shiftright(v, 2).alias("r"),
        F.bit_count(v).alias("b"), F.ceil(F.log2((v + 1).cast("double"))).alias("g"),
    )


@query("op_vlq_length", f"select o_orderkey as v, {gs.vlq('o_orderkey * o_orderkey')} as bytes from orders")
def vlq_length(spark, sf_dir):
    v = F.col("o_orderkey")
    return load_table(spark, sf_dir, "orders").select(v.alias("v"), codec.vlq_len(v * v).alias("bytes"))


@query("op_hash_md5", "select c_custkey as v from customer where ('0x' || substr(md5('7:' || c_custkey), 1, 8))::bigint % 10 = 0")
def hash_md5(spark, sf_dir):
    h = F.conv(F.substring(F.md5(F.concat(F.lit("7:"), F.col("c_custkey").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
    return load_table(spark, sf_dir, "customer").filter(h % 10 == 0).select(F.col("c_custkey").alias("v"))


# ------------------------------------------------------------------ arrays, maps, structs, JSON


def _adj(spark, sf_dir, graph="part_supp"):
    return construct.symmetrize(extract_edges(spark, sf_dir, graph))


_ADJ = gs.ctes("part_supp", search=False)
_LISTS = _ADJ + ", l as (select src, list_sort(list(dst)) as d from adj group by src)"


def _lists(spark, sf_dir):
    return _adj(spark, sf_dir).groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("d"))


@query("op_array_pack_explode", _LISTS + " select src, i - 1 as at, d[i] as dst from (select src, d, unnest(range(1, len(d) + 1)) as i from l)")
def array_pack_explode(spark, sf_dir):
    return _lists(spark, sf_dir).select("src", F.posexplode("d").alias("at", "dst")).select("src", F.col("at").cast("long").alias("at"), "dst")


@query("op_array_set", _LISTS + " select a.src as a, b.src as b, len(list_intersect(a.d, b.d))::int as common from l a join l b on b.src = a.src + 1 where a.src < 100")
def array_set(spark, sf_dir):
    rows = materialize(_lists(spark, sf_dir), "lists")
    a = rows.filter("src < 100").select(F.col("src").alias("a"), F.col("d").alias("x"))
    b = rows.select(F.col("src").alias("b"), F.col("d").alias("y"))
    return a.join(b, F.col("b") == F.col("a") + 1).select("a", "b", F.size(F.array_intersect("x", "y")).alias("common"))


@query(
    "op_array_hof",
    _LISTS + """ select src, len(list_filter(d, lambda x: x % 2 = 0))::int as even, list_sum(list_transform(d, lambda x: x * 2))::bigint as twice, len(list_filter(d, lambda x: x > 205)) > 0 as high,
      list_min(d)::bigint as lo, d[1:2][-1]::bigint as second from l""",
)
def array_hof(spark, sf_dir):
    return _lists(spark, sf_dir).select(
        "src", F.size(F.filter("d", lambda x: x % 2 == 0)).alias("even"), F.aggregate(F.transform("d", lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("twice"),
        F.exists("d", lambda x: x > 205).alias("high"), F.array_min("d").alias("lo"), F.element_at(F.slice("d", 1, 2), -1).alias("second"),
    )


_KINDS = f"{gs.ctes('geo_tree')}, {GEO_OFF}, k as (select {GEO_KIND} as kind, level, count(*)::bigint as n from lev, o group by all)"


def _kind_maps(spark, sf_dir):
    _, _, state = geo_state(spark, sf_dir)
    counts = state.withColumn("kind", geo_kind(spark, sf_dir)).groupBy("kind", "level").agg(F.count("*").alias("n"))
    return counts.groupBy("kind").agg(F.map_from_entries(F.collect_list(F.struct("level", "n"))).alias("m"))


@query("op_map_build", _KINDS + " select kind, level, n from k")
def map_build(spark, sf_dir):
    return _kind_maps(spark, sf_dir).select("kind", F.explode("m").alias("level", "n"))


@query("op_map_hof", _KINDS + " select kind, level, n * 10 as n from k where n > 5")
def map_hof(spark, sf_dir):
    kept = F.transform_values(F.map_filter("m", lambda k, v: v > 5), lambda k, v: v * 10)
    return _kind_maps(spark, sf_dir).select("kind", F.explode(kept).alias("level", "n"))


@query("op_struct_nested", _ADJ + " select src as a, dst as b, src + dst as s from adj where src < 50")
def struct_nested(spark, sf_dir):
    edge = F.struct(F.struct(F.col("src").alias("id")).alias("from"), F.struct(F.col("dst").alias("id")).alias("to"))
    return _adj(spark, sf_dir).filter("src < 50").select(edge.alias("e")).select(F.col("e.from.id").alias("a"), F.col("e.to.id").alias("b"), (F.col("e.from.id") + F.col("e.to.id")).alias("s"))


_K = "cast(json_extract(props, '$.k') as bigint)"
query("op_json_get", f"select event_id, {_K} as k from events")(lambda spark, sf_dir: load_table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("op_json_from", f"select {_K} as k, count(*)::bigint as n from events group by 1")(
    lambda spark, sf_dir: load_table(spark, sf_dir, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))
)
query("op_json_to", """select event_id, '{"u":' || user_id || ',"k":' || cast(json_extract(props, '$.k') as bigint) || '}' as j from events""")(
    lambda spark, sf_dir: load_table(spark, sf_dir, "events").select("event_id", F.to_json(F.struct(F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("long").alias("k"))).alias("j"))
)


def _dots(spark, sf_dir):
    vec = load_table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    ask = vec.filter("vec_id % 100 = 0").select(F.col("vec_id").alias("q"), F.col("x").alias("y"))
    dot = F.aggregate(F.zip_with("x", "y", lambda a, b: a * b), F.lit(0.0), lambda s, a: s + a)
    return vec.join(F.broadcast(ask), F.col("vec_id") != F.col("q")).select("q", "vec_id", dot.alias("s"))


_DOTS = "select a.vec_id as q, b.vec_id, list_dot_product(a.embedding::double[], b.embedding::double[]) as s from embeddings a join embeddings b on a.vec_id <> b.vec_id where a.vec_id % 100 = 0"
query("op_vec_dot", f"select q, vec_id, round(s, 4) as s from ({_DOTS})")(lambda spark, sf_dir: _dots(spark, sf_dir).withColumn("s", F.round("s", 4)))


@query("op_vec_knn", f"select q, vec_id, r::int as r from (select *, row_number() over (partition by q order by s desc, vec_id) as r from ({_DOTS})) where r <= 3")
def vec_knn(spark, sf_dir):
    w = Window.partitionBy("q").orderBy(F.desc("s"), "vec_id")
    return _dots(spark, sf_dir).withColumn("r", F.row_number().over(w)).filter("r <= 3").select("q", "vec_id", "r")


# ------------------------------------------------------------------ nulls, subqueries, CTEs


@query(
    "op_null_logic",
    gs.ctes("geo_tree") + """ select (a.level is null) <> (b.level is null) as crossing, coalesce(abs(a.level - b.level) <= 1, false) as near, nullif(a.level, 0) is null as top, count(*)::bigint as n
      from raw left join lev a on a.v = u left join lev b on b.v = raw.v group by all""",
)
def null_logic(spark, sf_dir):
    edges, _, state = geo_state(spark, sf_dir)
    lu, lv = state.select(F.col("v").alias("u"), F.col("level").alias("lu")), state.select("v", F.col("level").alias("lv"))
    both = edges.join(lu, "u", "left").join(lv, "v", "left")
    return both.groupBy(
        (F.col("lu").isNull() != F.col("lv").isNull()).alias("crossing"), F.coalesce(F.abs(F.col("lu") - F.col("lv")) <= 1, F.lit(False)).alias("near"), F.nullif("lu", F.lit(0)).isNull().alias("top"),
    ).agg(F.count("*").alias("n"))


_SUBQUERIES = {
    "op_subq_scalar": "select p_partkey from part where p_retailprice > (select avg(p_retailprice) from part)",
    "op_subq_in": "select c_custkey from customer where c_nationkey in (select s_nationkey from supplier where s_acctbal > 0)",
    "op_subq_exists": "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 200000)",
    "op_subq_correlated": "select o_orderkey from orders o where o_totalprice > (select avg(i.o_totalprice) from orders i where i.o_custkey = o.o_custkey)",
    "op_subq_not_in": "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_custkey is not null)",
    "op_cte": "with busy as (select l_suppkey, count(*) as n from lineitem group by l_suppkey), top as (select max(n) as m from busy) select l_suppkey, n from busy, top where n * 10 > m * 9",
}


def _sql(text: str, tables: tuple[str, ...]):
    def run(spark, sf_dir):
        for name in tables:
            load_table(spark, sf_dir, name).createOrReplaceTempView(name)
        return spark.sql(text)

    return run


for _name, _text in _SUBQUERIES.items():
    query(_name, _text)(_sql(_text, ("part", "customer", "supplier", "orders", "lineitem")))


@query(
    "op_recursive_cte",
    "with recursive d as (select 0 as depth, r_regionkey as id from region union all select depth + 1, case depth when 0 then n_nationkey else c_custkey end from d join (select n_nationkey, n_regionkey as up, null::bigint as c_custkey, 0 as k from nation union all select null, c_nationkey, c_custkey, 1 from customer) e on e.up = d.id and e.k = d.depth) select depth, count(*)::bigint as n from d group by depth",
)
def recursive_cte(spark, sf_dir):
    for name in ("region", "nation", "customer"):
        load_table(spark, sf_dir, name).createOrReplaceTempView(name)
    spark.sql("select 0 as k, cast(n_regionkey as bigint) as up, cast(n_nationkey as bigint) as down from nation union all select 1, c_nationkey, c_custkey from customer").createOrReplaceTempView("tree_steps")
    return spark.sql("""
        with recursive d as (
          select 0 as depth, cast(r_regionkey as bigint) as id from region
          union all select depth + 1, down from d join tree_steps e on e.up = d.id and e.k = d.depth
        ) select depth, count(*) as n from d group by depth""")


@query("op_lateral", _ADJ + " select src, dst from (select src, dst, row_number() over (partition by src order by dst desc) as r from adj) where r <= 2")
def lateral(spark, sf_dir):
    adj = materialize(_adj(spark, sf_dir), "adj")
    adj.createOrReplaceTempView("lateral_adj")
    return spark.sql("""
        select s.src, x.dst from (select src, array_agg(dst) as d from lateral_adj group by src) s,
        lateral (select explode(slice(sort_array(s.d, false), 1, 2)) as dst) x""")


# ------------------------------------------------------------------ samples


@query("op_sample_hash", gs.ctes("cust_supp", search=False) + " select src, dst from adj where ('0x' || substr(md5(src || ':' || dst), 1, 8))::bigint % 100 < 10")
def sample_hash(spark, sf_dir):
    h = F.conv(F.substring(F.md5(F.concat_ws(":", "src", "dst").cast("binary")), 1, 8), 16, 10).cast("long")
    return _adj(spark, sf_dir, "cust_supp").filter(h % 100 < 10)


query("op_sample_random")(lambda spark, sf_dir: load_table(spark, sf_dir, "lineitem").sample(0.1, seed=5).select("l_orderkey"))
query("op_sample_stratified")(lambda spark, sf_dir: load_table(spark, sf_dir, "events").sampleBy("event_type", {"click": 0.2, "view": 0.1}, seed=5).select("event_id", "event_type"))

# ------------------------------------------------------------------ Python surface


@query("op_udf_python", "select c_custkey as v, bit_count(c_custkey)::int as ones from customer")
def udf_python(spark, sf_dir):
    ones = F.udf(lambda x: int(x).bit_count(), "int")
    return load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), ones("c_custkey").alias("ones"))


def _vlq_hex(x: str) -> str:
    low = f"case when {x} < 128 then printf('%02X', {x}) else printf('%02X', {x} % 128 + 128) || "
    mid = f"case when {x} < 16384 then printf('%02X', {x} // 128) else printf('%02X', ({x} // 128) % 128 + 128) || printf('%02X', {x} // 16384) end end"
    return low + mid


@query("op_udf_arrow", f"select c_custkey as v, {_vlq_hex('c_custkey')} as h from customer")
def udf_arrow(spark, sf_dir):
    encode, _ = codec.vlq_udfs()
    return load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), F.hex(encode("c_custkey")).alias("h"))


@query("op_map_in_arrow", "select o_custkey % 16 as owner, sum(o_orderkey)::bigint as s from orders group by 1")
def map_in_arrow(spark, sf_dir):
    """Partial sums in each batch before the shuffle."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            t = pa.Table.from_batches([batch]).group_by("owner").aggregate([("o_orderkey", "sum")])
            yield from t.select(["owner", "o_orderkey_sum"]).rename_columns(["owner", "s"]).to_batches()

    rows = load_table(spark, sf_dir, "orders").select(F.pmod("o_custkey", F.lit(16)).alias("owner"), "o_orderkey")
    return rows.mapInArrow(partial, "owner long, s long").groupBy("owner").agg(F.sum("s").alias("s"))


@query("op_udaf_pandas", f"select o_custkey % 16 as owner, sum({gs.vlq('o_orderkey')})::bigint as bytes from orders group by 1")
def udaf_pandas(spark, sf_dir):
    def coded(values: pd.Series) -> int:
        return len(codec.vlq_encode_array(values.to_numpy()))

    size = F.pandas_udf(coded, "long")
    return load_table(spark, sf_dir, "orders").groupBy(F.pmod("o_custkey", F.lit(16)).alias("owner")).agg(size("o_orderkey").alias("bytes"))


@query("op_udtf", gs.level_stats("cust_supp", 4, 4) + " select u, loc as local, count(*)::bigint as n from sent where level = 1 group by all")
def udtf(spark, sf_dir):
    """Packets opened by a table function in SQL text."""
    register_functions(spark)
    handle = construct.construct(materialize(extract_edges(spark, sf_dir, "cust_supp"), "edges"), GridSpec(4, 4))
    root = search.max_degree_root(handle.degrees)
    state = search.bfs_level(handle.adj, root, 2).state.filter("level = 1")
    rows = state.select(F.col("v").alias("src"), "level").join(handle.adj.select("src", "dst"), "src").select("level", F.col("src").alias("u"), F.col("dst").alias("v"))
    codec.encode_packets(codec.fold_tuples(rows, GridSpec(4, 4))).createOrReplaceTempView("packets")
    return spark.sql("select x.u, x.local, count(*) as n from packets p, lateral explode_packet(p.payload) x group by x.u, x.local")


@query("op_sql_functions", f"select c_custkey as v, {_G['owner'].format('c_custkey')} as owner, {_G['local'].format('c_custkey')} as local, {gs.vlq('c_custkey')}::int as bytes from customer")
def sql_functions(spark, sf_dir):
    register_functions(spark)
    load_table(spark, sf_dir, "customer").createOrReplaceTempView("customer")
    return spark.sql("select c_custkey as v, owner_of(c_custkey, 16) as owner, local_of(c_custkey, 16) as local, vlq_len(c_custkey) as bytes from customer")


# ------------------------------------------------------------------ search trees as tables

_TREE = gs.ctes("geo_tree")


@query("op_tree_path", _TREE + ", p(v, path) as (select v, v::varchar from root union all select s.v, p.path || '>' || s.v from p join state s on s.parent = p.v and s.v <> s.parent) select v, path from p")
def tree_path(spark, sf_dir):
    """Paths from the root, grown level by level; as many joins as the tree is deep."""
    _, _, state = geo_state(spark, sf_dir)
    state = materialize(state, "state")
    depth = state.agg(F.max("level")).first()[0] or 0
    out = last = state.filter("level = 0").select("v", F.col("v").cast("string").alias("path"))
    for level in range(1, depth + 1):
        up = last.select(F.col("v").alias("parent"), F.col("path").alias("before"))
        last = materialize(state.filter(F.col("level") == level).join(up, "parent").select("v", F.concat_ws(">", "before", F.col("v").cast("string")).alias("path")), "paths")
        out = out.unionByName(last)
    return out


@query("op_tree_subtree", _TREE + ", p(v, a) as (select v, v from state union all select p.v, s.parent from p join state s on s.v = p.a and s.parent <> s.v) select a as v, count(*)::bigint as n from p group by a")
def tree_subtree(spark, sf_dir):
    """Subtree sizes from the leaves up: one aggregation for each level."""
    _, _, state = geo_state(spark, sf_dir)
    state = materialize(state, "state")
    depth = state.agg(F.max("level")).first()[0] or 0
    below, out = None, None
    for level in range(depth, -1, -1):
        own = state.filter(F.col("level") == level)
        if below is None:
            sized = own.select("v", "parent", F.lit(1).cast("long").alias("n"))
        else:
            add = below.groupBy(F.col("parent").alias("v")).agg(F.sum("n").alias("more"))
            sized = own.join(add, "v", "left").select("v", "parent", (F.coalesce("more", F.lit(0)) + 1).cast("long").alias("n"))
        below = materialize(sized, "subtree")
        out = below if out is None else out.unionByName(below)
    return out.select("v", "n")


query("op_tree_level_hist", _TREE + " select level, count(*)::bigint as n from lev group by level")(lambda spark, sf_dir: geo_state(spark, sf_dir)[2].groupBy("level").agg(F.count("*").alias("n")))


@query("op_eccentricity", gs.ctes("event_mesh") + " select max(level)::int as depth, min(v) filter (where level = (select max(level) from lev)) as farthest from lev")
def eccentricity(spark, sf_dir):
    adj = materialize(_adj(spark, sf_dir, "event_mesh"), "adj")
    state = search.bfs_small(adj, search.max_degree_root(construct.degrees(adj)))
    return state.agg(F.max("level").alias("depth"), F.max_by("v", F.struct("level", (-F.col("v")).alias("w"))).alias("farthest"))


@query(
    "op_components",
    gs.ctes("conv_chain", search=False) + ", w(v, c) as (select v, v from deg union select a.dst, w.c from w join adj a on a.src = w.v and w.c < a.dst) select v, min(c) as component from w group by v",
)
def components(spark, sf_dir):
    """Smallest label around, repeated until nothing changes."""
    adj = materialize(_adj(spark, sf_dir, "conv_chain"), "adj")
    label = materialize(adj.select(F.col("src").alias("v")).distinct().withColumn("c", F.col("v")), "labels")
    while True:
        around = adj.join(label.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg(F.min("c").alias("m"))
        nxt = materialize(label.join(around, "v", "left").select("v", F.least("c", F.coalesce("m", "c")).alias("c"), (F.coalesce("m", "c") < F.col("c")).alias("moved")), "labels")
        label = nxt.select("v", "c")
        if nxt.filter("moved").isEmpty():
            return label.select("v", F.col("c").alias("component"))
