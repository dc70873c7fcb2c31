"""Aggregations, windows, top-k and reports around the graphs, each with its oracle."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from gridbfs.functions.bitmaps import frontier_bitmap
from gridbfs.operators import construct
from gridbfs.operators.relational_joins import GEO_KIND, GEO_OFF, geo_kind, geo_state
from gridbfs.plans import graph_sql as gs
from gridbfs.plans.registry import query
from gridbfs.sources.graphs import extract_edges
from gridbfs.sources.tables import load_table

# ------------------------------------------------------------------ aggregates


def _adj(spark, sf_dir, graph="part_supp"):
    return construct.symmetrize(extract_edges(spark, sf_dir, graph))


_ADJ = gs.ctes("part_supp", search=False)


@query("op_agg_hash", _ADJ + " select src as v, count(*)::bigint as n, min(dst) as lo, max(dst) as hi, sum(dst)::bigint as s from adj group by src")
def agg_hash(spark, sf_dir):
    return _adj(spark, sf_dir).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("n"), F.min("dst").alias("lo"), F.max("dst").alias("hi"), F.sum("dst").alias("s"))


@query("op_agg_sort", _ADJ + " select src as v, array_to_string(list_sort(list(dst)), ' ') as dsts from adj where src < 20 group by src")
def agg_sort(spark, sf_dir):
    packed = _adj(spark, sf_dir).filter("src < 20").groupBy(F.col("src").alias("v")).agg(F.sort_array(F.collect_list("dst")).alias("d"))
    return packed.select("v", F.array_join(F.transform("d", lambda x: x.cast("string")), " ").alias("dsts"))


@query("op_agg_min_by", "select o_custkey, arg_min(o_orderkey, o_orderdate * 1) as first_order from (select o_custkey, o_orderkey, epoch(o_orderdate) * 1000000 + o_orderkey as o_orderdate from orders) group by o_custkey")
def agg_min_by(spark, sf_dir):
    when = F.unix_timestamp(F.col("o_orderdate").cast("timestamp")) * 1000000 + F.col("o_orderkey")
    return load_table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", when).alias("first_order"))


@query("op_agg_salted", _ADJ + " select src as v, count(*)::bigint as degree from adj group by src")
def agg_salted(spark, sf_dir):
    """Hubs are counted in 16 parts first, then the parts are added."""
    parts = _adj(spark, sf_dir).groupBy("src", F.pmod(F.xxhash64("dst"), F.lit(16)).alias("salt")).agg(F.count("*").alias("n"))
    return parts.groupBy(F.col("src").alias("v")).agg(F.sum("n").alias("degree"))


@query("op_agg_distinct", _ADJ + " select src % 16 as owner, count(distinct dst)::bigint as partners, sum(distinct dst)::bigint as s from adj group by 1")
def agg_distinct(spark, sf_dir):
    return _adj(spark, sf_dir).groupBy(F.pmod("src", F.lit(16)).alias("owner")).agg(F.countDistinct("dst").alias("partners"), F.sum_distinct("dst").alias("s"))


query("op_agg_approx_distinct")(lambda spark, sf_dir: _adj(spark, sf_dir).groupBy(F.pmod("src", F.lit(16)).alias("owner")).agg(F.approx_count_distinct("dst").alias("partners")))


@query("op_agg_filter", f"{gs.ctes('geo_tree')}, {GEO_OFF} select {GEO_KIND} as kind, count(*)::bigint as n, count(*) filter (where lev.level is null)::bigint as unreached from deg left join lev using (v), o group by 1")
def agg_filter(spark, sf_dir):
    _, deg, state = geo_state(spark, sf_dir)
    both = deg.join(state.select("v", "level"), "v", "left").withColumn("kind", geo_kind(spark, sf_dir))
    return both.groupBy("kind").agg(F.count("*").alias("n"), F.count_if(F.col("level").isNull()).alias("unreached"))


_SEG = "select r_name, n_name, c_mktsegment as seg, o_orderkey from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"


def _segments(spark, sf_dir):
    o, c, n, r = (load_table(spark, sf_dir, x) for x in ("orders", "customer", "nation", "region"))
    big = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return big.select("r_name", "n_name", F.col("c_mktsegment").alias("seg"), "o_orderkey")


@query("op_rollup", f"select r_name, n_name, count(*)::bigint as edges, grouping(r_name, n_name)::bigint as g from ({_SEG}) group by rollup (r_name, n_name)")
def rollup(spark, sf_dir):
    return _segments(spark, sf_dir).rollup("r_name", "n_name").agg(F.count("*").alias("edges"), F.grouping_id().alias("g"))


@query("op_cube", f"select r_name, seg, count(*)::bigint as edges, grouping(r_name, seg)::bigint as g from ({_SEG}) group by cube (r_name, seg)")
def cube(spark, sf_dir):
    return _segments(spark, sf_dir).cube("r_name", "seg").agg(F.count("*").alias("edges"), F.grouping_id().alias("g"))


@query("op_grouping_sets", f"select r_name, seg, count(*)::bigint as edges from ({_SEG}) group by grouping sets ((r_name), (seg), ())")
def grouping_sets(spark, sf_dir):
    return _segments(spark, sf_dir).groupingSets([["r_name"], ["seg"], []], "r_name", "seg").agg(F.count("*").alias("edges"))


_STATUS = "select o_custkey % 10 as g, {} from orders group by 1"


@query("op_pivot", _STATUS.format(", ".join(f"count(*) filter (where o_orderstatus = '{x}')::bigint as {x}" for x in "FOP")))
def pivot(spark, sf_dir):
    o = load_table(spark, sf_dir, "orders").withColumn("g", F.pmod("o_custkey", F.lit(10)))
    wide = o.groupBy("g").pivot("o_orderstatus", ["F", "O", "P"]).count()
    return wide.select("g", *[F.coalesce(x, F.lit(0)).cast("long").alias(x) for x in "FOP"])


@query("op_unpivot", "select g, k, n from (" + _STATUS.format(", ".join(f"count(*) filter (where o_orderstatus = '{x}')::bigint as {x}" for x in "FOP")) + ") unpivot (n for k in (F, O, P))")
def unpivot(spark, sf_dir):
    return pivot(spark, sf_dir).unpivot("g", ["F", "O", "P"], "k", "n")


@query(
    "op_stats",
    gs.ctes("cust_supp", search=False) + """ select quantile_cont(degree, 0.25)::double as q1, median(degree)::double as q2, round(stddev_samp(degree), 6) as sd, round(corr(degree, v), 6) as r, round(regr_slope(degree, v), 9) as slope from deg""",
)
def stats(spark, sf_dir):
    d = construct.degrees(_adj(spark, sf_dir, "cust_supp"))
    return d.agg(
        F.percentile("degree", F.lit(0.25)).alias("q1"), F.median("degree").alias("q2"), F.round(F.stddev_samp("degree"), 6).alias("sd"),
        F.round(F.corr("degree", "v"), 6).alias("r"), F.round(F.regr_slope("degree", "v"), 9).alias("slope"),
    )


@query("op_bitmap_count", "select count(distinct c_custkey)::bigint as bits from customer where c_nationkey < 10")
def bitmap_count(spark, sf_dir):
    front = load_table(spark, sf_dir, "customer").filter("c_nationkey < 10").select(F.col("c_custkey").alias("v"))
    return frontier_bitmap(front).agg(F.sum(F.bitmap_count("bits")).alias("bits"))


@query("op_bitmap_or", "select count(distinct c_custkey)::bigint as bits from customer where c_nationkey < 10 or c_acctbal > 5000")
def bitmap_or(spark, sf_dir):
    c = load_table(spark, sf_dir, "customer").withColumn("v", F.col("c_custkey"))
    both = frontier_bitmap(c.filter("c_nationkey < 10")).unionAll(frontier_bitmap(c.filter("c_acctbal > 5000")))
    return both.groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits")).agg(F.sum(F.bitmap_count("bits")).alias("bits"))


@query("op_bit_xor_checksum", _ADJ + " select bit_xor(31 * src + dst) as x, count(*)::bigint as n from adj")
def bit_xor_checksum(spark, sf_dir):
    return _adj(spark, sf_dir).agg(F.bit_xor(F.col("src") * 31 + F.col("dst")).alias("x"), F.count("*").alias("n"))


@query("op_sketch_hll")
def sketch_hll(spark, sf_dir):
    parts = _adj(spark, sf_dir).groupBy(F.pmod("src", F.lit(64)).alias("k")).agg(F.hll_sketch_agg("dst").alias("s"))
    return parts.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("neighbours"))


@query("op_sketch_cms")
def sketch_cms(spark, sf_dir):
    """Count-min sketch of neighbour counts: one fixed-size binary whatever the graph."""
    return _adj(spark, sf_dir).agg(F.octet_length(F.count_min_sketch("src", F.lit(0.001), F.lit(0.99), F.lit(1))).alias("bytes"))


# ------------------------------------------------------------------ windows


@query(
    "op_win_rank",
    """select p_partkey, row_number() over w as rn, rank() over b as rk, dense_rank() over b as dr, ntile(4) over w as nt, round(percent_rank() over b, 6) as pr from part
    window w as (partition by p_brand order by p_size, p_partkey), b as (partition by p_brand order by p_size)""",
)
def win_rank(spark, sf_dir):
    w, b = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey"), Window.partitionBy("p_brand").orderBy("p_size")
    cols = [F.row_number().over(w).alias("rn"), F.rank().over(b).alias("rk"), F.dense_rank().over(b).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(b), 6).alias("pr")]
    return load_table(spark, sf_dir, "part").select("p_partkey", *cols)


@query(
    "op_win_lag_lead",
    "select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey, 2, -1) over w as after2, date_diff('day', lag(o_orderdate) over w, o_orderdate)::int as gap from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)",
)
def win_lag_lead(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    gap = F.datediff("o_orderdate", F.lag("o_orderdate").over(w))
    return load_table(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey", 2, -1).over(w).alias("after2"), gap.alias("gap"))


@query("op_win_prefix_sum", "select c_custkey, (sum(c_nationkey) over (partition by c_mktsegment order by c_custkey rows unbounded preceding))::bigint as upto from customer")
def win_prefix_sum(spark, sf_dir):
    w = Window.partitionBy("c_mktsegment").orderBy("c_custkey").rowsBetween(Window.unboundedPreceding, 0)
    return load_table(spark, sf_dir, "customer").select("c_custkey", F.sum("c_nationkey").over(w).alias("upto"))


@query("op_win_sliding_rows", "select o_orderkey, (sum(o_orderkey) over (partition by o_custkey order by o_orderkey rows between 2 preceding and 1 following))::bigint as s from orders")
def win_sliding_rows(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(-2, 1)
    return load_table(spark, sf_dir, "orders").select("o_orderkey", F.sum("o_orderkey").over(w).alias("s"))


@query("op_win_range_numeric", "select p_partkey, (count(*) over (partition by p_brand order by p_size range between 3 preceding and 3 following))::bigint as near from part")
def win_range_numeric(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-3, 3)
    return load_table(spark, sf_dir, "part").select("p_partkey", F.count("*").over(w).alias("near"))


@query(
    "op_win_range_interval",
    "select o_orderkey, (count(*) over (partition by o_custkey order by o_orderdate range between interval 7 days preceding and current row))::bigint as week from orders",
)
def win_range_interval(spark, sf_dir):
    load_table(spark, sf_dir, "orders").createOrReplaceTempView("window_orders")
    return spark.sql("select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate range between interval 7 days preceding and current row) as week from window_orders")


@query(
    "op_win_first_last_nth",
    "select event_id, first_value(event_id) over w as f, last_value(event_id) over w as l, nth_value(event_id, 2) over w as n from events window w as (partition by user_id order by event_id rows between unbounded preceding and unbounded following)",
)
def win_first_last_nth(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load_table(spark, sf_dir, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("n"))


# ------------------------------------------------------------------ top-k


@query("op_topk_global", gs.ctes("doc_word", search=False) + " select v, degree from deg order by degree desc, v limit 20")
def topk_global(spark, sf_dir):
    return construct.degrees(_adj(spark, sf_dir, "doc_word")).orderBy(F.desc("degree"), "v").limit(20)


@query("op_topk_group", "select s_nationkey, s_suppkey from supplier qualify row_number() over (partition by s_nationkey order by s_acctbal desc, s_suppkey) <= 2")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey")
    return load_table(spark, sf_dir, "supplier").withColumn("r", F.row_number().over(w)).filter("r <= 2").select("s_nationkey", "s_suppkey")


@query("op_limit_offset", "select c_custkey from customer order by c_acctbal desc, c_custkey limit 10 offset 5")
def limit_offset(spark, sf_dir):
    return load_table(spark, sf_dir, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(10).select("c_custkey")


@query("op_sort_nulls", gs.ctes("geo_tree") + " select v, level from deg left join lev using (v) order by level asc nulls first, v limit 30")
def sort_nulls(spark, sf_dir):
    _, deg, state = geo_state(spark, sf_dir)
    return deg.join(state.select("v", "level"), "v", "left").orderBy(F.asc_nulls_first("level"), "v").limit(30).select("v", "level")


@query("op_cube_levels", f"{gs.ctes('geo_tree')}, {GEO_OFF} select kind, level, count(*)::bigint as n from (select {GEO_KIND} as kind, level from lev, o) group by rollup (kind, level)")
def rollup_levels(spark, sf_dir):
    _, _, state = geo_state(spark, sf_dir)
    return state.withColumn("kind", geo_kind(spark, sf_dir)).rollup("kind", "level").agg(F.count("*").alias("n"))
