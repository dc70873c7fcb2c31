"""Graphs carried by the given tables: (u, v) tuples with dense vertex numbers.

Numeric keys become ``offset of the kind + key``; text keys are ranked in binary
order by a range sort.  Nothing is collected but one maximum for each offset.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridbfs.functions.ranking import dense_ids
from gridbfs.sources.generator import kronecker
from gridbfs.sources.tables import load_table

KRON_SCALE = 10


def offset_after(df: DataFrame, key: str) -> Column:
    """First free number behind a table's keys, as a literal."""
    top = df.agg(F.max(key)).first()[0]
    return F.lit(0 if top is None else int(top) + 1).cast("long")


def _pairs(df: DataFrame, u: Column, v: Column) -> DataFrame:
    return df.select(u.cast("long").alias("u"), v.cast("long").alias("v"))


def part_supp(t) -> DataFrame:
    off = offset_after(t("part"), "p_partkey")
    return _pairs(t("lineitem"), F.col("l_partkey"), off + F.col("l_suppkey"))


def cust_supp(t) -> DataFrame:
    off = offset_after(t("customer"), "c_custkey")
    both = t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return _pairs(both, F.col("o_custkey"), off + F.col("l_suppkey"))


def cust_part(t) -> DataFrame:
    off = offset_after(t("customer"), "c_custkey")
    both = t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return _pairs(both, F.col("o_custkey"), off + F.col("l_partkey"))


def order_part(t) -> DataFrame:
    off = offset_after(t("orders"), "o_orderkey")
    return _pairs(t("lineitem"), F.col("l_orderkey"), off + F.col("l_partkey"))


def geo_tree(t) -> DataFrame:
    nation = offset_after(t("region"), "r_regionkey")
    customer = nation + offset_after(t("nation"), "n_nationkey")
    supplier = customer + offset_after(t("customer"), "c_custkey")
    order = supplier + offset_after(t("supplier"), "s_suppkey")
    parts = (
        _pairs(t("nation"), F.col("n_regionkey"), nation + F.col("n_nationkey")),
        _pairs(t("customer"), nation + F.col("c_nationkey"), customer + F.col("c_custkey")),
        _pairs(t("supplier"), nation + F.col("s_nationkey"), supplier + F.col("s_suppkey")),
        _pairs(t("orders"), customer + F.col("o_custkey"), order + F.col("o_orderkey")),
    )
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def _prop(t) -> DataFrame:
    return t("events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))


def user_prop(t) -> DataFrame:
    off = offset_after(t("events"), "user_id")
    return _pairs(_prop(t), F.col("user_id"), off + F.col("k"))


def _next(df: DataFrame, key: str) -> DataFrame:
    following = F.lead("event_id").over(Window.partitionBy(key).orderBy("event_id"))
    return df.select(F.col("event_id").alias("u"), following.alias("v")).filter("v is not null")


def event_mesh(t) -> DataFrame:
    events = _prop(t)
    return _next(events, "user_id").unionAll(_next(events, "k"))


def event_chain(t) -> DataFrame:
    """Next event of the same user, and a bridge from each user's first event to the next user's."""
    events = t("events")
    firsts = events.groupBy("user_id").agg(F.min("event_id").alias("event_id"))
    # one row a user, in ranges of users so that no window sees them all
    width = 1 << 16
    inside = firsts.withColumn("g", F.floor(F.col("user_id") / width))
    bridge = inside.select(F.col("event_id").alias("u"), F.lead("event_id").over(Window.partitionBy("g").orderBy("user_id")).alias("v"), "g", "user_id")
    ends = inside.groupBy("g").agg(F.min_by("event_id", "user_id").alias("head"), F.max_by("event_id", "user_id").alias("tail"))
    seams = ends.select(F.col("tail").alias("u"), F.lead("head").over(Window.orderBy("g")).alias("v"))
    links = bridge.select("u", "v").unionAll(seams).filter("v is not null")
    return _next(events, "user_id").unionAll(links)


def _texts(pairs: DataFrame, off: Column) -> DataFrame:
    """(u, key) to (u, v): keys ranked in binary order behind ``off``."""
    ids = dense_ids(pairs.select("key").distinct(), "key", name="r")
    return pairs.join(ids, "key").select(F.col("u").cast("long").alias("u"), (off + F.col("r")).cast("long").alias("v"))


def doc_word(t) -> DataFrame:
    docs = t("documents")
    words = docs.select(F.col("doc_id").alias("u"), F.explode(F.split(F.lower("text"), " ")).alias("key")).filter("key <> ''")
    return _texts(words, offset_after(docs, "doc_id"))


def doc_line(t) -> DataFrame:
    docs = t("documents")
    lines = docs.select(F.col("doc_id").alias("u"), F.explode(F.split("text", "\n")).alias("key")).filter(F.length("key") > 10)  # separators and stubs link nothing
    return _texts(lines, offset_after(docs, "doc_id"))


def page_link(t) -> DataFrame:
    pages = t("pages")
    refs = pages.select(F.col("page_id").alias("u"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("key"))
    return _texts(refs, offset_after(pages, "page_id"))


def conv_chain(t) -> DataFrame:
    turns = t("conversations").select("conv_id", "turn").distinct()
    ids = dense_ids(turns, "conv_id", "turn", name="vid")
    here = Window.partitionBy("conv_id").orderBy("turn")
    return ids.select(F.col("vid").alias("u"), F.lead("vid").over(here).alias("v")).filter("v is not null")


def vec_knn(t, k: int = 5, every: int = 100, block: int = 2000) -> DataFrame:
    """k nearest by cosine (to nine digits) of the vectors whose id is divisible by ``every``, against all vectors.

    The asked vectors come in blocks of about ``block``, each broadcast; a task
    keeps k candidates of each before anything is shuffled.
    """
    vec = t("embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    vec = vec.withColumn("norm", F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, a: s + a * a)))
    asked = vec.filter(F.col("vec_id") % every == 0).select(F.col("vec_id").alias("u"), F.col("x").alias("a"), F.col("norm").alias("na"))
    blocks = max(1, -(-asked.count() // block))
    out = None
    for b in range(blocks):
        part = asked.filter(F.pmod(F.xxhash64("u"), F.lit(blocks)) == b)
        pairs = vec.join(F.broadcast(part), F.col("vec_id") != F.col("u"))
        dot = F.aggregate(F.zip_with("a", "x", lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
        scored = pairs.select("u", F.col("vec_id").alias("v"), F.round(dot / (F.col("na") * F.col("norm")), 9).alias("s"))
        best = Window.partitionBy("u").orderBy(F.desc("s"), "v")
        one = scored.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= k).select("u", "v")
        out = one if out is None else out.unionByName(one)
    return out


GRAPHS: dict[str, Callable] = {
    f.__name__: f
    for f in (part_supp, cust_supp, cust_part, order_part, geo_tree, user_prop, event_mesh, event_chain, doc_word, doc_line, page_link, conv_chain, vec_knn)
}


def extract_edges(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    """Raw (u, v) tuples of a named graph; repeats and loops as they come."""
    if graph == "kron":
        return kronecker(spark, KRON_SCALE)
    return GRAPHS[graph](lambda name: load_table(spark, sf_dir, name))
