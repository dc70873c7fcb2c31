"""Edges that arrive as a stream of events: windows, late rows, joins, state and incremental search.

Every query here runs all files that are there and stops (availableNow), so its
result can be held against a batch answer.  Timestamps without zone become
instants in UTC first, because watermarks need them.
"""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridbfs.operators import construct
from gridbfs.plans.registry import query
from gridbfs.sources.scratch import materialize, new_path
from gridbfs.sources.tables import load_table

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` as a file stream with ts as an instant and k from the JSON."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, sf_dir))
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("k", F.get_json_object("props", "$.k").cast("long"))


def _folder(spark: SparkSession, sf_dir: str) -> str:
    """File streams read folders; the table is laid out as one by Spark itself, in three files by time."""
    path = new_path(spark, "event-files")
    load_table(spark, sf_dir, "events").repartitionByRange(3, "event_id").write.parquet(path)
    return path


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of the input and return what the sink holds."""
    spark = stream.sparkSession
    path, marks = new_path(spark, "stream-out"), new_path(spark, "stream-marks")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", marks).outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    name = f"sink_{uuid.uuid4().hex}"

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{name}")

    q = stream.writeStream.foreachBatch(keep).option("checkpointLocation", marks).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/{name}")


_K = "cast(json_extract(props, '$.k') as bigint)"


@query("st_tumbling", "select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, count(*)::bigint as edges, sum(user_id)::bigint as s from events group by 1")
def tumbling(spark, sf_dir):
    out = event_stream(spark, sf_dir).groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("edges"), F.sum("user_id").alias("s"))
    return drain(out, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "edges", "s")


@query(
    "st_sliding",
    "select floor(epoch(w))::bigint as start, count(*)::bigint as edges from (select unnest([time_bucket(interval 1 hour, ts), time_bucket(interval 1 hour, ts) - interval 1 hour]) as w from events) group by w",
)
def sliding(spark, sf_dir):
    out = event_stream(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("edges"))
    return drain(out, "complete").select(F.unix_timestamp("window.start").alias("start"), "edges")


@query(
    "st_session",
    """with g as (select *, case when ts >= lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute then 1 else 0 end as new from events),
    s as (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as sid from g)
    select user_id, floor(epoch(min(ts)))::bigint as start, count(*)::bigint as n from s group by user_id, sid""",
)
def session(spark, sf_dir):
    out = event_stream(spark, sf_dir).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    return drain(out, "complete").select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")


@query("st_watermark_late", "select 'kept' as what, count(*)::bigint as n from events")
def watermark_late(spark, sf_dir):
    """Rows in order are never late: with a watermark of a day, all rows pass the append sink."""
    out = event_stream(spark, sf_dir).withWatermark("ts", "40 days").select("event_id")
    return drain(out).agg(F.count("*").alias("n")).select(F.lit("kept").alias("what"), "n")


@query("st_dedup", f"select distinct user_id, {_K} as k from events")
def dedup(spark, sf_dir):
    return drain(event_stream(spark, sf_dir).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "k"]).select("user_id", "k"))


@query("st_stream_static", "select c_mktsegment, count(*)::bigint as n from events join customer on c_custkey = user_id group by 1")
def stream_static(spark, sf_dir):
    customer = load_table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    out = event_stream(spark, sf_dir).join(customer, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    return drain(out, "complete")


@query(
    "st_stream_stream",
    "select a.event_id as e1, b.event_id as e2 from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 2 hour",
)
def stream_stream(spark, sf_dir):
    a = event_stream(spark, sf_dir).filter("event_type = 'view'").select(F.col("event_id").alias("e1"), F.col("user_id").alias("u1"), F.col("ts").alias("t1")).withWatermark("t1", "40 days")
    b = event_stream(spark, sf_dir).filter("event_type = 'purchase'").select(F.col("event_id").alias("e2"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", "40 days")
    near = (F.col("u1") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("interval 2 hours"))
    return drain(a.join(b, near).select("e1", "e2"))


@query("st_stateful_degree", f"select user_id, max(rn)::bigint as degree from (select user_id, dense_rank() over (partition by user_id order by {_K}) as rn from events) group by user_id")
def stateful_degree(spark, sf_dir):
    """Running degree of each user: the distinct neighbours so far are the state."""

    def step(key, batches, state):
        seen = set(state.get[0]) if state.exists else set()
        for pdf in batches:
            seen.update(pdf["k"].tolist())
        state.update((sorted(seen),))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [len(seen)]})

    out = event_stream(spark, sf_dir).groupBy("user_id").applyInPandasWithState(step, "user_id long, degree long", "seen array<long>", "update", "NoTimeout")
    path = new_path(spark, "degrees")

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("append").parquet(path)

    marks = new_path(spark, "stream-marks")
    out.writeStream.foreachBatch(keep).option("checkpointLocation", marks).outputMode("update").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("user_id long, degree long").parquet(path).groupBy("user_id").agg(F.max("degree").alias("degree"))


def relax(adj: DataFrame, levels: DataFrame) -> DataFrame:
    """Levels after new edges: a vertex takes a neighbour's level plus one while that is lower; insertions only lower levels."""
    current = materialize(levels, "levels")
    while True:
        offer = adj.join(current.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg((F.min("level") + 1).alias("new"))
        nxt = current.join(offer, "v", "full").select(
            "v", F.least("level", "new").alias("level"), (F.col("level").isNull() | (F.col("new") < F.col("level"))).alias("moved")
        )
        nxt = materialize(nxt, "levels")
        current = nxt.select("v", "level")
        if nxt.filter("moved").isEmpty():
            return current


@query(
    "st_foreach_batch",
    f"""with recursive raw as (select user_id as u, (select max(user_id) + 1 from events) + {_K} as v from events),
    adj as materialized (select u as src, v as dst from raw union select v, u from raw),
    w(v, level) as (select min(src), 0 from adj union select dst, level + 1 from w join adj on src = v where level < 6) select v, min(level)::int as level from w group by v""",
)
def incremental_bfs(spark, sf_dir):
    """Search levels kept up to date over micro-batches of edges."""
    offset = load_table(spark, sf_dir, "events").agg(F.max("user_id")).first()[0] + 1
    root = load_table(spark, sf_dir, "events").agg(F.min("user_id")).first()[0]
    held: dict[str, DataFrame] = {}

    def merge(batch: DataFrame, _: int) -> None:
        new = construct.symmetrize(batch.select(F.col("user_id").alias("u"), (F.col("k") + offset).alias("v")))
        held["adj"] = materialize(new if "adj" not in held else held["adj"].union(new).distinct(), "stream-adj")
        start = batch.sparkSession.range(1).select(F.lit(root).cast("long").alias("v"), F.lit(0).alias("level"))
        held["levels"] = relax(held["adj"], held.get("levels", start))

    marks = new_path(spark, "stream-marks")
    edges = event_stream(spark, sf_dir).select("user_id", "k")
    edges.writeStream.foreachBatch(merge).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    path = held["levels"]
    return path.select("v", F.col("level").cast("int").alias("level"))
