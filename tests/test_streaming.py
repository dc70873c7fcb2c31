import datetime as dt
import time

from pyspark.sql import functions as F

from gridbfs.streaming import event_graph


def test_late_rows_are_dropped(spark, tmp_path):
    """Files one after the other; late rows are judged by the watermark of the batch before, so the third file's old row goes."""
    day = dt.datetime(2024, 1, 1)
    hours = [[0, 10], [12], [1, 14]]
    for h in hours:
        rows = [(x, day + dt.timedelta(hours=x)) for x in h]
        spark.createDataFrame(rows, "id long, ts timestamp").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)  # files are taken in the order of their times
    stream = spark.readStream.schema("id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    counted = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    out = event_graph.drain(counted)
    starts = sorted(r["h"] for r in out.select(F.hour("window.start").alias("h")).collect())
    assert starts == [0, 10, 12]  # hour 1 came too late, hour 14 is still open


def test_relax_only_lowers(spark):
    adj = spark.createDataFrame([(0, 1), (1, 0), (1, 2), (2, 1), (0, 2), (2, 0)], "src long, dst long")
    levels = spark.createDataFrame([(0, 0), (1, 1), (2, 2)], "v long, level int")
    assert {r["v"]: r["level"] for r in event_graph.relax(adj, levels).collect()} == {0: 0, 1: 1, 2: 1}
