"""Order-preserving numbering without a single-partition window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridbfs.sources.scratch import materialize


def ordered_keys(df: DataFrame, *order: str, name: str = "rank") -> DataFrame:
    """Give each row a bigint that rises with ``order`` (gaps between range partitions).

    A range sort by sampled splitters, then the row's place in it.  The result
    is written before use, because recomputed splitters could differ.
    """
    ranged = df.repartitionByRange(*[F.col(c) for c in order]).sortWithinPartitions(*order)
    return materialize(ranged.withColumn(name, F.monotonically_increasing_id()), "ordered")


def dense_ids(df: DataFrame, *order: str, name: str = "vid", start: int = 0) -> DataFrame:
    """Gapless ids 0..n-1 in the order of ``order``; ties get arbitrary neighbours.

    The high bits of the ordered key name the range partition, so the offset
    table has one row for each partition and is safe to broadcast.
    """
    keyed = ordered_keys(df, *order, name="__k")
    part = F.shiftright("__k", 33)
    sizes = keyed.groupBy(part.alias("__p")).agg(F.count("*").alias("__n"))
    w = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("__p", F.coalesce(F.sum("__n").over(w), F.lit(0)).alias("__o"))
    low = F.col("__k").bitwiseAND(F.lit((1 << 33) - 1))
    joined = keyed.withColumn("__p", part).join(F.broadcast(offsets), "__p")
    return joined.withColumn(name, F.col("__o") + low + F.lit(start)).drop("__p", "__o", "__k")


def running_totals(df: DataFrame, value: str, *order: str, name: str = "before") -> DataFrame:
    """``df`` with the sum of ``value`` over all rows ahead in the order of ``order``.

    Sums inside range partitions and an offset for each of them; no window covers
    more than one range.
    """
    keyed = ordered_keys(df, *order, name="__k")
    part = F.shiftright("__k", 33)
    keyed = keyed.withColumn("__p", part)
    totals = keyed.groupBy("__p").agg(F.sum(value).alias("__n"))
    w = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("__p", F.coalesce(F.sum("__n").over(w), F.lit(0)).alias("__o"))  # a row for each range
    inside = Window.partitionBy("__p").orderBy("__k").rowsBetween(Window.unboundedPreceding, -1)
    summed = keyed.withColumn("__s", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return summed.join(F.broadcast(offsets), "__p").withColumn(name, F.col("__o") + F.col("__s")).drop("__p", "__o", "__s", "__k")
