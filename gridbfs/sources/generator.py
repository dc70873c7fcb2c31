"""Seeded edge generators: Kronecker, uniform, mesh.  No shuffle, no Python on the rows."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Chances of the four quadrants, in ten-thousandths.
QUADRANTS = (5700, 1900, 1900, 500)


def kronecker(spark: SparkSession, scale: int, edgefactor: int = 16, quadrants: Sequence[int] = QUADRANTS, seed: int = 42, scramble: bool = False) -> DataFrame:
    """(u, v): edgefactor * 2**scale tuples over 2**scale vertices; loops and repeats included.

    Bit b of tuple e picks a quadrant by 32 bits of md5('seed:e:b'), so any
    engine with md5 makes the same graph.  ``scramble`` spreads the ids by an odd
    multiplier, which keeps hubs from having small numbers.
    """
    a, b, c, _ = quadrants
    edges = spark.range(edgefactor << scale).withColumnRenamed("id", "e")
    u, v = F.lit(0).cast("long"), F.lit(0).cast("long")
    for bit in range(scale):
        word = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("e").cast("string"), F.lit(f":{bit}")).cast("binary")), 1, 8), 16, 10).cast("long")
        share = F.floor(word * 10000 / F.lit(1 << 32)).cast("int")
        edges = edges.withColumn(f"q{bit}", F.when(share < a, 0).when(share < a + b, 1).when(share < a + b + c, 2).otherwise(3))
        q = F.col(f"q{bit}")
        u = u + F.when(q >= 2, 1 << bit).otherwise(0)
        v = v + F.when(q % 2 == 1, 1 << bit).otherwise(0)
    out = edges.select(u.alias("u"), v.alias("v"))
    if scramble:
        n, odd = 1 << scale, 0x9E3779B1 % (1 << scale) | 1
        out = out.select(*[F.pmod(F.col(k) * odd + (seed & (n - 1)), F.lit(n)).alias(k) for k in ("u", "v")])
    return out


def uniform_edges(spark: SparkSession, n: int, m: int, seed: int = 42) -> DataFrame:
    """m tuples with both ends drawn from n vertices by 32 bits of md5('seed:side:tuple')."""

    def draw(side: str):
        key = F.concat(F.lit(f"{seed}:{side}:"), F.col("id").cast("string")).cast("binary")
        return F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), F.lit(n)).alias(side)

    return spark.range(m).select(draw("u"), draw("v"))


def mesh_edges(spark: SparkSession, width: int, height: int) -> DataFrame:
    """Four-neighbour mesh, the shape of a road network: degree up to 4, large diameter."""
    cell = spark.range(width * height)
    right = cell.filter((F.col("id") % width) < width - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))
    down = cell.filter(F.col("id") < width * (height - 1)).select(F.col("id").alias("u"), (F.col("id") + width).alias("v"))
    return right.unionAll(down)


@dataclass(frozen=True)
class ProblemSize:
    name: str
    scale: int

    @property
    def vertices(self) -> int:
        return 1 << self.scale

    @property
    def edges(self) -> int:
        return 16 << self.scale

    @property
    def bytes(self) -> int:
        return 16 * self.edges


# The six classes.
CLASSES = (("toy", 26), ("mini", 29), ("small", 32), ("medium", 36), ("large", 39), ("huge", 42))


def problem_class(name: str) -> ProblemSize:
    return ProblemSize(name, dict(CLASSES)[name])


def problem_classes(spark: SparkSession) -> DataFrame:
    rows = [(p.name, p.scale, p.vertices, p.edges, p.bytes) for p in (ProblemSize(*x) for x in CLASSES)]
    return spark.createDataFrame(rows, "name string, scale int, vertices long, edges long, bytes long")
