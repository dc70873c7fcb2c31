"""Logical processor grids and the arithmetic that places vertices and matrix entries on them.

P = rows x cols processors.  A vertex has one owner; owner p sits at row
``p mod rows`` and column ``p div rows``.  The entry src -> dst is stored in the
row of dst's owner and the column of src's owner, so a frontier block is needed
only inside one column and discoveries stay inside one row.  One column is the
vertical one-dimensional scheme, one row the horizontal one.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def whole_div(x: Column, n: int) -> Column:
    """Integer quotient; no detour over doubles, which lose ids from 2**53 on."""
    return F.call_function("div", x, F.lit(n))


@dataclass(frozen=True)
class GridSpec:
    rows: int
    cols: int
    layout: str = "round_robin"  # or "block": contiguous ranges of n / P vertices
    n: int = 0  # vertices, for the block layout

    def __post_init__(self):
        if self.rows < 1 or self.cols < 1:
            raise ValueError("a grid needs at least one row and one column")
        if self.layout not in ("round_robin", "block") or self.layout == "block" and self.n < 1:
            raise ValueError("layout is round_robin, or block with the number of vertices")

    @property
    def size(self) -> int:
        return self.rows * self.cols

    @classmethod
    def vertical(cls, p: int) -> GridSpec:
        return cls(p, 1)

    @classmethod
    def horizontal(cls, p: int) -> GridSpec:
        return cls(1, p)

    @classmethod
    def for_processes(cls, p: int) -> GridSpec:
        """The near-square grid of a power of two."""
        k = p.bit_length() - 1
        if p != 1 << k:
            raise ValueError("the number of processes must be a power of two")
        return cls(1 << k // 2, 1 << (k - k // 2))

    @property
    def block(self) -> int:
        return -(-self.n // self.size)

    def owner(self, v: Column) -> Column:
        part = F.pmod(v, F.lit(self.size)) if self.layout == "round_robin" else whole_div(v, self.block)
        return part.cast("int")

    def local(self, v: Column) -> Column:
        return whole_div(v, self.size).cast("long") if self.layout == "round_robin" else F.pmod(v, F.lit(self.block)).cast("long")

    def global_id(self, owner: Column, local: Column) -> Column:
        return (local * self.size + owner if self.layout == "round_robin" else owner * self.block + local).cast("long")

    def row(self, v: Column) -> Column:
        return F.pmod(self.owner(v), F.lit(self.rows)).cast("int")

    def col(self, v: Column) -> Column:
        return whole_div(self.owner(v), self.rows).cast("int")

    def owner_and_local(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """:meth:`owner` and :meth:`local` of an array of ids."""
        if self.layout == "round_robin":
            return v % self.size, v // self.size
        return v // self.block, v % self.block

    def ids(self, owner: np.ndarray, local: np.ndarray) -> np.ndarray:
        return local * self.size + owner if self.layout == "round_robin" else owner * self.block + local

    def owned(self, p: int, n: int) -> int:
        """Vertices below n that processor p owns."""
        if self.layout == "round_robin":
            return max(0, -(-(n - p) // self.size))
        return max(0, min(n - p * self.block, self.block))

    def bitmap_bytes(self, n: int) -> int:
        """Bytes of one bit a vertex, rounded up in each owner's block."""
        if self.layout == "round_robin":  # two block sizes only
            low, more = divmod(n, self.size)
            return more * -(-(low + 1) // 8) + (self.size - more) * -(-low // 8)
        return sum(-(-self.owned(p, n) // 8) for p in range(self.size))

    def partners(self) -> int:
        """Other processors that one talks to: its column for expand, its row for fold."""
        return (self.rows - 1) + (self.cols - 1)


def choose_grid(n: int, m: int, p: int, levels: int = 8) -> GridSpec:
    """The power-of-two grid of p processors with the fewest bytes: bitmaps by rows, five bytes a folded entry by columns."""
    k = p.bit_length() - 1
    if p != 1 << k:
        raise ValueError("the number of processes must be a power of two")
    best = min(range(k + 1), key=lambda r: ((1 << r) - 1) * n / 8 * levels + 10 * m * ((1 << k - r) - 1) / (1 << k - r))
    return GridSpec(1 << best, 1 << k - best)


def with_cells(adj: DataFrame, grid: GridSpec) -> DataFrame:
    return adj.withColumns({"cell_i": grid.row(F.col("dst")), "cell_j": grid.col(F.col("src"))})


def grid_report(adj: DataFrame, grid: GridSpec) -> DataFrame:
    """(cell_i, cell_j, entries, sources, expand_partners, fold_partners) as observed."""
    placed = with_cells(adj, grid)
    fold = grid.col(F.col("dst"))
    return placed.groupBy("cell_i", "cell_j").agg(
        F.count("*").alias("entries"),
        F.countDistinct("src").alias("sources"),
        F.countDistinct(F.when(grid.row(F.col("src")) != F.col("cell_i"), grid.row(F.col("src")))).alias("expand_partners"),
        F.countDistinct(F.when(fold != F.col("cell_j"), fold)).alias("fold_partners"),
    )


# The powers of two for which a grid is tabulated.
TABULATED = tuple(1 << k for k in range(12))


def grid_table(spark) -> DataFrame:
    rows = [(p, g.rows, g.cols) for p in TABULATED for g in [GridSpec.for_processes(p)]]
    return spark.createDataFrame(rows, "p int, r int, c int")
