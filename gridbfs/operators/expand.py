"""Copies of a frontier for every processor row of its column."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridbfs.grid import GridSpec


def replicate_rows(frontier: DataFrame, grid: GridSpec) -> DataFrame:
    """(v, cell_i): each vertex once for each row; a generator, so nothing is shuffled."""
    return frontier.select("v", F.explode(F.sequence(F.lit(0), F.lit(grid.rows - 1))).alias("cell_i"))


def choose_form(n_frontier: int, n_vertices: int) -> str:
    """Rows while ids are fewer bytes than one bit a vertex, else a bitmap."""
    return "rows" if n_frontier * 8 < n_vertices / 8 else "bitmap"
