"""Join by cells: rows of a cell meet only rows of the cells in its match set."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.matching import match_count, match_table, match_table_unequal
from timeplane.stats import MOST_CELLS, MOST_SMALL_ROWS, cell_histogram, collected


def _histograms(pair: Pair, left_grid: Grid, right_grid: Grid) -> tuple[DataFrame, DataFrame]:
    plain = lambda d, s: d.select(F.col(f"ts_{s}").alias("ts"), F.col(f"te_{s}").alias("te"))
    return cell_histogram(plain(pair.left, "l"), left_grid), cell_histogram(plain(pair.right, "r"), right_grid)


def cell_pair_join(pair: Pair, grid: Grid, right_grid: Grid | None = None, via: str = "direct") -> DataFrame:
    """Left rows are sent once to each matched cell, right rows once to their own. Grids may differ in cell length.

    The histograms are bounded by the grids; grids of more than ``MOST_CELLS`` cells are refused, use ``slab_split``
    there. The match table grows with the square of the occupied cells: its rows are counted from the histograms, and
    beyond ``MOST_SMALL_ROWS`` it is shuffled, not broadcast.
    """
    right_grid = right_grid or grid
    if max(grid.cell_count, right_grid.cell_count) > MOST_CELLS:
        raise ValueError("too many cells for a match table; choose longer cells or slab_split")
    hl, hr = (h.cache() for h in _histograms(pair, grid, right_grid))
    try:
        cells = [collected(h, pair.closure)[:2] for h in (hl, hr)]
        table = [pair.left.sparkSession.createDataFrame([(int(a), int(b), int(a * (a + 1) // 2 - b)) for a, b in zip(*c, strict=True)], "strip long, col long, cell long") for c in cells]
    finally:
        hl.unpersist(), hr.unpersist()
    pairs = match_count(cells[0], grid.t, cells[1], right_grid.t)
    hl, hr = table
    match = match_table(hl, hr) if grid.t == right_grid.t else match_table_unequal(hl, grid.t, hr, right_grid.t, via)
    left = grid.with_cells(pair.left, "ts_l", "te_l", "_l").drop("strip_l", "col_l")
    right = right_grid.with_cells(pair.right, "ts_r", "te_r", "_r").drop("strip_r", "col_r")
    match = match.select("cell_l", F.col("cell_r").alias("target"))
    sent = left.join(F.broadcast(match) if pairs <= MOST_SMALL_ROWS else match, "cell_l")
    return pair.result(sent.join(right, pair.condition(F.col("target") == F.col("cell_r"))))
