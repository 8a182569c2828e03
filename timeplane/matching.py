"""Which cells have to meet which."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from timeplane.grid import Grid, joinable_columns, joinable_unequal
from timeplane.stats import MOST_CELLS, small


def full_grid(spark: SparkSession, grid: Grid) -> DataFrame:
    """Every cell of a grid as (strip, col, cell)."""
    n = grid.n
    cells = spark.range(1, n + 1).select(F.col("id").alias("strip"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("id") - 1)).alias("col"))
    return cells.withColumn("cell", F.expr("strip * (strip + 1) div 2 - col"))


def _sides(left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame]:
    named = lambda h, s: h.select(F.col("strip").alias(f"strip_{s}"), F.col("col").alias(f"col_{s}"), F.col("cell").alias(f"cell_{s}"))
    return named(left, "l"), named(right, "r")


def match_table(left: DataFrame, right: DataFrame) -> DataFrame:
    """Joinable pairs of occupied cells of two histograms over one grid (their rows are bounded by the grid)."""
    l, r = _sides(left, right)
    return l.join(small(r, MOST_CELLS, "a histogram"), joinable_columns((F.col("strip_l"), F.col("col_l")), (F.col("strip_r"), F.col("col_r"))))


def match_table_unequal(left: DataFrame, t1: int, right: DataFrame, t2: int, via: str = "direct") -> DataFrame:
    """The same for cells of t1 and of t2 ticks: by comparing bounds, or by the region that covers the left cell."""
    l, r = _sides(left, right)
    if via == "direct":
        near = joinable_unequal((F.col("strip_l"), F.col("col_l")), t1, (F.col("strip_r"), F.col("col_r")), t2)
    else:
        first = F.expr(f"col_l * {t1} div {t2}")
        end = F.expr(f"(strip_l * {t1} + {t2 - 1}) div {t2}")
        near = (F.col("strip_r") > first) & (end > F.col("col_r"))
    return l.join(small(r, MOST_CELLS, "a histogram"), near)


def match_count(left: tuple[np.ndarray, np.ndarray], t1: int, right: tuple[np.ndarray, np.ndarray], t2: int) -> int:
    """How many pairs of cells (strips, columns) are joinable, by sorting alone: a cell that ends too early and one that
    begins too late are never the same."""
    ends, begins = np.sort(right[0] * t2), np.sort(right[1] * t2)
    early = np.searchsorted(ends, left[1] * t1, side="right")
    late = len(begins) - np.searchsorted(begins, left[0] * t1, side="left")
    return int((len(ends) - early - late).sum())


@udtf(returnType="match long")
class MatchCells:
    """SQL: match_cells(k, n) lists the cells that cell k meets in a grid of n strips."""

    def eval(self, k: int, n: int):
        strip = 1
        while strip * (strip + 1) // 2 < k:
            strip += 1
        col = strip * (strip + 1) // 2 - k
        for a in range(col + 1, n + 1):
            for b in range(min(a, strip)):
                yield (a * (a + 1) // 2 - b,)


def register(spark: SparkSession) -> None:
    spark.udtf.register("match_cells", MatchCells)
