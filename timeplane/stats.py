"""Histograms over cells, and what follows from them without looking at rows again."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.grid import Grid, _div, cell_id

#: Rows of a histogram that may come to the driver or be broadcast; beyond it a histogram is folded to coarser cells.
MOST_CELLS = 100_000


#: Rows of side tables (pages, match tables) that may be broadcast: 2 million rows of a few longs are some 64 MB.
MOST_SMALL_ROWS = 2_000_000


def small(df: DataFrame, most: int = MOST_SMALL_ROWS, what: str = "a side table") -> DataFrame:
    """df, marked for broadcast after its rows have been counted."""
    n = df.count()
    if n > most:
        raise ValueError(f"{what} has {n} rows, over the bound of {most} for a broadcast")
    return F.broadcast(df)


def cell_histogram(rel: DataFrame, grid: Grid) -> DataFrame:
    """(strip, col, cell, rows) of the occupied cells; at most n (n + 1) / 2 rows."""
    return grid.with_cells(rel).groupBy("strip", "col", "cell").agg(F.count(F.lit(1)).alias("rows"))


def fold_histogram(hist: DataFrame, factor: int, closure: str = CLOSED) -> DataFrame:
    """The histogram for cells ``factor`` times as long, without a rescan."""
    strip = _div(F.col("strip") - 1, factor) + 1 if closure == CLOSED else _div(F.col("strip") + (factor - 1), factor)
    folded = hist.select(strip.alias("strip"), _div(F.col("col"), factor).alias("col"), "rows")
    return folded.groupBy("strip", "col").agg(F.sum("rows").alias("rows")).withColumn("cell", cell_id(F.col("strip"), F.col("col")))


def pair_bounds(left: DataFrame, right: DataFrame) -> DataFrame:
    """One row (certain, possible): bounds of the number of result pairs from two histograms of one grid.

    Two rows surely intersect if each one's cell ends at least two strips after the other's begins.
    """
    l, r = (h.select(*[F.col(c).alias(f"{c}_{s}") for c in ("strip", "col", "rows")]) for h, s in ((left, "l"), (right, "r")))
    near = (F.col("strip_r") > F.col("col_l")) & (F.col("strip_l") > F.col("col_r"))
    sure = (F.col("strip_r") - F.col("col_l") >= 2) & (F.col("strip_l") - F.col("col_r") >= 2)
    product = F.col("rows_l") * F.col("rows_r")
    pairs = l.join(small(r, MOST_CELLS, "a histogram"), near)
    return pairs.agg(F.coalesce(F.sum(F.when(sure, product).otherwise(0)), F.lit(0)).alias("certain"), F.coalesce(F.sum(product), F.lit(0)).alias("possible"))


def boundaries(rel: DataFrame, n: int, method: str = "quantile", by: str = "ts", error: float = 0.001) -> list[int]:
    """n - 1 inner bounds of n ranges, evenly spaced or at sampled quantiles."""
    if method == "uniform":
        lo, hi = rel.agg(F.min(by), F.max(by)).first()
        return [] if lo is None else [lo + (hi - lo) * k // n for k in range(1, n)]
    return sorted({int(x) for x in rel.approxQuantile(by, [k / n for k in range(1, n)], error)})


@dataclass(frozen=True)
class Profile:
    """What the planner knows about one input."""

    rows: int
    steps: int  # slabs covered beyond the first, over all rows
    longest: int
    busiest: int  # most rows that start in or cover one slab

    @classmethod
    def of(cls, hist: DataFrame, closure: str = CLOSED) -> Profile:
        strip, col, rows, factor = collected(hist, closure)
        return cls.of_cells(strip, col, rows, factor)

    @classmethod
    def of_cells(cls, strip: np.ndarray, col: np.ndarray, rows: np.ndarray, factor: int = 1) -> Profile:
        if not len(rows):
            return cls(0, 0, 0, 0)
        steps = np.maximum(strip - col - 1, 0)
        change = np.zeros(int(strip.max()) + 2)
        np.add.at(change, col, rows)
        np.add.at(change, np.maximum(strip, col + 1), -rows)
        return cls(int(rows.sum()), int((steps * rows).sum()) * factor, int(steps.max()) * factor, int(np.cumsum(change).max()))


def collected(hist: DataFrame, closure: str = CLOSED) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """Strips, columns and rows of a histogram's cells on the driver, and by how much cells were folded so that at most
    ``MOST_CELLS`` of them come."""
    factor, folded = 1, hist
    while True:
        cells = folded.select("strip", "col", "rows").limit(MOST_CELLS + 1).collect()
        if len(cells) <= MOST_CELLS:
            a = np.array([tuple(c) for c in cells], dtype=np.int64).reshape(-1, 3)
            return a[:, 0], a[:, 1], a[:, 2], factor
        factor *= 2
        folded = fold_histogram(hist, factor, closure)


def choose_interval(left: DataFrame, right: DataFrame, finest: int, now: int, closure: str = CLOSED, copy_cost: float = 4.0, compare_cost: float = 1.0) -> tuple[int, list[tuple[int, float]]]:
    """Cell length among finest, 2 finest, 4 finest ... of least estimated cost, and all candidates with their costs."""
    best, found, _ = measured(left, right, finest, now, closure, copy_cost, compare_cost)
    return best, found


def measured(left: DataFrame, right: DataFrame, finest: int, now: int, closure: str = CLOSED, copy_cost: float = 4.0, compare_cost: float = 1.0) -> tuple[int, list[tuple[int, float]], tuple[Profile, Profile]]:
    """The choice, its candidates, and what both sides look like in cells of the chosen length.

    Cost counts exploded rows (shuffled copies) and row pairs that meet in a slab. Rows are scanned once; the histograms
    are folded in Spark until both have at most ``MOST_CELLS`` cells, and from there on the driver.
    """
    grid = Grid(finest, now, closure)
    sides = [collected(cell_histogram(d, grid), closure) for d in (left, right)]
    factor = max(f for *_, f in sides)
    cells = [np.stack(_folded(np.stack(c, axis=1), factor // f, closure), axis=1) for *c, f in sides]
    found, step, profiles = [], 1, {}
    while factor * step <= max(1, grid.n):
        (a, b, x), (c, d, y) = (_folded(h, step, closure) for h in cells)
        copies = ((a - b) * x).sum() + ((c - d) * y).sum()
        t = finest * factor * step
        found.append((t, float(copy_cost * copies + compare_cost * _slab_compares(a, b, x, c, d, y))))
        profiles[t] = Profile.of_cells(a, b, x), Profile.of_cells(c, d, y)
        step *= 2
    best = min(found, key=lambda f: (f[1], f[0]))[0]
    return best, found, profiles[best]


def _folded(cells: np.ndarray, step: int, closure: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    strip = (cells[:, 0] - 1) // step + 1 if closure == CLOSED else -(-cells[:, 0] // step)
    return strip, cells[:, 1] // step, cells[:, 2]


def _slab_compares(a, b, x, c, d, y) -> float:
    """Row pairs that meet in a slab of the two-branch rewrite; (strip, column, rows) of either side."""
    n = int(max(a.max(initial=0), c.max(initial=0))) + 1

    def alive(strip, first, rows):
        change = np.zeros(n + 1)
        long = first < strip
        np.add.at(change, first[long], rows[long])
        np.add.at(change, strip[long], -rows[long])
        return np.cumsum(change)[:n]

    start = lambda col, rows: np.bincount(col, weights=rows, minlength=n)[:n]
    return float(alive(a, b, x) @ start(d, y) + alive(c, d + 1, y) @ start(b, x))
