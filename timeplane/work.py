"""How much the strategies move and compare in Spark: rows sent by either side, and pairs of rows that meet under a key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.joins.slab_split import branches
from timeplane.matching import match_table
from timeplane.stats import cell_histogram

def _n():
    return F.count(F.lit(1))


def _row(strategy: str, left: DataFrame, right: DataFrame, compared: DataFrame) -> DataFrame:
    """Three aggregates of one row each."""
    parts = left.toDF("left_rows").crossJoin(right.toDF("right_rows")).crossJoin(compared.toDF("compared"))
    return parts.select(F.lit(strategy).alias("strategy"), *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("left_rows", "right_rows", "compared")])


def nested_loop(pair: Pair, grid: Grid) -> DataFrame:
    both = pair.left.agg(_n().alias("a")).crossJoin(pair.right.agg(_n().alias("b")))
    return _row("nested_loop", pair.left.agg(_n()), pair.right.agg(_n()), both.select(F.col("a") * F.col("b")))


def cell_pair(pair: Pair, grid: Grid) -> DataFrame:
    hl, hr = (cell_histogram(d.select(F.col(f"ts_{s}").alias("ts"), F.col(f"te_{s}").alias("te")), grid) for d, s in ((pair.left, "l"), (pair.right, "r")))
    match = match_table(hl, hr).join(hl.select(F.col("cell").alias("cell_l"), F.col("rows").alias("rows_l")), "cell_l").join(hr.select(F.col("cell").alias("cell_r"), F.col("rows").alias("rows_r")), "cell_r")
    return _row("cell_pair", match.agg(F.sum("rows_l")), pair.right.agg(_n()), match.agg(F.sum(F.col("rows_l") * F.col("rows_r"))))


def slab_split(pair: Pair, grid: Grid) -> DataFrame:
    lefts, rights, compared = zip(*[(l.agg(_n().alias("n")), r.agg(_n().alias("n")), _under_key(l, r)) for l, r in branches(pair, grid)], strict=True)
    total = lambda parts: parts[0].unionByName(parts[1]).agg(F.sum("n"))
    return _row("slab_split", total(lefts), total(rights), total(compared))


def _under_key(left: DataFrame, right: DataFrame) -> DataFrame:
    l, r = left.groupBy("slab").agg(_n().alias("a")), right.groupBy("slab").agg(_n().alias("b"))
    return l.join(r, "slab").agg(F.sum(F.col("a") * F.col("b")).alias("n"))


def table(pair: Pair, grid: Grid) -> DataFrame:
    """(strategy, left_rows, right_rows, compared)"""
    return nested_loop(pair, grid).unionByName(cell_pair(pair, grid)).unionByName(slab_split(pair, grid))
