"""Left, right, full, semi and anti forms on top of any inner strategy. Rows are told apart by their ``tid`` columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.stats import MOST_CELLS, small


def joined(pair: Pair, inner: Callable[[Pair], DataFrame], how: str, tid_left: tuple[str, ...] = (), tid_right: tuple[str, ...] = ()) -> DataFrame:
    """``inner`` gives the pairs; what is missing comes from an equality join on the row ids."""
    if how == "inner":
        return inner(pair)
    left_ids, right_ids = [f"{c}_l" for c in tid_left], [f"{c}_r" for c in tid_right]
    if (how != "right" and not left_ids) or (how in ("right", "full") and not right_ids):
        raise ValueError(f"a {how} join needs row ids (tid) of the side it keeps")
    if how in ("semi", "anti"):
        slim = Pair(pair.left, pair.right, pair.on, pair.closure)
        hits = inner(slim).select(*left_ids).distinct()
        return pair.left.join(hits, left_ids, f"left_{how}")
    pairs = inner(pair)
    out = pairs
    for keep, ids, side in (("left", left_ids, pair.left), ("right", right_ids, pair.right)):
        if how in (keep, "full"):
            alone = side.join(pairs.select(*ids).distinct(), ids, "left_anti")
            out = out.unionByName(alone, allowMissingColumns=True)
    return out.select(*pair.left.columns, *pair.right.columns, "ts", "te")


def count_pairs(pair: Pair, grid: Grid) -> DataFrame:
    """One row (pairs, compared): how many pairs meet, and how many were looked at one by one.

    Where one cell ends two strips after the other's begins, and the other way round, all their rows meet: these pairs of
    cells add the product of their counts. Rows are joined for the other joinable pairs of cells only.
    """
    sides = [(grid.with_cells(d, f"ts_{s}", f"te_{s}", f"_{s}"), s) for d, s in ((pair.left, "l"), (pair.right, "r"))]
    hl, hr = (d.groupBy(f"strip_{s}", f"col_{s}", f"cell_{s}").agg(F.count(F.lit(1)).alias(f"rows_{s}")) for d, s in sides)
    near = (F.col("strip_r") > F.col("col_l")) & (F.col("strip_l") > F.col("col_r"))
    sure = (F.col("strip_r") - F.col("col_l") >= 2) & (F.col("strip_l") - F.col("col_r") >= 2)
    match = hl.join(small(hr, MOST_CELLS, "a histogram"), near)
    certain = match.filter(sure).agg(F.coalesce(F.sum(F.col("rows_l") * F.col("rows_r")), F.lit(0)).alias("pairs"), F.lit(0).cast("long").alias("compared"))
    border = match.filter(~sure).select("cell_l", F.col("cell_r").alias("target"))
    rows = sides[0][0].select("cell_l", "ts_l", "te_l").join(border, "cell_l").join(sides[1][0].select(F.col("cell_r").alias("target"), "ts_r", "te_r"), "target")
    rest = rows.agg(F.count_if(pair.meets()).alias("pairs"), F.count(F.lit(1)).alias("compared"))
    return certain.unionByName(rest).agg(F.sum("pairs").alias("pairs"), F.sum("compared").alias("compared"))
