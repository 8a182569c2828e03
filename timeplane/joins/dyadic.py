"""The slab rewrite for long rows: a covered range of slabs becomes its few dyadic nodes, a start slab its ancestors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair


def levels(grid: Grid) -> int:
    return max(1, grid.n - 1).bit_length()


def cover_nodes(lo: Column, end: Column, top: int) -> Column:
    """Nodes (level, node) whose disjoint union is the slabs lo .. end - 1, and nulls. Levels are written out, not
    looped over: Spark compiles the one and not the other."""
    out = []
    for v in range(top + 1):
        first, last = F.shiftright(lo + ((1 << v) - 1), v), F.shiftright(end, v)
        node = lambda n, v=v: F.struct(F.lit(v).alias("level"), n.alias("node"))
        open_ = first < last
        out += [F.when(open_ & (first % 2 == 1), node(first)), F.when(open_ & (last % 2 == 1), node(last - 1))]
    return F.array(*out)


def ancestors(slab: Column, top: int) -> Column:
    return F.array(*[F.struct(F.lit(v).alias("level"), F.shiftright(slab, v).alias("node")) for v in range(top + 1)])


def dyadic_join(pair: Pair, grid: Grid) -> DataFrame:
    top = levels(grid)
    out = None
    for covering, starting, first in (("l", "r", 0), ("r", "l", 1)):
        sides = {"l": pair.left, "r": pair.right}
        lo = grid.column(F.col(f"ts_{covering}")) + first
        end = grid.strip(F.col(f"te_{covering}"))
        wide = sides[covering].withColumn("n", F.explode(cover_nodes(lo, end, top))).filter("n is not null").select(*sides[covering].columns, F.col("n.level").alias("lv_a"), F.col("n.node").alias("nd_a"))
        point = sides[starting].withColumn("n", F.explode(ancestors(grid.column(F.col(f"ts_{starting}")), top))).select(*sides[starting].columns, F.col("n.level").alias("lv_b"), F.col("n.node").alias("nd_b"))
        # Explode multiplies rows that the optimizer's estimate does not see: never a broadcast.
        joined = pair.result(wide.join(point.hint("merge"), pair.condition(F.col("lv_a") == F.col("lv_b"), F.col("nd_a") == F.col("nd_b"))))
        out = joined if out is None else out.unionByName(joined)
    return out
