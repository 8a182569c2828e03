"""Two disjoint equi-joins on a slab number.

Either the right row starts in a slab that the left row covers, or it starts in an earlier slab and covers the slab in
which the left row starts. Each pair is in one branch and meets in one slab, so the union has no duplicates.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair


def _covered(grid: Grid, s: str, first: int) -> Column:
    lo, hi = grid.column(F.col(f"ts_{s}")) + first, grid.strip(F.col(f"te_{s}")) - 1
    return F.when(lo <= hi, F.sequence(lo, hi)).otherwise(F.array().cast("array<long>"))


def branches(pair: Pair, grid: Grid) -> list[tuple[DataFrame, DataFrame]]:
    start = lambda d, s: d.withColumn("slab", grid.column(F.col(f"ts_{s}")))
    cover = lambda d, s, first: d.withColumn("slab", F.explode(_covered(grid, s, first)))
    return [(cover(pair.left, "l", 0), start(pair.right, "r")), (start(pair.left, "l"), cover(pair.right, "r", 1))]


#: Most sub-blocks a side of one slab is cut into: a row is copied to all blocks of the other side, so that more of them
#: would multiply the rows sent. Beyond it blocks hold more rows.
MOST_LINES = 32


def _blocks(left: DataFrame, right: DataFrame, keys: list[str], id_l: Column, id_r: Column, rows: int) -> tuple[DataFrame, DataFrame]:
    """Slabs with more than ``rows`` rows on a side become a grid of sub-blocks: each row goes to one block line of its own side and to all of the other."""
    count = lambda d, name: d.groupBy(*keys).agg(F.least(F.ceil(F.count(F.lit(1)) / rows), F.lit(MOST_LINES).cast("long")).alias(name))
    sizes = count(left, "lines_l").join(count(right, "lines_r"), keys)
    every = lambda name: F.explode(F.sequence(F.lit(0).cast("long"), F.col(name) - 1))
    left = left.join(sizes, keys).withColumn("i", F.pmod(id_l, F.col("lines_l"))).withColumn("j", every("lines_r"))
    right = right.join(sizes, keys).withColumn("j", F.pmod(id_r, F.col("lines_r"))).withColumn("i", every("lines_l"))
    return left.drop("lines_l", "lines_r"), right.drop("lines_l", "lines_r")


def slabs_placed(pair: Pair, grid: Grid, block_rows: int | None = None) -> list[tuple[DataFrame, DataFrame, list[tuple[str, str]]]]:
    """Both sides of either branch, and the columns that have to be equal; ``block_rows`` salts hot slabs."""
    out = []
    for left, right in branches(pair, grid):
        right = right.withColumnRenamed("slab", "slab_r")
        left = left.withColumnRenamed("slab", "slab_l")
        equal = [("slab_l", "slab_r")]
        if block_rows:
            a, b = left.withColumnRenamed("slab_l", "slab"), right.withColumnRenamed("slab_r", "slab")
            a, b = _blocks(a, b, ["slab"], F.xxhash64(*pair.left.columns), F.xxhash64(*pair.right.columns), block_rows)
            left, right = a.select(*pair.left.columns, F.col("slab").alias("slab_l"), F.col("i").alias("i_l"), F.col("j").alias("j_l")), b.select(*pair.right.columns, F.col("slab").alias("slab_r"), F.col("i").alias("i_r"), F.col("j").alias("j_r"))
            equal += [("i_l", "i_r"), ("j_l", "j_r")]
        out.append((left, right, equal))
    return out


def slab_split_join(pair: Pair, grid: Grid, block_rows: int | None = None, method: str | None = None) -> DataFrame:
    """``block_rows`` salts hot slabs; ``method`` is a Spark join hint for both branches ('merge', 'shuffle_hash')."""
    out = None
    for left, right, equal in slabs_placed(pair, grid, block_rows):
        joined = pair.result(left.join(right.hint(method) if method else right, pair.condition(*[F.col(a) == F.col(b) for a, b in equal])))
        out = joined if out is None else out.unionByName(joined)
    return out
