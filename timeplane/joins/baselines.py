"""The methods to compare with: nested loops, hash partitions, static and carry-over range partitions (sort-merge has a
module of its own), and what they copy and carry."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.joins.sort_merge import range_of
from timeplane.stats import boundaries

#: Estimated bytes of a side that may be broadcast.
BROADCAST_BYTES = 64 << 20

#: Rows of either side that nested loops by blocks hold at once.
BLOCK_ROWS = 1_000_000


def estimated_bytes(df: DataFrame) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def row_width(df: DataFrame) -> int:
    """A bound for usual rows: 64 bytes a string or nested column, 8 any other."""
    return sum(8 if t in ("bigint", "int", "double", "float", "boolean", "date", "smallint", "tinyint") or t.startswith("timestamp") else 64 for _, t in df.dtypes)


def known_bytes(df: DataFrame) -> int:
    """The optimizer's estimate or, where that is over the broadcast bound (it multiplies over joins), rows counted."""
    guess = estimated_bytes(df)
    return guess if guess <= BROADCAST_BYTES else df.count() * row_width(df)


def nested_loop_join(pair: Pair, mode: str = "auto") -> DataFrame:
    """Every pair is compared. ``broadcast`` sends the smaller side to all tasks, after a check of its size;
    ``cartesian`` is the form without a size bound, for comparison only."""
    if mode == "cartesian":
        return pair.result(pair.left.join(pair.right.hint("shuffle_replicate_nl"), pair.condition()))
    sizes = known_bytes(pair.left), known_bytes(pair.right)
    if mode == "auto":
        return nested_loop_join(pair, "broadcast" if min(sizes) <= BROADCAST_BYTES else "cartesian")
    if min(sizes) > BROADCAST_BYTES:
        raise ValueError(f"the smaller side has about {min(sizes)} bytes, over the bound of {BROADCAST_BYTES}")
    left, right = (F.broadcast(pair.left), pair.right) if sizes[0] < sizes[1] else (pair.left, F.broadcast(pair.right))
    return pair.result(left.join(right, pair.condition()))


def blocks_placed(pair: Pair, rows: int = BLOCK_ROWS) -> tuple[DataFrame, DataFrame]:
    """Nested loops by blocks: each side is dealt into blocks of about ``rows`` rows (i, j), and each block of one side is
    sent to meet every block of the other."""
    n_l, n_r = (max(1, -(-d.count() // rows)) for d in (pair.left, pair.right))
    own = lambda d, n: F.pmod(F.xxhash64(*d.columns), F.lit(n))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    return (
        pair.left.withColumn("i_l", own(pair.left, n_l)).withColumn("j_l", every(n_r)),
        pair.right.withColumn("j_r", own(pair.right, n_r)).withColumn("i_r", every(n_l)),
    )


def hash_partition_equijoin(left: DataFrame, right: DataFrame, key: str, n: int) -> DataFrame:
    """The one-to-one partition join that equality allows: partition i meets partition i only."""
    return left.repartition(n, key).hint("shuffle_hash").join(right.repartition(n, key), key)


def back_up_rows(rel: DataFrame, grid: Grid) -> DataFrame:
    """(slab, rows, open_rows): rows that start in a slab, and earlier rows still open at its beginning. A merge has to step back over the latter."""
    by_slab = rel.groupBy(grid.column(F.col("ts")).alias("slab")).agg(F.count(F.lit(1)).alias("rows"))
    steps = rel.select(grid.column(F.col("ts")).alias("a"), (grid.strip(F.col("te")) - 1).alias("b")).filter("b > a")
    change = steps.select((F.col("a") + 1).alias("slab"), F.lit(1).alias("d")).unionByName(steps.select((F.col("b") + 1).alias("slab"), F.lit(-1).alias("d")))
    change = change.groupBy("slab").agg(F.sum("d").alias("d"))
    both = by_slab.join(change, "slab", "full").select("slab", F.coalesce("rows", F.lit(0)).alias("rows"), F.coalesce("d", F.lit(0)).alias("d"))
    running = Window.orderBy("slab")  # one row a slab, at most the grid's number of strips
    return both.withColumn("open_rows", F.sum("d").over(running)).select("slab", "rows", "open_rows")


def static_placed(pair: Pair, n: int = 8, by: str = "start", method: str = "quantile") -> tuple[DataFrame, DataFrame]:
    """The left side is split by ranges of its start or end, each row once (part_l); a right row is copied to every range
    whose covering interval (least start to greatest end of its left rows) it meets (part_r)."""
    column = "ts_l" if by == "start" else "te_l"
    bounds = boundaries(pair.left.select(F.col(column).alias("ts")), n, method)
    left = pair.left.withColumn("part_l", range_of(F.col(column), bounds))
    cover = left.groupBy("part_l").agg(F.min("ts_l").alias("lo"), F.max("te_l").alias("hi")).withColumnRenamed("part_l", "part_r")
    right = pair.right.join(F.broadcast(cover), (F.col("ts_r") <= F.col("hi")) & (F.col("te_r") >= F.col("lo"))).drop("lo", "hi")
    return left, right


def static_partition_join(pair: Pair, n: int = 8, by: str = "start", method: str = "quantile") -> DataFrame:
    left, right = static_placed(pair, n, by, method)
    return pair.result(left.join(right, pair.condition(F.col("part_l") == F.col("part_r"))))


def replication(left: DataFrame, right: DataFrame, n: int, by: str = "start", method: str = "uniform") -> DataFrame:
    """(rows, copies): right rows, and their copies under the static method."""
    pair = Pair.of(left, right)
    column = "ts_l" if by == "start" else "te_l"
    bounds = boundaries(pair.left.select(F.col(column).alias("ts")), n, method)
    cover = pair.left.groupBy(range_of(F.col(column), bounds).alias("part")).agg(F.min("ts_l").alias("lo"), F.max("te_l").alias("hi"))
    copies = pair.right.join(F.broadcast(cover), (F.col("ts_r") <= F.col("hi")) & (F.col("te_r") >= F.col("lo"))).agg(F.count(F.lit(1)).alias("copies"))
    return pair.right.agg(F.count(F.lit(1)).alias("rows")).crossJoin(copies)  # one row each


def carry_placed(pair: Pair, n: int = 8, method: str = "uniform") -> tuple[DataFrame, DataFrame]:
    """A row is stored in the last range it touches and carried to the earlier ones. All ranges at once: both sides go
    to the ranges they touch (part), and a pair counts in the earlier of the two last ranges (last)."""
    bounds = boundaries(pair.left.select(F.col("ts_l").alias("ts")).unionByName(pair.right.select(F.col("ts_r").alias("ts"))), n, method)
    touched = lambda d, s: d.withColumn(f"last_{s}", range_of(F.col(f"te_{s}"), bounds)).withColumn(f"part_{s}", F.explode(F.sequence(range_of(F.col(f"ts_{s}"), bounds), F.col(f"last_{s}"))))
    return touched(pair.left, "l"), touched(pair.right, "r")


def carry_partition_join(pair: Pair, n: int = 8, method: str = "uniform") -> DataFrame:
    left, right = carry_placed(pair, n, method)
    counts = F.col("part_l") == F.least("last_l", "last_r")
    return pair.result(left.join(right, pair.condition(F.col("part_l") == F.col("part_r"), counts)))


def carry_profile(rel: DataFrame, grid: Grid) -> DataFrame:
    """(part, stored, carried): rows whose last slab this is, and rows carried through it to an earlier slab."""
    spans = rel.select(grid.column(F.col("ts")).alias("a"), (grid.strip(F.col("te")) - 1).alias("b"))
    stored = spans.groupBy(F.col("b").alias("part")).agg(F.count(F.lit(1)).alias("stored"))
    long = spans.filter("b > a")
    change = long.select(F.col("a").alias("part"), F.lit(1).alias("d")).unionByName(long.select(F.col("b").alias("part"), F.lit(-1).alias("d"))).groupBy("part").agg(F.sum("d").alias("d"))
    both = stored.join(change, "part", "full").select("part", F.coalesce("stored", F.lit(0)).alias("stored"), F.coalesce("d", F.lit(0)).alias("d"))
    return both.withColumn("carried", F.sum("d").over(Window.orderBy("part"))).select("part", "stored", "carried")  # one row a slab
