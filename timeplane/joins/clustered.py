"""Join of two clustered relations page by page, and the cells a page covers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.joins.slab_split import slab_split_join
from timeplane.joins.totals import Meeting, classes, totals
from timeplane.plans.lineage import cut
from timeplane.sources.index import build_index, index_probe, zone_map
from timeplane.stats import MOST_SMALL_ROWS, small

#: Names of files that may pass through the driver; a join of more of them reads whole relations.
MOST_NAMES = 20_000


def page_pairs(left: DataFrame, right: DataFrame, closure: str = CLOSED) -> DataFrame:
    """(page_l, page_r) whose bounds allow a result; exact bounds are at least as tight as the cells' own test."""
    l = left.select(*[F.col(c).alias(f"{c}_l") for c in left.columns])
    r = right.select(*[F.col(c).alias(f"{c}_r") for c in right.columns])
    near = (F.col("min_ts_l") <= F.col("max_te_r")) & (F.col("max_te_l") >= F.col("min_ts_r"))
    if closure != CLOSED:
        near = (F.col("min_ts_l") < F.col("max_te_r")) & (F.col("max_te_l") > F.col("min_ts_r"))
    return l.join(small(r, what="a page table"), near).select("page_l", "page_r").distinct()


def batches(pages: DataFrame, memory_rows: int) -> DataFrame:
    """(page, batch): pages in order, as many in a batch as memory holds."""
    before = F.coalesce(F.sum("rows").over(Window.orderBy("min_te", "page").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return pages.select("page", F.call_function("div", before, F.lit(memory_rows).cast("long")).alias("batch"))


def cells_of_pages(pages: DataFrame, grid: Grid) -> DataFrame:
    """(page, strip, col) for every logical cell inside the bounds of a page."""
    lo, hi = grid.strip(F.col("min_te")), grid.strip(F.col("max_te"))
    strips = pages.select("page", F.explode(F.sequence(lo, hi)).alias("strip"), grid.column(F.col("min_ts")).alias("a"), grid.column(F.col("max_ts")).alias("b"))
    return strips.filter("a < strip").select("page", "strip", F.explode(F.sequence(F.col("a"), F.least(F.col("b"), F.col("strip") - 1))).alias("col"))


def pages_of_cell(pages: DataFrame, grid: Grid, strip: int, col: int) -> DataFrame:
    return cells_of_pages(pages, grid).filter((F.col("strip") == strip) & (F.col("col") == col)).select("page")


def match_sets(outer: DataFrame, inner: DataFrame, memory_rows: int, fanout: int = 64, closure: str = CLOSED) -> tuple[DataFrame, DataFrame, DataFrame]:
    """What the join by pages reads, from two page tables.

    (page, batch, target): pages of the outer side in batches that fit in memory, each with the inner pages that the
    index finds for its bounds; a pair of pages occurs once. (batch, target): each batch's match set, made anew for it.
    (batch, level, nodes): nodes of the index touched by a batch.
    """
    placed = batches(outer, memory_rows)
    regions = outer.select(F.col("page").alias("key"), F.col("min_ts").alias("lo"), F.col("max_te").alias("hi"))
    found, touched = index_probe(build_index(inner, fanout), regions, closure)
    pairs = found.select(F.col("key").alias("page"), F.col("page").alias("target")).join(placed, "page")
    nodes = touched.withColumnRenamed("key", "page").join(placed, "page").groupBy("batch", "level").agg(F.countDistinct("node").alias("nodes"))
    return pairs, pairs.select("batch", "target").distinct(), nodes


def _pages(spark: SparkSession, left_path: str, right_path: str, now: int, on, closure: str, outer: str, memory_rows: int, send: str) -> tuple[Pair, DataFrame, str]:
    """The rows of the files that occur in a pair of pages, those pairs, and the side to send."""
    zones = {"l": zone_map(spark, left_path, now), "r": zone_map(spark, right_path, now)}
    o, i = ("l", "r") if outer == "left" else ("r", "l")
    pairs = match_sets(zones[o], zones[i], memory_rows, closure=closure)[0]
    pairs = cut(pairs.select(F.col("page").alias(f"page_{o}"), F.col("target").alias(f"page_{i}")))
    rows_of = {s: zones[s].select(F.col("page").alias(f"page_{s}"), F.col("rows").alias(f"rows_{s}")) for s in "lr"}
    n, copies_l, copies_r = pairs.join(rows_of["l"], "page_l").join(rows_of["r"], "page_r").agg(F.count(F.lit(1)), F.sum("rows_l"), F.sum("rows_r")).first()
    if send == "auto":
        send = "left" if (copies_l or 0) <= (copies_r or 0) else "right"

    def rows(path: str, side: str) -> DataFrame:
        names = [r[0] for r in pairs.select(f"page_{side}").distinct().limit(MOST_NAMES + 1).collect()]
        base = spark.read.option("basePath", f"{path}/data").parquet(*(names if 0 < len(names) <= MOST_NAMES else [f"{path}/data"]))
        if not names:
            base = base.limit(0)
        return base.withColumn("te", F.coalesce("te", F.lit(now).cast("long"))).withColumn("page", F.col("_metadata.file_path") if names else F.lit("")).drop("strip", "col", "strip_group")

    pair = Pair.of(rows(left_path, "l"), rows(right_path, "r"), on, closure)
    return pair, F.broadcast(pairs) if n <= MOST_SMALL_ROWS else pairs, send  # else a shuffle by page


def _sent(pair: Pair, near: DataFrame, send: str) -> tuple[DataFrame, DataFrame, tuple[str, str]]:
    """Both sides, one of them copied to the pages it meets, and the columns that have to be equal."""
    if send == "left":
        return pair.left.join(near.withColumnRenamed("page_r", "target"), "page_l"), pair.right, ("target", "page_r")
    return pair.left, pair.right.join(near.withColumnRenamed("page_l", "target"), "page_r"), ("page_l", "target")


def clustered_totals(spark: SparkSession, left_path: str, right_path: str, now: int, by: tuple[str | None, str | None] = (None, None), on=(), closure: str = CLOSED, outer: str = "left", memory_rows: int = 1_000_000, send: str = "auto") -> DataFrame:
    """Pairs and shared time by a column of either side, counted in the pages that meet, without writing pairs."""
    pair, near, send = _pages(spark, left_path, right_path, now, on, closure, outer, memory_rows, send)
    pair = classes(pair, by, ("page",))
    left, right, equal = _sent(pair, near, send)
    return totals(pair, [Meeting(left, right, (equal,))], tuple(f"{c}_{s}" if c else None for c, s in zip(by, "lr", strict=True)))


def clustered_join(spark: SparkSession, left_path: str, right_path: str, now: int, on=(), closure: str = CLOSED, outer: str = "left", memory_rows: int = 1_000_000, send: str = "auto", slab: int | None = None) -> DataFrame:
    """The outer side's pages are read in batches, the pages to meet are found through a tree over the inner side's page
    table, and only files that occur in a pair of pages are read.

    On one machine the batches follow one another; here they are tasks side by side, and a batch bounds what one of them
    probes. Rows of one side go to the pages of the other (``send``: the side that is copied less, unless said), where
    all rows of two pages are compared; with ``slab``, a length in ticks, the rows of the files that are read are joined
    by slabs instead, for pages that hold many rows.
    """
    pair, near, send = _pages(spark, left_path, right_path, now, on, closure, outer, memory_rows, send)
    if slab:
        return slab_split_join(pair, Grid(slab, now, closure)).drop("page_l", "page_r")
    left, right, (a, b) = _sent(pair, near, send)
    return pair.result(left.join(right, pair.condition(F.col(a) == F.col(b)))).drop("page_l", "page_r")
