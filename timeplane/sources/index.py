"""A tree over the pages of a clustered relation: each node knows the part of the plane below it.

A page is a file of the layout, or, where files are not the point, a cell.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.grid import Grid
from timeplane.sources.layout import _exists

BOUNDS = ["min_ts", "max_ts", "min_te", "max_te"]


def zone_map(spark: SparkSession, path: str, now: int) -> DataFrame:
    """(page, bounds, rows) from the page table that the layout keeps; open rows end at ``now``."""
    if not _exists(spark, f"{path}/pages"):
        return spark.createDataFrame([], "page string, min_ts long, max_ts long, min_te long, max_te long, rows long")
    p = spark.read.parquet(f"{path}/pages")
    some = F.col("open_rows") > 0
    least = F.when(some, F.least(F.coalesce("min_te", F.lit(now)), F.lit(now))).otherwise(F.col("min_te"))
    most = F.when(some, F.greatest(F.coalesce("max_te", F.lit(now)), F.lit(now))).otherwise(F.col("max_te"))
    return p.select("page", "min_ts", "max_ts", least.cast("long").alias("min_te"), most.cast("long").alias("max_te"), "rows")


def cell_pages(rel: DataFrame, grid: Grid) -> DataFrame:
    """The same with every occupied cell as one page, named by the cell's id."""
    cells = grid.with_cells(rel).groupBy(F.col("cell").cast("string").alias("page"))
    return cells.agg(F.min("ts").alias("min_ts"), F.max("ts").alias("max_ts"), F.min("te").alias("min_te"), F.max("te").alias("max_te"), F.count(F.lit(1)).alias("rows"))


def build_index(pages: DataFrame, fanout: int, order: str = "strip_first") -> DataFrame:
    """(level, node, parent, page, bounds): level 0 is the pages, the last level one root.

    ``strip_first`` bulk-loads by end, then by falling start; ``column_first`` by start. The window here runs over one
    row a page, never over rows of the relation.
    """
    by = [F.col("min_te"), F.desc("min_ts")] if order == "strip_first" else [F.col("min_ts"), F.desc("min_te")]
    place = F.row_number().over(Window.orderBy(*by, "page")) - 1
    level = pages.select(F.lit(0).alias("level"), place.cast("long").alias("node"), "page", *BOUNDS)
    n, depth, out = pages.count(), 0, None
    while True:
        level = level.withColumn("parent", F.expr(f"node div {fanout}") if n > 1 else F.lit(None).cast("long"))
        out = level if out is None else out.unionByName(level)
        if n <= 1:
            return out
        depth, n = depth + 1, -(-n // fanout)
        level = level.groupBy(F.col("parent").alias("node")).agg(F.min("min_ts").alias("min_ts"), F.max("max_ts").alias("max_ts"), F.min("min_te").alias("min_te"), F.max("max_te").alias("max_te"))
        level = level.select(F.lit(depth).alias("level"), "node", F.lit(None).cast("string").alias("page"), *BOUNDS)


def index_probe(index: DataFrame, regions: DataFrame, closure: str = CLOSED) -> tuple[DataFrame, DataFrame]:
    """regions: (key, lo, hi), any number of them at once. Gives (key, page) for the pages that may hold rows of a region,
    and (level, key, node) for every node touched on the way down, hit or not.

    One equality join a level, on the node above.
    """
    top = index.agg(F.max("level")).first()[0]
    if top is None:
        return regions.select("key", F.lit("").alias("page")).limit(0), regions.select(F.lit(0).alias("level"), "key", F.lit(0).cast("long").alias("node")).limit(0)
    hit = (F.col("min_ts") <= F.col("hi")) & (F.col("max_te") >= F.col("lo"))
    if closure != CLOSED:
        hit = (F.col("min_ts") < F.col("hi")) & (F.col("max_te") > F.col("lo"))
    touched, seen = None, regions.withColumn("up", F.lit(None).cast("long"))
    for level in range(top, -1, -1):
        nodes = index.filter(F.col("level") == level).select("level", "node", "parent", "page", *BOUNDS)
        seen = seen.join(nodes, F.col("up").eqNullSafe(F.col("parent"))).drop("up", "parent")
        here = seen.select("level", "key", "node")
        touched = here if touched is None else touched.unionByName(here)
        seen = seen.filter(hit)
        if level:
            seen = seen.select("key", "lo", "hi", F.col("node").alias("up"))
    return seen.select("key", "page"), touched


def index_search(index: DataFrame, a: int, b: int) -> tuple[DataFrame, list[int]]:
    """Pages that may hold rows of the search region of [a, b], and the nodes touched on each level from the root down."""
    one = index.sparkSession.createDataFrame([(0, a, b)], "key long, lo long, hi long")
    pages, touched = index_probe(index, one)
    counts = {r["level"]: r["count"] for r in touched.groupBy("level").count().collect()}
    return pages.select("page"), [counts.get(level, 0) for level in range(max(counts, default=-1), -1, -1)]
