"""Relations kept clustered by grid cell in Parquet, so that a join needs no partition phase.

``path/data`` is partitioned by ``strip_group``; inside a file rows are sorted by strip, column and start. Open rows
stand in a group of their own (``NOW_GROUP``), so a later ``now`` moves nothing; closing a row moves that row.
``path/grid`` keeps the cell length and closure, ``path/pages`` one row a file with its bounds, written at load, so that
no join reads rows to learn them. Plain Parquet has no atomic change of several partitions: readers
should not run while ``compact`` or ``close_rows`` do.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.plans.lineage import cut

NOW_GROUP = -1


def _placed(rel: DataFrame, grid: Grid, strips_per_group: int) -> DataFrame:
    """Adds strip, col and strip_group; strip is null for open rows."""
    rows = rel.withColumn("strip", grid.strip(F.col("te"))).withColumn("col", grid.column(F.col("ts")))
    group = F.coalesce(F.call_function("div", F.col("strip"), F.lit(strips_per_group).cast("long")), F.lit(NOW_GROUP).cast("long"))
    return rows.withColumn("strip_group", group)


def _sorted(rows: DataFrame, files: int | None) -> DataFrame:
    keys = ["strip_group", "strip", "col"]
    spread = rows.repartitionByRange(files, *keys, "ts") if files else rows.repartitionByRange(*keys, "ts")
    return spread.sortWithinPartitions(*keys, "ts")


def _settings(spark: SparkSession, path: str) -> tuple[Grid, int]:
    r = spark.read.schema("t long, now long, closure string, strips_per_group long").json(f"{path}/grid").first()
    return Grid(r["t"], r["now"], r["closure"]), r["strips_per_group"]


def _record_pages(spark: SparkSession, path: str, groups: list[int]) -> None:
    """Measures the files of some groups; their old rows in the page table go."""
    if not groups:
        return
    rows = spark.read.parquet(f"{path}/data").filter(F.col("strip_group").isin(groups)).withColumn("page", F.col("_metadata.file_path"))
    bounds = [f(c).alias(f"{n}_{c}") for c in ("ts", "te") for n, f in (("min", F.min), ("max", F.max))]
    pages = rows.groupBy("strip_group", "page").agg(*bounds, F.count(F.lit(1)).alias("rows"), F.count_if(F.col("te").isNull()).alias("open_rows"))
    pages.coalesce(1).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("strip_group").parquet(f"{path}/pages")


def _groups(rows: DataFrame) -> list[int]:
    """The groups that occur, at most one number a directory."""
    return [r[0] for r in rows.select("strip_group").distinct().collect()]


def write_clustered(rel: DataFrame, path: str, grid: Grid, strips_per_group: int = 8, files: int | None = None) -> None:
    """One shuffle at load time; joins need none for clustering."""
    meta = rel.sparkSession.createDataFrame([(grid.t, grid.now, grid.closure, strips_per_group)], "t long, now long, closure string, strips_per_group long")
    meta.coalesce(1).write.mode("overwrite").json(f"{path}/grid")
    placed = _placed(rel, grid, strips_per_group)
    _sorted(placed, files).write.mode("overwrite").partitionBy("strip_group").parquet(f"{path}/data")
    _drop(rel.sparkSession, f"{path}/pages")
    _record_pages(rel.sparkSession, path, _groups(placed))


def append_clustered(rel: DataFrame, path: str, files: int | None = None) -> None:
    """New rows go to new files of their groups; nothing is rewritten."""
    grid, per = _settings(rel.sparkSession, path)
    placed = _placed(rel, grid, per)
    _sorted(placed, files).write.mode("append").partitionBy("strip_group").parquet(f"{path}/data")
    _record_pages(rel.sparkSession, path, _groups(placed))


def read_clustered(spark: SparkSession, path: str, a: int | None = None, b: int | None = None) -> DataFrame:
    """All rows, or those that may intersect [a, b]: by directory, by file statistics, then exactly."""
    rows = spark.read.parquet(f"{path}/data")
    if a is None or b is None:
        return rows
    grid, per = _settings(spark, path)
    first = grid.strip_of(a) // per
    open_ = F.col("strip_group") == NOW_GROUP
    return rows.filter(((F.col("strip_group") >= first) & (F.col("te") >= a) | open_) & (F.col("ts") <= b))


def compact(spark: SparkSession, path: str, group: int, files: int = 1) -> None:
    """Rewrites one group as ``files`` sorted files."""
    rows = cut(spark.read.parquet(f"{path}/data").filter(F.col("strip_group") == group))
    _overwrite(_sorted(rows, files), path)
    _record_pages(spark, path, [group])


def _overwrite(rows: DataFrame, path: str) -> None:
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("strip_group").parquet(f"{path}/data")


def close_rows(closed: DataFrame, path: str, tid: str = "tid") -> None:
    """closed: (tid, te). Open rows named there get their end and move to the group it puts them in.

    What is to be written stands in the checkpoint folder first. The open group is rewritten before the closed rows are
    appended, and the rows under way wait in ``path/moving`` meanwhile: a call after a crash appends them first.
    """
    spark = closed.sparkSession
    grid, per = _settings(spark, path)
    _finish_move(spark, path)
    open_rows = cut(spark.read.parquet(f"{path}/data").filter(F.col("strip_group") == NOW_GROUP))
    ends = closed.select(F.col(tid), F.col("te").alias("end"))
    done = open_rows.join(ends, tid).withColumn("te", F.col("end")).select(*[c for c in open_rows.columns if c not in ("strip", "col", "strip_group")])
    left = open_rows.join(ends, tid, "left_anti").select(*open_rows.columns)
    _placed(done, grid, per).write.mode("overwrite").parquet(f"{path}/moving")
    if left.isEmpty():
        _drop(spark, f"{path}/data/strip_group={NOW_GROUP}")
        _drop(spark, f"{path}/pages/strip_group={NOW_GROUP}")
    else:
        _overwrite(_sorted(cut(left), 1), path)
        _record_pages(spark, path, [NOW_GROUP])
    _finish_move(spark, path)


def _finish_move(spark: SparkSession, path: str) -> None:
    """Appends the rows that wait, unless they stand there already, and clears the waiting place."""
    if not _exists(spark, f"{path}/moving/_SUCCESS"):
        return
    moving = spark.read.parquet(f"{path}/moving")
    groups = _groups(moving)
    there = spark.read.parquet(f"{path}/data").filter(F.col("strip_group").isin(groups))
    new = cut(moving.join(there.select(*moving.columns), [moving[c].eqNullSafe(there[c]) for c in moving.columns], "left_anti"))
    _sorted(new, None).write.mode("append").partitionBy("strip_group").parquet(f"{path}/data")
    _record_pages(spark, path, groups)
    _drop(spark, f"{path}/moving")


def _place(spark: SparkSession, path: str):
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def _exists(spark: SparkSession, path: str) -> bool:
    place, system = _place(spark, path)
    return system.exists(place)


def _drop(spark: SparkSession, path: str) -> None:
    place, system = _place(spark, path)
    system.delete(place, True)
