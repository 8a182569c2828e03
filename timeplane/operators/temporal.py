"""Operators on one temporal relation, and point-in-time joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.grid import _div


def running_total(df: DataFrame, at: str, value: str, out: str, slab: int) -> DataFrame:
    """Sum of ``value`` over all rows up to ``at``: sums by slab, a window over slabs, then a window inside each slab."""
    df = df.withColumn("_slab", _div(F.col(at), slab))
    sums = df.groupBy("_slab").agg(F.sum(value).alias("_sum"))
    before = sums.select("_slab", F.coalesce(F.sum("_sum").over(Window.orderBy("_slab").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = F.sum(value).over(Window.partitionBy("_slab").orderBy(at))
    return df.join(before, "_slab").withColumn(out, F.col("_before") + inside).drop("_slab", "_before")


def timeline_events(rel: DataFrame, closure: str = CLOSED) -> DataFrame:
    """(tick, change): how many more rows are valid from this tick on. A closed row stops one tick after its end."""
    stop = F.col("te") + (1 if closure == CLOSED else 0)
    both = rel.select(F.col("ts").alias("tick"), F.lit(1).alias("d")).unionByName(rel.select(stop.alias("tick"), F.lit(-1).alias("d")))
    return both.groupBy("tick").agg(F.sum("d").alias("change")).filter("change <> 0")


def coverage_depth(rel: DataFrame, closure: str = CLOSED, slab: int = 1024) -> DataFrame:
    """(tick, depth): number of valid rows from this tick to the next one listed. No pair is enumerated."""
    return running_total(timeline_events(rel, closure), "tick", "change", "depth", slab).select("tick", "depth")


def overlap_count(left: DataFrame, right: DataFrame, closure: str = CLOSED, slab: int = 1024) -> DataFrame:
    """One row (pairs): number of intersecting pairs by prefix sums, O(N log N) however many pairs there are.

    Pairs = all pairs less those where one row ends before the other starts.
    """
    ends = lambda d: d.groupBy(F.col("te").alias("tick")).agg(F.count(F.lit(1)).alias("n"))
    starts = lambda d: d.groupBy(F.col("ts").alias("tick")).agg(F.count(F.lit(1)).alias("m"))

    def apart(first: DataFrame, second: DataFrame) -> DataFrame:
        # Closed: an end counts for starts after it; half-open: for starts at it as well.
        e = ends(first).withColumn("tick", F.col("tick") + (1 if closure == CLOSED else 0))
        both = e.withColumn("m", F.lit(0).cast("long")).unionByName(starts(second).withColumn("n", F.lit(0).cast("long")), allowMissingColumns=True)
        both = both.groupBy("tick").agg(F.sum("n").alias("n"), F.sum("m").alias("m"))
        return running_total(both, "tick", "n", "ended", slab).agg(F.coalesce(F.sum(F.col("ended") * F.col("m")), F.lit(0)).alias("x"))

    total = left.agg(F.count(F.lit(1)).alias("a")).crossJoin(right.agg(F.count(F.lit(1)).alias("b")))  # one row each
    one, two = apart(left, right).withColumnRenamed("x", "x1"), apart(right, left).withColumnRenamed("x", "x2")
    return total.crossJoin(one).crossJoin(two).select((F.col("a") * F.col("b") - F.col("x1") - F.col("x2")).alias("pairs"))


def coalesce_spans(rel: DataFrame, keys: list[str], closure: str = CLOSED) -> DataFrame:
    """Maximal intervals per key; rows that intersect (closed: or touch) become one."""
    w = Window.partitionBy(*keys).orderBy("ts", "te").rowsBetween(Window.unboundedPreceding, -1)
    reached = F.max("te").over(w)
    fresh = F.when(reached.isNull() | (reached < F.col("ts") if closure == CLOSED else reached <= F.col("ts")), 1).otherwise(0)
    island = F.sum("fresh").over(Window.partitionBy(*keys).orderBy("ts", "te").rowsBetween(Window.unboundedPreceding, 0))
    rows = rel.withColumn("fresh", fresh).withColumn("island", island)
    return rows.groupBy(*keys, "island").agg(F.min("ts").alias("ts"), F.max("te").alias("te"), F.count(F.lit(1)).alias("n")).drop("island")


def time_slice(rel: DataFrame, tick: int, closure: str = CLOSED) -> DataFrame:
    """Rows valid at a tick."""
    return rel.filter((F.col("ts") <= tick) & (F.col("te") >= tick if closure == CLOSED else F.col("te") > tick))


def sessions(events: DataFrame, key: str, at: str, gap: int, order: str) -> DataFrame:
    """(key, ts, te, n): runs of events with no gap of more than ``gap`` ticks."""
    w = Window.partitionBy(key).orderBy(at, order)
    rows = events.withColumn("_new", F.when(F.col(at) - F.lag(at).over(w) > gap, 1).otherwise(0))
    rows = rows.withColumn("_run", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return rows.groupBy(key, "_run").agg(F.min(at).alias("ts"), F.max(at).alias("te"), F.count(F.lit(1)).alias("n")).drop("_run")


def as_of_join(left: DataFrame, right: DataFrame, key: str, at: str, right_at: str, take: list[str]) -> DataFrame:
    """Each left row with the columns ``take`` of the last right row of its key that is not later; ties: the greatest."""
    struct = F.struct(right_at, *take)
    both = left.withColumn("_side", F.lit(1)).withColumn("_at", F.col(at)).withColumn("_r", F.lit(None).cast(right.select(struct.alias("s")).schema["s"].dataType)).unionByName(
        right.select(F.col(key), F.lit(0).alias("_side"), F.col(right_at).alias("_at"), struct.alias("_r")), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy("_at", "_side", F.col("_r")).rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_r", F.last("_r", ignorenulls=True).over(w)).filter("_side = 1")
    return found.select(*left.columns, *[F.col("_r")[c].alias(f"{c}_asof") for c in (right_at, *take)])


def points_in_spans(points: DataFrame, spans: DataFrame, key: str, at: str, slab: int) -> DataFrame:
    """Points that fall into a span of the same key (closed), by slabs that the span covers."""
    p = points.withColumn("_slab", _div(F.col(at), slab))
    s = spans.withColumn("_slab", F.explode(F.sequence(_div(F.col("ts"), slab), _div(F.col("te"), slab)))).select(F.col(key).alias("_key"), "_slab", F.col("ts").alias("span_ts"), F.col("te").alias("span_te"))
    inside: Column = (p[at] >= s["span_ts"]) & (p[at] <= s["span_te"])
    return p.join(s, (p[key] == s["_key"]) & (p["_slab"] == s["_slab"]) & inside).drop("_slab", "_key")
