"""The SQL surface: match_cells(k, n) as a table function, and time joins of views by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from timeplane import matching
from timeplane.domain import TICKS, TimeDomain
from timeplane.plans.planner import time_join
from timeplane.relation import TemporalRelation


def register(spark: SparkSession) -> None:
    matching.register(spark)


def time_join_sql(spark: SparkSession, left: str, right: str, domain: TimeDomain = TICKS, tid_left=(), tid_right=(), **settings) -> DataFrame:
    """Views with long columns ts and te."""
    l, r = TemporalRelation(spark.table(left), domain, tid=tuple(tid_left)), TemporalRelation(spark.table(right), domain, tid=tuple(tid_right))
    return time_join(l.validate(), r.validate(), **settings)
