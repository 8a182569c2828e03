"""Interval predicates as columns. All work on plain long columns, so they reach the Parquet scan."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from timeplane.domain import CLOSED, check_closure

Span = tuple[Column, Column]


def intersects(r: Span, s: Span, closure: str = CLOSED) -> Column:
    """Whether two intervals share time; with ``closed`` a common end point is enough."""
    check_closure(closure)
    return (r[0] <= s[1]) & (r[1] >= s[0]) if closure == CLOSED else (r[0] < s[1]) & (r[1] > s[0])


def contains(outer: Span, inner: Span) -> Column:
    return (outer[0] <= inner[0]) & (outer[1] >= inner[1])


def overlap_interval(r: Span, s: Span) -> Span:
    return F.greatest(r[0], s[0]), F.least(r[1], s[1])


def region(ts: Column, te: Column, a: int, b: int, closure: str = CLOSED) -> Column:
    """Rows in the search region of [a, b]."""
    return intersects((ts, te), (F.lit(a), F.lit(b)), closure)


# Names of the thirteen relations of two proper intervals.
RELATIONS = ["before", "meets", "overlaps", "starts", "during", "finishes", "equals", "finished_by", "contains", "started_by", "overlapped_by", "met_by", "after"]


def allen_relation(r: Span, s: Span) -> Column:
    """Which of the thirteen relations holds between two proper intervals."""
    (a, b), (c, d) = r, s
    return (
        F.when(b < c, "before").when(b == c, "meets").when(d < a, "after").when(d == a, "met_by")
        .when((a == c) & (b == d), "equals")
        .when(a == c, F.when(b < d, "starts").otherwise("started_by"))
        .when(b == d, F.when(a > c, "finishes").otherwise("finished_by"))
        .when((a > c) & (b < d), "during").when((a < c) & (b > d), "contains")
        .when(a < c, "overlaps").otherwise("overlapped_by")
    )
