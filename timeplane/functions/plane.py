"""Intervals as points: x is the start, y the duration."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def to_plane(ts: Column, te: Column) -> tuple[Column, Column]:
    return ts, te - ts


def from_plane(x: Column, y: Column) -> tuple[Column, Column]:
    return x, x + y


def plane_points(rel: DataFrame) -> DataFrame:
    """Adds x and y. Rows with one start lie on a vertical line, with one end on x + y = end, with one duration on y = duration."""
    x, y = to_plane(F.col("ts"), F.col("te"))
    return rel.withColumn("x", x).withColumn("y", y)
