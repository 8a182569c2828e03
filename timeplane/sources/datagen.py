"""Versions of objects: Poisson starts, exponential spans, clipped at the end of the line."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def versions(spark: SparkSession, objects: int | DataFrame = 100_000, mean_versions: int = 10, mean_span: int = 1, domain: int = 100_000, seed: int = 11) -> DataFrame:
    """(tid, oid, ts, te), about objects * mean_versions rows; ``objects`` is a number, or rows with a long oid each. Random numbers are hashes of the row, so any task that
    runs again makes the same rows."""
    uniform = lambda *salt: (F.pmod(F.xxhash64(F.col("oid"), F.col("v"), *map(F.lit, (*salt, seed))), F.lit(1 << 40)) + 0.5) / float(1 << 40)
    objects = spark.range(objects).select(F.col("id").alias("oid")) if isinstance(objects, int) else objects
    rows = objects.select("oid", F.explode(F.sequence(F.lit(1), F.lit(2 * mean_versions - 1))).alias("v"))
    wanted = F.pmod(F.xxhash64(F.col("oid"), F.lit(seed)), F.lit(2 * mean_versions - 1)) + 1  # 1 .. 2 mean - 1 versions
    rows = rows.filter(F.col("v") <= wanted)
    # Arrivals of a Poisson process on the line, given their number, are uniform.
    ts = F.floor(uniform(1) * domain).cast("long")
    span = F.greatest(F.ceil(-F.log(uniform(2)) * mean_span), F.lit(1)).cast("long")
    rows = rows.select("oid", "v", ts.alias("ts"), F.least(ts + span, F.lit(domain).cast("long")).alias("te"))
    return rows.select(F.expr(f"oid * {2 * mean_versions} + v").alias("tid"), "oid", "ts", "te").filter("te > ts")
