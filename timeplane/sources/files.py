"""Relations in files of the usual formats, with a declared schema, and sinks for results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from timeplane.domain import TimeDomain
from timeplane.relation import TemporalRelation

FORMATS = ("parquet", "orc", "json", "csv")


def read_relation(spark: SparkSession, path: str, schema: T.StructType | str, start: str, end: str, domain: TimeDomain, form: str = "parquet", tid: tuple[str, ...] = (), surrogate: tuple[str, ...] = (), **options) -> TemporalRelation:
    """``start`` and ``end`` are dates, timestamps or numbers; a null end means the row is still valid. No schema is inferred."""
    if form not in FORMATS:
        raise ValueError(f"format is one of {FORMATS}")
    rows = spark.read.format(form).schema(schema).options(**options).load(path)
    rest = [c for c in rows.columns if c not in (start, end)]
    ticks = rows.select(*rest, domain.to_ticks(F.col(start)).alias("ts"), domain.to_ticks(F.col(end)).alias("te"))
    return TemporalRelation(ticks.filter("ts is not null"), domain, tid=tid, surrogate=surrogate).validate()


def stream_relation(spark: SparkSession, path: str, schema: T.StructType | str, start: str, domain: TimeDomain, longest: int, form: str = "parquet", **options) -> DataFrame:
    """A stream of files as rows (…, ts, te, moment) of ``longest`` ticks each; ``moment`` carries the watermark."""
    rows = spark.readStream.format(form).schema(schema).options(**options).load(path)
    moment = F.col(start).cast("timestamp")
    ts = domain.to_ticks(F.col(start))
    return rows.withColumn("moment", moment).withColumn("te", ts + longest).withColumn("ts", ts)


def write_result(df: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = (), mode: str = "errorifexists") -> None:
    writer = df.write.format(form).mode(mode)
    (writer.partitionBy(*by) if by else writer).save(path)
