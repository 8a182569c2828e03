"""Streams: a slab key makes an interval join an equality join, which is the only kind two streams may have."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from timeplane.domain import CLOSED
from timeplane.grid import Grid
from timeplane.joins.common import Pair
from timeplane.joins.slab_split import branches
from timeplane.joins.totals import _place, _schema
from timeplane.plans.lineage import shared_folder
from timeplane.sources.layout import _exists, append_clustered, write_clustered


def slab_join(left: DataFrame, right: DataFrame, grid: Grid, moment: str, delay: str, longest: str, tick: str = "1 second") -> DataFrame:
    """Streams with long ``ts`` and ``te`` (closed rows only) and an event-time column ``moment`` for the watermark.

    ``longest`` bounds the length of a row (an interval such as '600 seconds'), which lets state be dropped. Ticks are
    floored, so two rows that meet may begin up to one ``tick`` further apart than that.
    """
    late = lambda d: d.withWatermark(moment, delay)
    pair = Pair.of(late(left), late(right), closure=grid.closure)
    a, b = F.col(f"{moment}_l"), F.col(f"{moment}_r")
    apart = F.expr(f"interval {longest} + interval {tick}")
    near = (a >= b - apart) & (a <= b + apart)
    out = None
    for l, r in branches(pair, grid):
        l, r = l.withColumnRenamed("slab", "slab_l"), r.withColumnRenamed("slab", "slab_r")
        joined = pair.result(l.join(r, pair.condition(F.col("slab_l") == F.col("slab_r"), near)))
        out = joined if out is None else out.unionByName(joined)
    return out


#: Classes of a partition that are combined in memory; what is beyond them is combined in the state.
COMBINED = 500_000


def _combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (g, ts, te, moment, n) of equal g, ts and te as one, with their last moment and their sum."""

    def merged(parts: list[pa.Table]) -> pa.Table:
        t = pa.concat_tables(parts).group_by(["g", "ts", "te"], use_threads=False).aggregate([("moment", "max"), ("n", "sum")])
        return t.select(["g", "ts", "te", "moment_max", "n_sum"]).rename_columns(["g", "ts", "te", "moment", "n"]).cast(parts[0].schema)

    parts, rows = [], 0
    for batch in batches:
        parts.append(pa.Table.from_batches([batch]))
        rows += len(batch)
        if rows > COMBINED:
            parts = [merged(parts)]
            rows = len(parts[0])
            if rows > COMBINED // 2:
                yield from parts[0].to_batches(max_chunksize=10_000)
                parts, rows = [], 0
    if parts:
        yield from merged(parts).to_batches(max_chunksize=10_000)


_HELD = pa.schema([("side", pa.int8()), ("held", pa.bool_()), ("g", pa.string()), ("ts", pa.int64()), ("te", pa.int64()), ("n", pa.int64())])


def slab_totals(left: DataFrame, right: DataFrame, grid: Grid, moment: str, delay: str, by: tuple[str, str], tick: str = "1 second") -> DataFrame:
    """How many pairs of ``slab_join`` there are, by a text column of either stream (``name_l``, ``name_r``, ``pairs``),
    without writing one of them. A row is what a batch adds in a slab, so that the rows have to be summed.

    A row lies in every slab that it covers, and is held in all but the first; a pair counts in the one slab where not both
    of its rows are held. State of a slab are its rows, equal ones as one with their number. It goes when the watermark
    has passed the end of the slab, since rows that begin later don't reach back. Rows without ``ts``, ``te`` or
    ``moment`` meet nothing.
    """
    rows = None
    for side, (d, g) in enumerate(zip((left, right), by, strict=True)):
        some = d.select(F.col(f"`{g}`").cast("string").alias("g"), F.col("ts").cast("long").alias("ts"), F.col("te").cast("long").alias("te"), F.col(moment).alias("moment"), F.lit(1).cast("long").alias("n"))
        some = some.filter("ts is not null and te is not null and moment is not null").mapInArrow(_combine, some.schema).withWatermark("moment", delay)
        first = grid.column(F.col("ts"))
        some = some.withColumn("slab", F.explode(F.sequence(first, F.greatest(first, grid.strip(F.col("te")) - 1))))
        until = F.col("moment") + F.expr(f"interval {tick}") * ((F.col("slab") + 1) * grid.t - F.col("ts") + 1)
        some = some.select("slab", "moment", F.lit(side).cast("byte").alias("side"), (F.col("slab") > first).alias("held"), "g", "ts", "te", "n", F.unix_millis(until).alias("until"))
        rows = some if rows is None else rows.unionByName(some)
    count = _place(grid.closure == CLOSED, _schema("string"))

    def run(_: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        parts = list(parts)
        fresh = pa.concat_tables([pa.Table.from_pandas(p[_HELD.names], _HELD, preserve_index=False) for p in parts])
        until = max(int(p["until"].max()) for p in parts)
        found = []
        if state.exists:
            kept, before = state.get
            kept, until = pa.ipc.open_stream(bytes(kept)).read_all(), max(until, before)
            fresh = pa.concat_tables([kept, fresh])
            known = count(kept)
            found.append(known.set_column(2, "pairs", pa.compute.negate(known["pairs"])))
        fresh = fresh.group_by(["side", "held", "g", "ts", "te"], use_threads=False).aggregate([("n", "sum")]).rename_columns({"n_sum": "n"}).select(_HELD.names)
        found.append(count(fresh))
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, fresh.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
            out.write_table(fresh)
        state.update((sink.getvalue().to_pybytes(), until))
        state.setTimeoutTimestamp(max(until, state.getCurrentWatermarkMs() + 1))
        added = pa.concat_tables(found).group_by(["g_l", "g_r"], use_threads=False).aggregate([("pairs", "sum")]).to_pandas()
        added = added[added["pairs_sum"] != 0]
        yield pd.DataFrame({f"{by[0]}_l": added["g_l"], f"{by[1]}_r": added["g_r"], "pairs": added["pairs_sum"]})

    return rows.groupBy("slab").applyInPandasWithState(run, f"`{by[0]}_l` string, `{by[1]}_r` string, pairs long", "rows binary, until long", "append", GroupStateTimeout.EventTimeTimeout)


def cluster_sink(stream: DataFrame, path: str, grid: Grid, checkpoint: str, strips_per_group: int = 8) -> StreamingQuery:
    """Appends each batch of closed or open rows to a clustered relation; a batch that runs again is told by its number."""
    spark = stream.sparkSession
    write_clustered(spark.createDataFrame([], stream.schema).withColumn("_batch", F.lit(0).cast("long")), path, grid, strips_per_group, files=1)

    def append(rows: DataFrame, batch: int) -> None:
        done = spark.read.schema("batch long").json(f"{path}/batches") if _exists(spark, f"{path}/batches") else None
        if done is not None and not done.filter(F.col("batch") == batch).isEmpty():
            return
        append_clustered(rows.withColumn("_batch", F.lit(batch).cast("long")), path)
        spark.createDataFrame([(batch,)], "batch long").coalesce(1).write.mode("append").json(f"{path}/batches")

    return stream.writeStream.foreachBatch(append).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_depth(events: DataFrame, moment: str, delay: str, width: str) -> DataFrame:
    """Events by tumbling window and type, late ones beyond the watermark left out."""
    return events.withWatermark(moment, delay).groupBy(F.window(moment, width), "event_type").agg(F.count(F.lit(1)).alias("n"))


def once_within(events: DataFrame, moment: str, delay: str, key: str) -> DataFrame:
    return events.withWatermark(moment, delay).dropDuplicatesWithinWatermark([key])


def sliding_counts(events: DataFrame, moment: str, delay: str, width: str, step: str) -> DataFrame:
    """Events by type in windows of ``width`` that begin every ``step``."""
    return events.withWatermark(moment, delay).groupBy(F.window(moment, width, step), "event_type").agg(F.count(F.lit(1)).alias("n"))


def session_counts(events: DataFrame, moment: str, delay: str, gap: str, key: str) -> DataFrame:
    """Events in sessions of a key: a session ends when nothing came for ``gap``."""
    return events.withWatermark(moment, delay).groupBy(F.session_window(moment, gap), key).agg(F.count(F.lit(1)).alias("n"))


def close_open_rows(stream: DataFrame, key: str) -> DataFrame:
    """stream: key, event_type, ts, moment, tid. A row is the state of its key from ``ts`` on; it leaves, with its end,
    when the next row of the key comes. One row a key is held as state. Rows of a key have to come in order of time; in a
    batch they are put in order of moment and tid."""
    kind = stream.schema[key].dataType.simpleString()

    def run(keys: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(parts)).sort_values(["moment", "tid"])
        ts, types = rows["ts"].tolist(), rows["event_type"].tolist()
        if state.exists:
            held = state.get
            ts, types = [held[0], *ts], [held[1], *types]
        state.update((int(ts[-1]), types[-1]))
        if len(ts) > 1:
            yield pd.DataFrame({key: keys[0], "event_type": types[:-1], "ts": ts[:-1], "te": ts[1:]})

    return stream.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, event_type string, ts long, te long", "ts long, event_type string", "append", GroupStateTimeout.NoTimeout)


def written(stream: DataFrame, spark, mode: str) -> DataFrame:
    """Runs a stream to the end of what is there and gives what it wrote: all appended rows, or the last complete result."""
    home = f"{shared_folder(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{home}/progress").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{home}/out").start().awaitTermination()
    else:
        writer.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(f"{home}/out")).start().awaitTermination()
    return spark.read.parquet(f"{home}/out")
