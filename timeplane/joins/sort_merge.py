"""Sort-merge over time: both inputs in order of their starts, and a merge that goes back to rows still open.

The line is cut at sampled starts. A row goes to the range it starts in and, as an open row, to every later range it
reaches; these copies are what a merge on one machine finds by backing up. A task walks its ranges in order of start
and holds the rows that are still open, so a row that begins meets exactly the rows of the other side that began before
and have not ended. Each pair is found once, where the later of the two begins. Memory follows the open rows and one
batch, never the range.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from timeplane.joins.common import Pair
from timeplane.stats import boundaries

#: Pairs that leave a task in one batch.
OUT_ROWS = 200_000
MARKS = ["_part", "_fresh", "_side", "_ts", "_te"]


def range_of(at: Column, bounds: list[int]) -> Column:
    """Number of the range of a tick: how many bounds are at or below it."""
    out = F.lit(0)
    for i, b in enumerate(bounds):
        out = F.when(at >= b, i + 1).otherwise(out)
    return out


def reached(d: DataFrame, s: str, bounds: list[int]) -> DataFrame:
    """Rows once for each range (_part) from the one they start in, where they are _fresh, to the one they end in."""
    first, last = range_of(F.col(f"ts_{s}"), bounds), range_of(F.col(f"te_{s}"), bounds)
    rows = d.withColumn("_first", first).withColumn("_part", F.explode(F.sequence("_first", F.greatest("_first", last))))
    return rows.withColumn("_fresh", F.col("_part") == F.col("_first")).drop("_first")


def start_bounds(pair: Pair, ranges: int) -> list[int]:
    """Sampled starts of both sides that cut the line."""
    return boundaries(pair.left.select(F.col("ts_l").alias("ts")).unionByName(pair.right.select(F.col("ts_r").alias("ts"))), ranges)


def placed(pair: Pair, bounds: list[int]) -> DataFrame:
    """Rows of both sides under one schema, once for the range they start in and once for each later one they reach."""
    out = None
    for i, (d, s) in enumerate(((pair.left, "l"), (pair.right, "r"))):
        rows = reached(d, s, bounds).withColumns({"_side": F.lit(i), "_ts": F.col(f"ts_{s}"), "_te": F.col(f"te_{s}")})
        out = rows if out is None else out.unionByName(rows, allowMissingColumns=True)
    return out.select(*MARKS, *pair.left.columns, *pair.right.columns)


class _Side:
    """Rows of one side that are still open: their ends in order, and where they stand in ``rows``."""

    def __init__(self, schema: pa.Schema):
        self.rows = schema.empty_table()
        self.ends = np.zeros(0, np.int64)

    def keep(self, more: pa.Table, ends: np.ndarray, now: int) -> None:
        old = np.flatnonzero(self.ends >= now)
        new = np.flatnonzero(ends >= now)
        rows = pa.concat_tables([self.rows.take(pa.array(old)), more.take(pa.array(new))])
        ends = np.concatenate([self.ends[old], ends[new]])
        order = np.argsort(ends, kind="stable")
        self.rows, self.ends = rows.take(pa.array(order)).combine_chunks(), ends[order]


def _pairs_with_open(starts: np.ndarray, ends: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, open row) for all open rows that end at or after each start, in portions; ends ascend."""
    first = np.searchsorted(ends, starts)
    counts = len(ends) - first
    upto = np.cumsum(counts)
    i = 0
    while i < len(starts):
        base = upto[i - 1] if i else 0
        j = max(i + 1, int(np.searchsorted(upto, base + OUT_ROWS, side="right")))
        n = counts[i:j]
        row = np.repeat(np.arange(i, j), n)
        yield row, first[row] + np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        i = j


def _pairs_inside(begins: np.ndarray, fresh: np.ndarray, ends: np.ndarray, side: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(earlier row, later row) of one batch in order of start: of different sides, the later one fresh, the earlier still open."""
    for other in (0, 1):
        mine = np.flatnonzero(side == other)
        theirs = np.flatnonzero((side != other) & fresh)
        low = np.searchsorted(theirs, mine, side="right")
        high = np.maximum(low, np.searchsorted(begins[theirs], ends[mine], side="right"))
        counts = high - low
        upto = np.cumsum(counts)
        i = 0
        while i < len(mine):
            base = upto[i - 1] if i else 0
            j = max(i + 1, int(np.searchsorted(upto, base + OUT_ROWS, side="right")))
            n = counts[i:j]
            row = np.repeat(np.arange(i, j), n)
            yield mine[row], theirs[low[row] + np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)]
            i = j


def _merge(left: list[str], right: list[str], keys: list[tuple[str, str]], closed: bool):
    def found(l: pa.Table, r: pa.Table) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        (ls, le), (rs, re) = ((t.column("_ts").to_numpy(), t.column("_te").to_numpy()) for t in (l, r))
        meets = (ls <= re) & (le >= rs) if closed else (ls < re) & (le > rs)
        for a, b in keys:
            meets &= pc.fill_null(pc.equal(l.column(a), r.column(b)), False).to_numpy(zero_copy_only=False)
        if not meets.any():
            return
        columns = [l.column(c) for c in left] + [r.column(c) for c in right]
        columns += [pa.chunked_array([np.maximum(ls, rs)]), pa.chunked_array([np.minimum(le, re)])]
        out = pa.table(columns, names=[*left, *right, "ts", "te"]).filter(pa.array(meets))
        yield from out.combine_chunks().to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, open_ = None, None
        for batch in batches:
            parts = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(parts)) + 1).tolist(), len(parts)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if lo == hi:
                    continue
                table = pa.Table.from_batches([batch.slice(lo, hi - lo)])
                if parts[lo] != part:
                    part, open_ = parts[lo], [_Side(table.schema), _Side(table.schema)]
                fresh = table.column("_fresh").to_numpy(zero_copy_only=False)
                side, begins, ends = (table.column(c).to_numpy() for c in ("_side", "_ts", "_te"))
                for s in (0, 1):
                    rows = np.flatnonzero((side == s) & fresh)
                    for row, old in _pairs_with_open(begins[rows], open_[1 - s].ends):
                        mine, theirs = table.take(pa.array(rows[row])), open_[1 - s].rows.take(pa.array(old))
                        yield from found(*((mine, theirs) if s == 0 else (theirs, mine)))
                for earlier, later in _pairs_inside(begins, fresh, ends, side):
                    at_left = side[earlier] == 0
                    yield from found(table.take(pa.array(np.where(at_left, earlier, later))), table.take(pa.array(np.where(at_left, later, earlier))))
                for s in (0, 1):
                    own = np.flatnonzero(side == s)
                    open_[s].keep(table.take(pa.array(own)), ends[own], int(begins[-1]))

    return run


def sort_merge_join(pair: Pair, ranges: int = 64, bounds: list[int] | None = None) -> DataFrame:
    """All pairs that meet. Equality keys are tested on the pairs that meet in time."""
    if bounds is None:
        bounds = start_bounds(pair, ranges)
    rows = placed(pair, bounds).repartition("_part").sortWithinPartitions("_part", "_ts")
    schema = T.StructType([*pair.left.schema.fields, *pair.right.schema.fields, T.StructField("ts", T.LongType()), T.StructField("te", T.LongType())])
    run = _merge(pair.left.columns, pair.right.columns, list(pair.on), pair.closure == "closed")
    return rows.mapInArrow(run, T.StructType([T.StructField(f.name, f.dataType) for f in schema]))
