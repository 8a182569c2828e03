"""Totals of a join over time: how many pairs meet and for how long, without writing one of them.

Rows of equal group, keys, start and end are one class with a count. Each strategy lays its classes out as it does for
single pairs, so that each pair of rows has one place. What meets in a place follows from the ends and starts there in
order: all pairs, less those where one row ends before the other begins. The shared time of all pairs is the sum over the
line of the two numbers of valid rows. Work and memory of a task follow the classes in a place, never its pairs.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.joins.common import Pair

#: Comparisons at once for rows that end before they begin, the only ones that are compared one by one.
COMPARED = 4_000_000


@dataclass(frozen=True)
class Meeting:
    """Two sides with columns that have to be equal; a pair counts there unless both of its rows are ``held``."""

    left: DataFrame
    right: DataFrame
    place: tuple[tuple[str, str], ...]
    held: tuple[str, str] | None = None


def classes(pair: Pair, by: tuple[str | None, str | None], extra: tuple[str, ...] = ()) -> Pair:
    """The pair with one row a class: group g, keys, ts, te and the count n, each with its side's suffix."""
    sides = []
    for i, (d, s) in enumerate(((pair.left, "l"), (pair.right, "r"))):
        group = F.col(f"{by[i]}_{s}") if by[i] else F.lit(None).cast("string")
        keys = dict.fromkeys(k[i] for k in pair.on)
        d = d.filter(" and ".join(f"`{k}` is not null" for k in keys)) if keys else d
        sides.append(d.groupBy(group.alias(f"g_{s}"), *keys, *[f"{c}_{s}" for c in extra], f"ts_{s}", f"te_{s}").agg(F.count(F.lit(1)).alias(f"n_{s}")))
    return Pair(*sides, on=pair.on, closure=pair.closure)


def met(a: tuple[np.ndarray, ...], b: tuple[np.ndarray, ...], groups: int, closed: bool) -> tuple[np.ndarray, np.ndarray]:
    """(pairs, shared) by groups of two sets of classes (group, start, end, count)."""
    out = [np.zeros((groups, groups), np.int64) for _ in range(2)]
    odd = [x[1] > x[2] for x in (a, b)]
    for own, other, turned in ((tuple(x[odd[0]] for x in a), b, False), (tuple(x[odd[1]] for x in b), tuple(x[~odd[0]] for x in a), True)):
        step = max(1, COMPARED // max(1, len(other[0])))
        for i in range(0, len(own[0]), step):
            g, s, e, n = (x[i : i + step, None] for x in own)
            meets = (s <= other[2]) & (e >= other[1]) if closed else (s < other[2]) & (e > other[1])
            x, y = np.nonzero(meets)
            where = (other[0][y], g[x, 0]) if turned else (g[x, 0], other[0][y])
            weight = n[x, 0] * other[3][y]
            np.add.at(out[0], where, weight)
            np.add.at(out[1], where, weight * (np.minimum(e[x, 0], other[2][y]) - np.maximum(s[x, 0], other[1][y])))
    a, b = (tuple(x[~o] for x in d) for d, o in zip((a, b), odd, strict=True))
    if not len(a[0]) or not len(b[0]):
        return out[0], out[1]
    ticks = np.unique(np.concatenate([a[1], a[2], b[1], b[2]]))
    rows_a, rows_b, long_a, long_b = (float(x) for x in (a[3].sum(), b[3].sum(), ((a[2] - a[1] + 1.0) * a[3]).sum(), ((b[2] - b[1] + 1.0) * b[3]).sum()))
    if min(rows_a * long_b, rows_b * long_a) > 2.0**62:  # no row shares more than its own length
        raise OverflowError("totals of one place may exceed a long; choose shorter ranges")
    wide = np.append(np.diff(ticks), 0)

    def lines(d: tuple[np.ndarray, ...]) -> dict[int, tuple[np.ndarray, ...]]:
        found = {}
        for g in np.unique(d[0]):
            mine = d[0] == g
            at = [np.zeros(len(ticks), np.int64) for _ in range(3)]
            starts, ends, n = (x[mine] for x in d[1:])
            np.add.at(at[0], np.searchsorted(ticks, starts), n)
            np.add.at(at[1], np.searchsorted(ticks, ends), n)
            np.add.at(at[2], np.searchsorted(ticks, starts[starts == ends]), n[starts == ends])
            ended = np.cumsum(at[1])
            found[int(g)] = at[0], ended - at[1] if closed else ended, np.cumsum(at[0]) - ended, at[2], int(n.sum())
        return found

    left, right = lines(a), lines(b)
    for g, (begin_l, gone_l, depth_l, instants_l, n_l) in left.items():
        wide_l = depth_l * wide
        for h, (begin_r, gone_r, depth_r, instants_r, n_r) in right.items():
            # Two instants at one moment, half-open, are apart both ways.
            twice = 0 if closed else int(instants_l @ instants_r)
            out[0][g, h] += n_l * n_r - int(gone_l @ begin_r) - int(gone_r @ begin_l) + twice
            out[1][g, h] += int(wide_l @ depth_r)
    return out[0], out[1]


def _place(closed: bool, schema: pa.Schema):
    def run(table: pa.Table) -> pa.Table:
        codes = table.column("g").combine_chunks().dictionary_encode(null_encoding="encode")
        group = codes.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        side, held = (table.column(c).to_numpy(zero_copy_only=False) for c in ("side", "held"))
        values = (group, *(table.column(c).to_numpy() for c in ("ts", "te", "n")))
        part = lambda s, h=None: tuple(v[(side == s) & (held if h else True)] for v in values)
        k = len(codes.dictionary)
        pairs, shared = met(part(0), part(1), k, closed)
        if held.any():
            more = met(part(0, True), part(1, True), k, closed)
            pairs, shared = pairs - more[0], shared - more[1]
        l, r = np.nonzero(pairs)
        names = codes.dictionary
        return pa.table([names.take(pa.array(l)), names.take(pa.array(r)), pa.array(pairs[l, r]), pa.array(shared[l, r])], schema=schema)

    return run


def totals(pair: Pair, meetings: list[Meeting], names: tuple[str | None, str | None], sums: tuple[str, str] = ("pairs", "shared")) -> DataFrame:
    """Group of the left row, group of the right one, pairs and shared time; groups without a pair have no row. Without
    names there is one row."""
    rows = None
    for i, m in enumerate(meetings):
        at = [*m.place, *pair.on]
        for side, (d, s) in enumerate(((m.left, "l"), (m.right, "r"))):
            held = F.col(m.held[side]) if m.held else F.lit(False)
            # Places are named by text, which holds keys of any type.
            where = F.to_json(F.struct(F.lit(i).alias("i"), *[F.col(x[side]).alias(f"p{j}") for j, x in enumerate(at)]))
            some = d.select(where.alias("place"), F.lit(side).cast("byte").alias("side"), held.alias("held"), F.col(f"g_{s}").alias("g"), F.col(f"ts_{s}").alias("ts"), F.col(f"te_{s}").alias("te"), F.col(f"n_{s}").alias("n"))
            rows = some if rows is None else rows.unionByName(some)
    kind = next((d.schema[f"g_{s}"].dataType for (d, s), n in zip(((pair.left, "l"), (pair.right, "r")), names, strict=True) if n), None)
    kind = kind.simpleString() if kind else "string"
    run = _place(pair.closure == CLOSED, _schema(kind))
    found = rows.groupBy("place").applyInArrow(run, f"g_l {kind}, g_r {kind}, pairs long, shared long")
    keys = [F.col(g).alias(n) for g, n in zip(("g_l", "g_r"), names, strict=True) if n]
    pairs = F.sum("pairs") if keys else F.coalesce(F.sum("pairs"), F.lit(0))
    out = found.groupBy(*keys) if keys else found
    return out.agg(pairs.alias(sums[0]), F.sum("shared").alias(sums[1]))


def _schema(kind: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_type
    from pyspark.sql.types import _parse_datatype_string

    g = to_arrow_type(_parse_datatype_string(kind))
    return pa.schema([("g_l", g), ("g_r", g), ("pairs", pa.int64()), ("shared", pa.int64())])
