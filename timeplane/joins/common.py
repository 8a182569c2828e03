"""What the join strategies share: column names of the two sides, and the shape of the result."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from timeplane.domain import CLOSED
from timeplane.functions.predicates import intersects, overlap_interval


@dataclass(frozen=True)
class Pair:
    """Two inputs with resolved ``ts`` and ``te``, every column renamed to ``name_l`` or ``name_r``."""

    left: DataFrame
    right: DataFrame
    on: tuple[tuple[str, str], ...] = ()
    closure: str = CLOSED

    @classmethod
    def of(cls, left: DataFrame, right: DataFrame, on: Sequence[str | tuple[str, str]] = (), closure: str = CLOSED) -> Pair:
        keys = tuple((k, k) if isinstance(k, str) else tuple(k) for k in on)
        renamed = [d.select(*[F.col(f"`{c}`").alias(f"{c}_{s}") for c in d.columns]) for d, s in ((left, "l"), (right, "r"))]
        return cls(*renamed, on=tuple((f"{a}_l", f"{b}_r") for a, b in keys), closure=closure)

    def keys(self) -> list[Column]:
        return [F.col(a) == F.col(b) for a, b in self.on]

    def meets(self) -> Column:
        return intersects((F.col("ts_l"), F.col("te_l")), (F.col("ts_r"), F.col("te_r")), self.closure)

    def condition(self, *more: Column) -> Column:
        out = self.meets()
        for c in (*self.keys(), *more):
            out = c & out
        return out

    def result(self, joined: DataFrame) -> DataFrame:
        """Both rows and the interval they share."""
        ts, te = overlap_interval((F.col("ts_l"), F.col("te_l")), (F.col("ts_r"), F.col("te_r")))
        return joined.select(*self.left.columns, *self.right.columns, ts.alias("ts"), te.alias("te"))
