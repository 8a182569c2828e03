"""A relation whose rows are valid over an interval."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from timeplane.domain import CLOSED, TICKS, TimeDomain, check_closure
from timeplane.functions.predicates import region
from timeplane.grid import Grid


@dataclass(frozen=True)
class TemporalRelation:
    """Columns ``ts`` and ``te`` are long ticks; a null ``te`` means the row is still valid at ``domain.now``."""

    df: DataFrame
    domain: TimeDomain = TICKS
    tid: tuple[str, ...] = ()
    surrogate: tuple[str, ...] = ()
    allow_instants: bool = True
    facts: dict = field(default_factory=dict, compare=False)

    def validate(self) -> TemporalRelation:
        """Looks at the plan only."""
        kinds = {f.name: f.dataType for f in self.df.schema.fields}
        for name in ("ts", "te"):
            if not isinstance(kinds.get(name), T.LongType):
                raise TypeError(f"{name} has to be a long column, found {kinds.get(name)}")
        missing = [c for c in (*self.tid, *self.surrogate) if c not in kinds]
        if missing:
            raise ValueError(f"no columns {missing}")
        return self

    def resolved(self) -> DataFrame:
        """The rows with open intervals closed at now."""
        if self.domain.now is None:
            return self.df
        return self.df.withColumn("te", F.coalesce("te", F.lit(self.domain.now).cast("long")))

    def as_of(self, now: int) -> TemporalRelation:
        return replace(self, domain=self.domain.at(now))

    def select_region(self, a: int, b: int, closure: str | None = None) -> DataFrame:
        """Rows that intersect [a, b]. The bounds stay on the raw columns, so they reach the scan."""
        te_open = F.col("te").isNull() & F.lit(self.domain.now is not None and self.domain.now >= a)
        hit = region(F.col("ts"), F.col("te"), a, b, closure or self.domain.closure)
        start = F.col("ts") <= b if (closure or self.domain.closure) == CLOSED else F.col("ts") < b
        return self.df.filter(start & (hit | te_open))

    def with_cells(self, grid: Grid) -> DataFrame:
        return grid.with_cells(self.resolved())

    def now_rows(self) -> DataFrame:
        return self.df.filter(F.col("te").isNull())

    def first_normal_form_violations(self, closure: str | None = None) -> DataFrame:
        """Rows that intersect an earlier row of the same surrogate. A running maximum of ends also finds nested rows."""
        closure = check_closure(closure or self.domain.closure)
        before = Window.partitionBy(*self.surrogate).orderBy("ts", "te", *self.tid).rowsBetween(Window.unboundedPreceding, -1)
        rows = self.resolved().withColumn("reached", F.max("te").over(before))
        late = F.col("reached") >= F.col("ts") if closure == CLOSED else F.col("reached") > F.col("ts")
        return rows.filter(late).drop("reached")
