"""The triangular grid over the plane: diagonal strips by end, columns by start, one integer id a cell."""

from __future__ import annotations

from dataclasses import dataclass
from math import isqrt

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from timeplane.domain import CLOSED, check_closure


@dataclass(frozen=True)
class Grid:
    """Cells of ``t`` ticks up to ``now``.

    A closed interval's strip is end div t + 1, so that touching intervals always lie in joinable cells, instants
    included; a half-open one's is end / t rounded up.
    """

    t: int
    now: int
    closure: str = CLOSED

    def __post_init__(self):
        check_closure(self.closure)
        if self.t < 1 or self.now < 0:
            raise ValueError("t is at least 1 and now at least 0")

    @property
    def n(self) -> int:
        """Number of strips."""
        return self.strip_of(self.now)

    @property
    def cell_count(self) -> int:
        return self.n * (self.n + 1) // 2

    def strip_of(self, te: int) -> int:
        return te // self.t + 1 if self.closure == CLOSED else -(-te // self.t)

    def column_of(self, ts: int) -> int:
        return ts // self.t

    def strip(self, te: Column) -> Column:
        return _div(te, self.t) + 1 if self.closure == CLOSED else _div(te + (self.t - 1), self.t)

    def column(self, ts: Column) -> Column:
        return _div(ts, self.t)

    def with_cells(self, rel: DataFrame, ts: str = "ts", te: str = "te", suffix: str = "") -> DataFrame:
        rel = rel.withColumn(f"strip{suffix}", self.strip(F.col(te))).withColumn(f"col{suffix}", self.column(F.col(ts)))
        return rel.withColumn(f"cell{suffix}", cell_id(F.col(f"strip{suffix}"), F.col(f"col{suffix}")))

    def cells(self) -> list[tuple[int, int]]:
        return [(strip, col) for strip in range(1, self.n + 1) for col in range(strip)]

    def now_cells(self) -> list[int]:
        """Ids of the cells on the line of ``now``."""
        return sorted(cell_number(self.n, col) for col in range(self.n))

    def match_cells(self, k: int) -> list[int]:
        """Ids of all cells that may hold a partner of a row in cell k."""
        own = cell_coords(k)
        return sorted(cell_number(*other) for other in self.cells() if joinable(own, other))


def _div(x: Column, t: int) -> Column:
    """Whole quotient; ticks are never negative."""
    return F.call_function("div", x.cast("long"), F.lit(t).cast("long"))


def cell_id(strip: Column, col: Column) -> Column:
    return _div(strip * (strip + 1), 2) - col


def cell_number(strip: int, col: int) -> int:
    return strip * (strip + 1) // 2 - col


def cell_coords(k: int) -> tuple[int, int]:
    """(strip, column) of a cell id, exact for ids of any size."""
    strip = (isqrt(8 * k + 1) - 1) // 2
    if strip * (strip + 1) // 2 < k:
        strip += 1
    return strip, strip * (strip + 1) // 2 - k


def cell_coords_columns(k: Column) -> tuple[Column, Column]:
    """The same on columns: a float estimate, put right by one step either way."""
    guess = F.ceil((F.sqrt(8 * k.cast("double") + 1) - 1) / 2).cast("long")
    strip = F.when(_div(guess * (guess + 1), 2) < k, guess + 1).when(_div((guess - 1) * guess, 2) >= k, guess - 1).otherwise(guess)
    return strip, _div(strip * (strip + 1), 2) - k


def joinable(a: tuple[int, int], b: tuple[int, int]) -> bool:
    """Whether cells (strip, column) of one grid may hold intersecting rows."""
    return b[0] > a[1] and a[0] > b[1]


def joinable_columns(a: tuple[Column, Column], b: tuple[Column, Column]) -> Column:
    return (b[0] > a[1]) & (a[0] > b[1])


def joinable_unequal(a: tuple, t1: int, b: tuple, t2: int):
    """The same for grids of different cell length; works on ints and on columns."""
    return (b[0] * t2 > a[1] * t1) & (a[0] * t1 > b[1] * t2)


def cover_region(cell: tuple[int, int], t1: int, t2: int) -> tuple[int, int, int, int]:
    """Bounds, in cells of t2, of the smallest region around a cell of t1: column from, column to, end from, end to."""
    strip, col = cell
    return col * t1 // t2, -(-(col + 1) * t1 // t2), (strip - 1) * t1 // t2, -(-strip * t1 // t2)


def joinable_by_region(a: tuple[int, int], t1: int, b: tuple[int, int], t2: int) -> bool:
    """The cell of t1 is replaced by the region that covers it in the other grid."""
    first, _, _, end = cover_region(a, t1, t2)
    return b[0] > first and end > b[1]
