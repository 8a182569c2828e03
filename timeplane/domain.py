"""The discrete time line: ticks are longs counted from an origin; ``now`` closes open intervals."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

CLOSED, HALF_OPEN = "closed", "half_open"


def check_closure(closure: str) -> str:
    if closure not in (CLOSED, HALF_OPEN):
        raise ValueError(f"closure is {CLOSED!r} or {HALF_OPEN!r}, not {closure!r}")
    return closure


def _days(moment: Column) -> Column:
    return F.datediff(moment.cast("timestamp_ntz").cast("date"), F.lit("1970-01-01").cast("date")).cast("long")


def _seconds(moment: Column) -> Column:
    """Whole seconds by the calendar fields, so that no session time zone has a say."""
    m = moment.cast("timestamp_ntz")
    return _days(moment) * 86_400 + F.hour(m) * 3600 + F.minute(m) * 60 + F.second(m)


@dataclass(frozen=True)
class TimeDomain:
    """Ticks of ``unit`` ('day' or 'second') since ``origin``; ``now`` is the tick at which open intervals end today."""

    origin: str = "1992-01-01"
    unit: str = "day"
    now: int | None = None
    closure: str = CLOSED

    def __post_init__(self):
        check_closure(self.closure)
        if self.unit not in ("day", "second", "tick"):
            raise ValueError(f"unknown unit {self.unit!r}")

    def to_ticks(self, moment: Column) -> Column:
        """A date or timestamp of any kind as a long tick (floor); with unit 'tick' a number as it is."""
        if self.unit == "tick":
            return moment.cast("long")
        if self.unit == "day":
            return _days(moment) - _days(F.lit(self.origin))
        return _seconds(moment) - _seconds(F.lit(self.origin))

    def at(self, now: int) -> TimeDomain:
        """The same line, grown to ``now``."""
        return replace(self, now=now)


DAYS = TimeDomain("1992-01-01", "day", 4000)
SECONDS = TimeDomain("2024-01-01", "second", 2_592_000)
TICKS = TimeDomain("0", "tick")
