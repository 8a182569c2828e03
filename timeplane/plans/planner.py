"""One entry point for all joins over time, and the choice of strategy."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.grid import Grid
from timeplane.joins import baselines
from timeplane.joins.cell_pair import cell_pair_join
from timeplane.joins.common import Pair
from timeplane.joins.dyadic import dyadic_join, levels
from timeplane.joins.outer import joined
from timeplane.joins.slab_split import slab_split_join, slabs_placed
from timeplane.joins.sort_merge import reached, sort_merge_join, start_bounds
from timeplane.joins.totals import Meeting, classes, totals
from timeplane.relation import TemporalRelation
from timeplane.stats import Profile, cell_histogram, measured

#: Pairs up to which comparing all of them is cheaper than any shuffle.
NESTED_LOOP_PAIRS = 2_000_000_000
STRATEGIES = ("auto", "cell_pair", "slab_split", "dyadic", "broadcast_loop", "sort_merge", "static", "carry")


@dataclass(frozen=True)
class Choice:
    strategy: str
    interval: int
    why: str
    block_rows: int | None = None


def line_end(*relations: TemporalRelation) -> int:
    """Largest tick of the inputs: ``now`` where it is set, else one aggregate over the ends."""
    found = [r.domain.now for r in relations if r.domain.now is not None]
    if len(found) == len(relations):
        return max(found)
    return max([*found, *[r.resolved().agg(F.coalesce(F.max("te"), F.lit(0))).first()[0] for r in relations]])


def choose(left: TemporalRelation, right: TemporalRelation, grid: Grid, block_rows: int = 1_000_000, profiles: tuple[Profile, Profile] | None = None) -> Choice:
    """From two histograms of at most the grid's cells; rows are not looked at again."""
    pl, pr = profiles or (Profile.of(cell_histogram(r.resolved(), grid), grid.closure) for r in (left, right))
    sizes = pl.rows * baselines.row_width(left.df), pr.rows * baselines.row_width(right.df)
    if min(sizes) <= baselines.BROADCAST_BYTES and pl.rows * pr.rows <= NESTED_LOOP_PAIRS:
        return Choice("broadcast_loop", grid.t, f"{pl.rows} x {pr.rows} pairs and a side of {min(sizes)} bytes")
    steps = max(pl.steps / max(pl.rows, 1), pr.steps / max(pr.rows, 1))
    blocks = block_rows if max(pl.busiest, pr.busiest) > block_rows else None
    if steps > 2 * levels(grid):
        return Choice("dyadic", grid.t, f"rows cover {steps:.1f} slabs beyond the first on average")
    return Choice("slab_split", grid.t, f"rows cover {steps:.1f} slabs beyond the first on average", blocks)


def default_interval(now: int) -> int:
    return max(1, now // 100)


def best_interval(left: TemporalRelation, right: TemporalRelation, now: int, closure: str, finest: int = 4096) -> tuple[int, tuple[Profile, Profile]]:
    """The cell length of least estimated cost and both sides' profiles at it, from one scan of either side; the line is
    cut in ``finest`` cells at most."""
    best, _, profiles = measured(left.resolved().select("ts", "te"), right.resolved().select("ts", "te"), max(1, -(-now // finest)), now, closure)
    return best, profiles


def time_join(left: TemporalRelation, right: TemporalRelation, on: Sequence[str | tuple[str, str]] = (), how: str = "inner", strategy: str = "auto", interval: int | None = None, interval_right: int | None = None, closure: str | None = None, ranges: int = 8) -> DataFrame:
    """Pairs of rows that are valid at one time: all columns with suffix _l or _r, and the shared interval ts, te.

    With strategy ``auto`` a cell length that is not given follows from histograms of both sides; other strategies take a
    hundredth of the line.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {STRATEGIES}")
    closure = closure or left.domain.closure
    now = line_end(left, right)
    profiles = None
    if interval is None and strategy == "auto":
        interval, profiles = best_interval(left, right, now, closure)
    grid = Grid(interval or default_interval(now), now, closure)
    pair = Pair.of(left.resolved(), right.resolved(), on, closure)
    block_rows = None
    if strategy == "auto":
        choice = choose(left, right, grid, profiles=profiles)
        strategy, block_rows = choice.strategy, choice.block_rows
    inner = {
        "cell_pair": lambda p: cell_pair_join(p, grid, Grid(interval_right, now, closure) if interval_right else None),
        "slab_split": lambda p: slab_split_join(p, grid, block_rows),
        "dyadic": lambda p: dyadic_join(p, grid),
        "broadcast_loop": baselines.nested_loop_join,
        "sort_merge": lambda p: sort_merge_join(p, ranges),
        "static": lambda p: baselines.static_partition_join(p, ranges),
        "carry": lambda p: baselines.carry_partition_join(p, ranges),
    }[strategy]
    return joined(pair, inner, how, left.tid, right.tid)


#: Strategies that can count what meets in a place without writing pairs.
COUNTED = ("slab_split", "broadcast_loop", "sort_merge", "static", "carry")


def meetings(pair: Pair, grid: Grid, strategy: str, ranges: int = 8, by: str = "start", block_rows: int | None = None) -> list[Meeting]:
    """Where a strategy lets the rows of two sides meet, each pair in one place."""
    if strategy == "slab_split":
        return [Meeting(l, r, tuple(equal)) for l, r, equal in slabs_placed(pair, grid, block_rows)]
    if strategy == "broadcast_loop":
        return [Meeting(*baselines.blocks_placed(pair), (("i_l", "i_r"), ("j_l", "j_r")))]
    if strategy == "static":
        return [Meeting(*baselines.static_placed(pair, ranges, by), (("part_l", "part_r"),))]
    if strategy == "carry":
        l, r = baselines.carry_placed(pair, ranges)
        return [Meeting(l.withColumn("held_l", F.col("last_l") > F.col("part_l")), r.withColumn("held_r", F.col("last_r") > F.col("part_r")), (("part_l", "part_r"),), ("held_l", "held_r"))]
    if strategy == "sort_merge":
        bounds = start_bounds(pair, ranges)
        l, r = (reached(d, s, bounds).withColumn("held", ~F.col("_fresh")) for d, s in ((pair.left, "l"), (pair.right, "r")))
        return [Meeting(l, r, (("_part", "_part"),), ("held", "held"))]
    raise ValueError(f"totals are counted by one of {COUNTED}")


def time_totals(left: TemporalRelation, right: TemporalRelation, by: tuple[str | None, str | None] = (None, None), on: Sequence[str | tuple[str, str]] = (), strategy: str = "slab_split", interval: int | None = None, closure: str | None = None, ranges: int = 8, split_by: str = "start", block_rows: int | None = None, sums: tuple[str, str] = ("pairs", "shared")) -> DataFrame:
    """How many pairs of rows are valid at one time, and how long together, by a column of either side (``name_l``,
    ``name_r``): what ``time_join`` with the same strategy gives, grouped, without writing pairs."""
    closure = closure or left.domain.closure
    now = line_end(left, right)
    pair = classes(Pair.of(left.resolved(), right.resolved(), on, closure), by)
    found = meetings(pair, Grid(interval or default_interval(now), now, closure), strategy, ranges, split_by, block_rows)
    return totals(pair, found, tuple(f"{c}_{s}" if c else None for c, s in zip(by, "lr", strict=True)), sums)


def self_time_join(rel: TemporalRelation, unordered: bool = True, **settings) -> DataFrame:
    """Pairs of rows of one relation; unordered keeps each pair of different rows once."""
    pairs = time_join(rel, rel, **settings)
    if not unordered:
        return pairs
    smaller = F.struct(*[f"{c}_l" for c in rel.tid]) < F.struct(*[f"{c}_r" for c in rel.tid])
    return pairs.filter(smaller)
