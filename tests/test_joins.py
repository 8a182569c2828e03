"""All strategies give the same multiset as the naive predicate, on the worked example, on the tables and on random spans."""

from __future__ import annotations

import itertools
import random
from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from timeplane.domain import CLOSED, HALF_OPEN, TimeDomain
from timeplane.functions.predicates import RELATIONS, allen_relation
from timeplane.grid import Grid
from timeplane.joins import baselines
from timeplane.joins.cell_pair import cell_pair_join
from timeplane.joins.common import Pair
from timeplane.joins.dyadic import dyadic_join
from timeplane.joins.slab_split import slab_split_join
from timeplane.plans.planner import choose, self_time_join, time_join
from timeplane.relation import TemporalRelation
from timeplane.sources import tables

STRATEGIES = ["cell_pair", "slab_split", "dyadic", "broadcast_loop", "sort_merge", "static", "carry", "auto"]


def brute(left, right, closure):
    meet = (lambda a, b: a[1] <= b[2] and a[2] >= b[1]) if closure == CLOSED else (lambda a, b: a[1] < b[2] and a[2] > b[1])
    return Counter((a[0], b[0], max(a[1], b[1]), min(a[2], b[2])) for a in left for b in right if meet(a, b))


def rows(seed, n, limit, longest):
    r = random.Random(seed)
    out = []
    for i in range(n):
        a = r.randrange(limit)
        out.append((i, a, min(limit, a + r.choice([0, 1, r.randrange(longest)]))))
    return out


@pytest.mark.parametrize("closure", [CLOSED, HALF_OPEN])
@pytest.mark.parametrize("strategy", STRATEGIES)
def test_strategies_agree_with_brute_force(spark, strategy, closure):
    left, right = rows(1, 60, 64, 40), rows(2, 50, 64, 9)
    if closure == HALF_OPEN:  # instants have no place in half-open time
        left, right = ([x for x in d if x[2] > x[1]] for d in (left, right))
    make = lambda d: TemporalRelation(spark.createDataFrame(d, "tid long, ts long, te long"), TimeDomain("0", "tick", closure=closure), tid=("tid",))
    got = time_join(make(left), make(right), strategy=strategy, interval=4, ranges=5).select("tid_l", "tid_r", "ts", "te")
    assert Counter(map(tuple, got.collect())) == brute(left, right, closure)


def test_visitor(spark):
    v = tables.visitor(spark)
    assert time_join(v, v, interval=4, strategy="cell_pair").count() == 116
    assert time_join(v, v, interval=4, strategy="slab_split", closure=HALF_OPEN).count() == 102
    assert {r.tid for r in v.select_region(4, 8).collect()} == {"t2", "t3", "t5", "t6", "t7", "t8", "t9", "t10", "t11"}
    cells = {r.tid: r.cell for r in v.with_cells(Grid(4, 14)).collect()}
    assert [cells[f"t{i}"] for i in range(1, 15)] == [1, 3, 3, 1, 6, 5, 9, 5, 5, 4, 8, 8, 8, 7]
    pid = replace(v, surrogate=("pid",))
    assert {r.tid for r in pid.first_normal_form_violations(CLOSED).collect()} == {"t8", "t10"}
    assert pid.first_normal_form_violations(HALF_OPEN).count() == 0
    assert self_time_join(v, strategy="slab_split", interval=4).count() == (116 - 14) // 2


def test_golden_counts(spark, sf):
    c, s, o = tables.cust_state(spark, sf), tables.ship_span(spark, sf), tables.order_life(spark, sf)
    assert time_join(c, s, strategy="slab_split", interval=100).count() == 915_670
    assert time_join(c, s, strategy="dyadic", interval=50, closure=HALF_OPEN).count() == 908_920
    assert time_join(c, o, on=["o_custkey"], strategy="slab_split", interval=100).count() == 11_973
    d = tables.corpus_span(spark, sf)
    assert time_join(d, d, strategy="slab_split", interval=5000).count() == 598


def test_salting_and_unequal_cells(spark):
    left, right = rows(3, 80, 50, 30), rows(4, 70, 50, 5)
    pair = Pair.of(*[spark.createDataFrame(d, "tid long, ts long, te long") for d in (left, right)])
    want = brute(left, right, CLOSED)
    for got in (slab_split_join(pair, Grid(25, 50), block_rows=7), cell_pair_join(pair, Grid(3, 50), Grid(7, 50)), cell_pair_join(pair, Grid(3, 50), Grid(7, 50), via="region"), baselines.static_partition_join(pair, 6, by="end"), baselines.nested_loop_join(pair, "cartesian")):
        assert Counter(map(tuple, got.select("tid_l", "tid_r", "ts", "te").collect())) == want


def test_outer_forms(spark):
    left, right = rows(5, 30, 200, 10), rows(6, 30, 200, 10)
    make = lambda d: TemporalRelation(spark.createDataFrame(d, "tid long, ts long, te long"), TimeDomain("0", "tick"), tid=("tid",))
    inner = brute(left, right, CLOSED)
    hit_l, hit_r = {k[0] for k in inner}, {k[1] for k in inner}
    join = lambda how: time_join(make(left), make(right), how=how, strategy="slab_split", interval=16)
    assert {r.tid_l for r in join("semi").collect()} == hit_l
    assert {r.tid_l for r in join("anti").collect()} == {x[0] for x in left} - hit_l
    assert join("left").count() == len(inner) + 30 - len(hit_l)
    assert join("right").count() == len(inner) + 30 - len(hit_r)
    assert join("full").count() == len(inner) + 60 - len(hit_l) - len(hit_r)


def test_empty_inputs(spark):
    none = TemporalRelation(spark.createDataFrame([], "tid long, ts long, te long"), TimeDomain("0", "tick"), tid=("tid",))
    some = TemporalRelation(spark.createDataFrame([(1, 0, 5)], "tid long, ts long, te long"), TimeDomain("0", "tick"), tid=("tid",))
    for strategy in ("cell_pair", "slab_split", "dyadic", "broadcast_loop", "sort_merge", "carry", "auto"):
        assert time_join(none, some, strategy=strategy).count() == 0


def test_growing_now_only_changes_open_rows(spark):
    v = tables.visitor(spark)
    cells = lambda now: {r.tid: (r.strip, r.col) for r in v.as_of(now).with_cells(Grid(4, now)).collect()}
    a, b = cells(14), cells(40)
    assert {t for t in a if a[t] != b[t]} == {"t7", "t11", "t12", "t13", "t14"}


def test_thirteen_relations(spark):
    spans = [(a, b) for a in range(5) for b in range(a + 1, 5)]
    both = spark.createDataFrame([(*x, *y) for x, y in itertools.product(spans, spans)], "a long, b long, c long, d long")
    found = both.select("*", allen_relation((F.col("a"), F.col("b")), (F.col("c"), F.col("d"))).alias("r")).collect()
    assert {r.r for r in found} == set(RELATIONS)
    meets = {(x, y): r for x, y, r in (((r.a, r.b), (r.c, r.d), r.r) for r in found)}
    other = dict(before="after", meets="met_by", overlaps="overlapped_by", starts="started_by", during="contains", finishes="finished_by", equals="equals")
    for (x, y), r in meets.items():
        if r in other:
            assert meets[y, x] == other[r]


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf):
    c, s = tables.cust_state(spark, sf), tables.ship_span(spark, sf)
    for strategy in ("slab_split", "dyadic"):
        text = plan(time_join(c, s, strategy=strategy, interval=100))
        assert "NestedLoop" not in text and "Cartesian" not in text and "Python" not in text
    assert "GreaterThanOrEqual" in plan(spark.read.parquet(f"{sf}/events.parquet").filter("event_id >= 5"))
    assert choose(c, s, Grid(100, 4000)).strategy == "broadcast_loop"
    with pytest.raises(ValueError):
        time_join(c, s, strategy="magic")
