"""Totals counted in place against all pairs written out, for each strategy that has such a form."""

from __future__ import annotations

import os
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from timeplane.domain import CLOSED, HALF_OPEN, TimeDomain
from timeplane.plans.planner import COUNTED, time_totals
from timeplane.relation import TemporalRelation


def rows(seed, n):
    """Copies, instants, open rows, null groups and keys."""
    r = random.Random(seed)
    out = []
    for _ in range(n):
        a = r.randrange(60)
        out.append((r.choice(["x", "y", None]), r.choice([1, 2, None]), a, r.choice([a, a + r.randrange(30), a + 3, None])))
    return out + out[: n // 2]


def relation(spark, data, closure):
    return TemporalRelation(spark.createDataFrame(data, "g string, k long, ts long, te long"), TimeDomain("0", "tick", 90, closure))


def brute(left, right, closure, keyed):
    pairs, shared = Counter(), Counter()
    for g, k, s, e in left:
        for h, m, u, v in right:
            e2, v2 = 90 if e is None else e, 90 if v is None else v
            if (s <= v2 and e2 >= u if closure == CLOSED else s < v2 and e2 > u) and (not keyed or (k is not None and k == m)):
                pairs[g, h] += 1
                shared[g, h] += min(e2, v2) - max(s, u)
    return {(*k, n, shared[k]) for k, n in pairs.items()}


@pytest.mark.parametrize("closure", [CLOSED, HALF_OPEN])
@pytest.mark.parametrize("strategy", COUNTED)
def test_totals_agree_with_brute_force(spark, strategy, closure):
    left, right = rows(1, 60), rows(2, 50)
    make = lambda d: relation(spark, d, closure)
    for on in ((), ("k",)):
        got = time_totals(make(left), make(right), ("g", "g"), on, strategy, interval=7, ranges=5, block_rows=4 if strategy == "slab_split" else None)
        assert set(map(tuple, got.collect())) == brute(left, right, closure, bool(on))


@pytest.mark.parametrize("strategy", COUNTED)
def test_totals_without_groups_or_rows(spark, strategy):
    some, none = relation(spark, [("x", 1, 0, 5), (None, 1, 5, 9)], CLOSED), relation(spark, [], CLOSED)
    assert time_totals(some, some, strategy=strategy, interval=7).collect() == [(4, 9)]
    assert time_totals(some, none, strategy=strategy, interval=7).collect() == [(0, None)]


def test_nested_loops_by_more_blocks_than_one(spark, monkeypatch):
    from timeplane.joins import baselines

    monkeypatch.setattr(baselines.blocks_placed, "__defaults__", (10,))
    left, right = rows(3, 40), rows(4, 70)
    got = time_totals(relation(spark, left, CLOSED), relation(spark, right, CLOSED), ("g", "g"), strategy="broadcast_loop")
    assert set(map(tuple, got.collect())) == brute(left, right, CLOSED, False)


def test_instants_of_half_open_time(spark):
    r = relation(spark, [("x", 1, 3, 3), ("x", 1, 3, 3), ("x", 1, 2, 4)], HALF_OPEN)
    assert time_totals(r, r, strategy="slab_split", interval=2).first().pairs == 5


def test_exploded_nodes_are_not_broadcast(spark, sf):
    """Spark's estimate leaves out what explode adds, so that small tables looked small enough."""
    from timeplane.plans.planner import time_join
    from timeplane.sources import tables

    joined = time_join(tables.cust_state(spark, sf), tables.cust_state(spark, sf), on=["o_custkey"], strategy="dyadic", interval=30)
    assert "BroadcastHashJoin" not in joined._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("closure", [CLOSED, HALF_OPEN])
def test_rows_that_end_before_they_begin_are_compared_one_by_one(closure):
    import numpy as np

    from timeplane.joins.totals import met

    r = random.Random(5)
    sides = [[("x", 1, r.randrange(20), r.randrange(20)) for _ in range(40)] for _ in range(2)]
    arrays = [(np.zeros(40, np.int64), np.array([x[2] for x in d]), np.array([x[3] for x in d]), np.ones(40, np.int64)) for d in sides]
    pairs, shared = met(*arrays, 1, closure == CLOSED)
    assert {("x", "x", int(pairs[0, 0]), int(shared[0, 0]))} == brute(*sides, closure, False)


def stream(spark, path, data, **options):
    """Files in the order given, one a batch; ``m`` is the moment in seconds."""
    for i, rows in enumerate(data):
        d = spark.createDataFrame(rows, "g string, ts long, te long, m double").coalesce(1)
        d.write.mode("append").parquet(str(path))
        for f in path.glob("part-*.parquet"):
            f.rename(path / f"f{i}.parquet")
        os.utime(path / f"f{i}.parquet", (i + 1, i + 1))
    d = spark.readStream.schema("g string, ts long, te long, m double").options(**options).parquet(str(path))
    return d.withColumn("moment", F.timestamp_seconds("m")).drop("m")


@pytest.mark.parametrize("closure", [CLOSED, HALF_OPEN])
def test_stream_totals_agree_with_brute_force(spark, tmp_path, closure):
    """Batches that meet rows held from earlier ones; copies, instants, ends on slab borders, null groups, rows without an end or a moment."""
    from timeplane.grid import Grid
    from timeplane.streaming.joins import slab_totals, written

    r = random.Random(7)
    sides = []
    for n in (3, 4):
        batches = []
        for i in range(n):
            starts = [r.randrange(40 * i, 40 * i + 60) for _ in range(25)]
            rows = [(r.choice(["x", "y", None]), a, r.choice([a, a + r.randrange(25), a + 10 - a % 10]), a + r.random()) for a in starts]
            batches.append(rows + rows[:9] + [("x", 5, None, 5.0), ("x", 5, 500, None)])
        sides.append(batches)
    read = [stream(spark, tmp_path / n, d, maxFilesPerTrigger=1) for n, d in zip("ab", sides, strict=True)]
    found = written(slab_totals(*read, Grid(10, 300, closure), "moment", "60 seconds", ("g", "g")), spark, "append")
    got = Counter()
    for row in found.collect():
        got[row.g_l, row.g_r] += row.pairs
    flat = [[(g, None, s, e) for d in side for g, s, e, m in d if e is not None and m is not None] for side in sides]
    assert set((*k, n) for k, n in got.items()) == {x[:3] for x in brute(*flat, closure, False)}


def test_stream_totals_drop_slabs_behind_the_watermark(spark, tmp_path):
    from timeplane.grid import Grid
    from timeplane.streaming.joins import slab_totals

    data = [[("x", a, a + 5, a + 0.5) for a in range(100 * i, 100 * i + 100)] for i in range(4)]
    read = [stream(spark, tmp_path / n, data, maxFilesPerTrigger=1) for n in "ab"]
    added = slab_totals(*read, Grid(10, 500), "moment", "20 seconds", ("g", "g"))
    q = added.writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.read.parquet(f"{tmp_path}/out").agg(F.sum("pairs")).first()[0] == sum(abs(a - b) <= 5 for a in range(400) for b in range(400))
    assert q.lastProgress["stateOperators"][0]["numRowsTotal"] <= 5  # of 41 slabs those of the last 20 seconds


def test_stream_join_of_copies_writes_no_pairs(spark, tmp_path):
    """900 million pairs of 30,000 events of one moment."""
    from timeplane.catalogue_relational import QUERIES

    one = "timestamp_ntz'2024-01-03 04:59:59.5'"
    events = spark.range(30_000).selectExpr("id as event_id", f"{one} as ts", "id as user_id", "if(id % 3 = 0, 'click', 'view') as event_type", "0d as value", "'{}' as props")
    events.write.parquet(f"{tmp_path}/events.parquet")
    got = {tuple(r) for r in QUERIES["stream_slab_join"](spark, str(tmp_path)).collect()}
    n = {"click": 10_000, "view": 20_000}
    assert got == {(a, b, n[a] * n[b]) for a in n for b in n}


def test_classes_of_a_stream_are_combined_in_parts(monkeypatch):
    import pyarrow as pa

    from timeplane.streaming import joins

    monkeypatch.setattr(joins, "COMBINED", 40)
    r = random.Random(8)
    schema = pa.schema([pa.field("g", pa.string()), *[pa.field(c, pa.int64(), c != "n") for c in ("ts", "te", "moment", "n")]])
    rows = [(r.choice(["x", None]), a := r.randrange(30), a + 2, r.randrange(99), 1) for _ in range(500)]
    batches = [pa.RecordBatch.from_pylist([dict(zip(schema.names, x, strict=True)) for x in rows[i : i + 16]], schema) for i in range(0, 500, 16)]
    got, last = Counter(), {}
    for b in joins._combine(iter(batches)):
        for x in b.to_pylist():
            got[x["g"], x["ts"], x["te"]] += x["n"]
            last[x["g"], x["ts"], x["te"]] = max(x["moment"], last.get((x["g"], x["ts"], x["te"]), 0))
    assert got == Counter(x[:3] for x in rows)
    assert last == {k: max(x[3] for x in rows if x[:3] == k) for k in got}
    assert list(joins._combine(iter([]))) == []
