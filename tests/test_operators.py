from __future__ import annotations

import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from timeplane import cost, sqlapi
from timeplane.domain import CLOSED, HALF_OPEN
from timeplane.grid import Grid
from timeplane.joins import baselines, clustered
from timeplane.operators import temporal
from timeplane.sources import datagen, index, layout, tables
from timeplane.stats import cell_histogram, choose_interval, fold_histogram, pair_bounds
from timeplane.streaming import joins as streams


def spans(spark, n=80, seed=1):
    r = random.Random(seed)
    data = [(i, i % 5, a := r.randrange(100), a + r.randrange(1, 20)) for i in range(n)]
    return data, spark.createDataFrame(data, "tid long, k long, ts long, te long")


def test_coverage_and_counts(spark):
    data, df = spans(spark)
    for closure in (CLOSED, HALF_OPEN):
        depth = {r.tick: r.depth for r in temporal.coverage_depth(df, closure, slab=8).collect()}
        for t, d in depth.items():
            assert d == sum(a <= t and (t <= b if closure == CLOSED else t < b) for _, _, a, b in data)
        other, right = spans(spark, 60, 2)
        want = sum((a <= d and b >= c) if closure == CLOSED else (a < d and b > c) for _, _, a, b in data for _, _, c, d in other)
        assert temporal.overlap_count(df, right, closure, slab=8).first()[0] == want


def test_coalesce_and_slice(spark):
    data, df = spans(spark)
    for closure in (CLOSED, HALF_OPEN):
        got = sorted((r.k, r.ts, r.te, r.n) for r in temporal.coalesce_spans(df, ["k"], closure).collect())
        want = []
        for k in range(5):
            for a, b in sorted((a, b) for _, kk, a, b in data if kk == k):
                if want and want[-1][0] == k and (a <= want[-1][2] if closure == CLOSED else a < want[-1][2]):
                    want[-1][2] = max(want[-1][2], b)
                    want[-1][3] += 1
                else:
                    want.append([k, a, b, 1])
        assert got == sorted(map(tuple, want))
    assert temporal.time_slice(df, 50).count() == sum(a <= 50 <= b for _, _, a, b in data)


def test_histograms_fold_and_bound(spark, sf):
    c, s = tables.cust_state(spark, sf).resolved(), tables.ship_span(spark, sf).resolved()
    for closure in (CLOSED, HALF_OPEN):
        fine, coarse = cell_histogram(c, Grid(30, 4000, closure)), cell_histogram(c, Grid(90, 4000, closure))
        assert {(r.strip, r.col, r.rows) for r in fold_histogram(fine, 3, closure).collect()} == {(r.strip, r.col, r.rows) for r in coarse.collect()}
    low, high = pair_bounds(cell_histogram(c, Grid(30, 4000)), cell_histogram(s, Grid(30, 4000))).first()
    assert low <= 915_670 <= high
    best, found = choose_interval(c, s, 30, 4000)
    assert best in {t for t, _ in found} and len(found) > 3


def test_clustered_layout(spark, sf, tmp_path):
    c = tables.cust_state(spark, sf)
    grid, path = Grid(100, 4000), f"file://{tmp_path}/c"
    half = c.df.filter("tid % 2 = 0")
    layout.write_clustered(half, path, grid, files=6)
    layout.append_clustered(c.df.filter("tid % 2 = 1"), path, files=6)
    cols = ["tid", "ts", "te"]
    same = lambda a, b: a.select(cols).exceptAll(b.select(cols)).isEmpty() and b.select(cols).exceptAll(a.select(cols)).isEmpty()
    assert same(layout.read_clustered(spark, path), c.df)
    assert same(layout.read_clustered(spark, path, 2000, 2006), c.select_region(2000, 2006))
    group = spark.read.parquet(f"{path}/data").filter("strip_group >= 0").first().strip_group
    layout.compact(spark, path, group)
    assert same(layout.read_clustered(spark, path), c.df)
    pages = index.zone_map(spark, path, 4000)
    tree = index.build_index(pages, 3).cache()
    hit, touched = index.index_search(tree, 2000, 2006)
    want = {r.page for r in pages.filter("min_ts <= 2006 and max_te >= 2000").collect()}
    assert {r.page for r in hit.collect()} == want and touched[0] == 1
    covered = clustered.cells_of_pages(pages, grid)
    cells = grid.with_cells(c.resolved())
    lost = cells.select("strip", "col").distinct().join(covered.select("strip", "col").distinct(), ["strip", "col"], "left_anti")
    assert lost.isEmpty() and clustered.batches(pages, 500).count() == pages.count()
    s = tables.ship_span(spark, sf)
    layout.write_clustered(s.df, f"{path}s", grid, files=6)
    for outer, send in (("left", "left"), ("right", "auto"), ("left", "right")):
        assert clustered.clustered_join(spark, path, f"{path}s", 4000, outer=outer, send=send, memory_rows=300).count() == 915_670
    assert "Scan parquet" not in index.zone_map(spark, path, 4000)._jdf.queryExecution().executedPlan().toString() or f"{tmp_path}/c/pages" in str(index.zone_map(spark, path, 4000).inputFiles())
    inner = index.zone_map(spark, f"{path}s", 4000)
    pairs, sets, nodes = clustered.match_sets(pages, inner, 300, fanout=3)
    rows_l, rows_r = pages.collect(), inner.collect()
    meet = {(a.page, b.page) for a in rows_l for b in rows_r if a.min_ts <= b.max_te and a.max_te >= b.min_ts}
    found = pairs.collect()
    assert {(p.page, p.target) for p in found} == meet and len(found) == len(meet)
    batch = {p.page: p.batch for p in found}
    assert {tuple(x) for x in sets.collect()} == {(batch[a], b) for a, b in meet}
    assert all(r.nodes >= 1 for r in nodes.collect())
    ends = c.df.filter("te is null").select("tid", F.lit(3999).cast("long").alias("te"))
    layout.close_rows(ends.filter("tid % 2 = 0"), path)
    rows = layout.read_clustered(spark, path)
    assert rows.count() == 1499 and rows.filter("te = 3999").count() == ends.filter("tid % 2 = 0").count()
    layout.close_rows(ends.filter("tid % 2 = 1"), path)
    assert layout.read_clustered(spark, path).filter("te is null").isEmpty()


def test_twelve_pages_make_a_tree_of_seven_nodes(spark):
    pages = spark.createDataFrame([(f"p{i:02}", i, i + 2, i + 1, i + 4) for i in range(12)], "page string, min_ts long, max_ts long, min_te long, max_te long")
    for order in ("strip_first", "column_first"):
        tree = index.build_index(pages, 3, order)
        assert [tree.filter(F.col("level") == k).count() for k in range(4)] == [12, 4, 2, 1]


def test_carry_profile(spark):
    data, df = spans(spark)
    for r in baselines.carry_profile(df, Grid(10, 130)).collect():
        assert r.stored == sum(b // 10 == r.part for _, _, _, b in data)
        assert r.carried == sum(a // 10 <= r.part < b // 10 for _, _, a, b in data)


def test_sql_surface(spark):
    sqlapi.register(spark)
    assert sorted(r[0] for r in spark.sql("select * from match_cells(5, 4)").collect()) == [2, 3, 4, 5, 6, 8, 9, 10]
    v = tables.visitor(spark).resolved()
    v.createOrReplaceTempView("visits")
    assert sqlapi.time_join_sql(spark, "visits", "visits", interval=4, strategy="slab_split").count() == 116


def generated(spark, mean, t=1000, objects=1000):
    rel = datagen.versions(spark, objects=objects, mean_span=mean)
    h = cost.Histogram.collect(cell_histogram(rel, Grid(t, 100_000)), t)
    # Costs are those of a hundred times as many rows.
    return cost.Histogram(h.strip, h.col, h.rows * (100_000 // objects), h.t)


def test_cost_trends(spark):
    """What the published study says in words; figures that depend on its unstated tuple size are not asserted."""
    short, long = generated(spark, 1), generated(spark, 4000)
    p = cost.CostParams()
    of = lambda alg, h, mb, i=4: cost.simulate(alg, h, h, q := replace(p, memory_pages=mb * 256, index_io=i)).total(q)
    sizes = (1, 2, 4, 8, 16, 32, 64)
    for h in (short, long):
        for alg in ("NL", "P"):
            costs = [of(alg, h, mb) for mb in sizes]
            assert costs == sorted(costs, reverse=True)
    assert abs(of("NL", short, 16) - of("NL", long, 16)) < 0.02 * of("NL", short, 16)
    assert of("SM", short, 32) > of("NL", short, 32)
    for mb in sizes:
        for i in range(4):
            assert of("P", short, mb, i) < min(of("NL", short, mb), of("SM", short, mb))
    spans_ = [generated(spark, m) for m in (250, 1000, 4000, 16_000)]
    for alg in ("SM", "P"):
        costs = [of(alg, h, 16) for h in spans_]
        assert costs == sorted(costs)
    for h in spans_[:3]:
        assert of("P", h, 16) < of("NL", h, 16) < of("SM", h, 16)
    costs = [of("P", long, 16, i) for i in range(7)]
    assert costs == sorted(costs)


def test_dear_indexes_lose_once_memory_holds_a_relation():
    """Short spans: with rows of 40 bytes a million of them fit in 48 MB, and from there on one scan of either side is all
    that nested loops need, so that every index access is a loss; with larger rows the partition join stays ahead."""
    r = random.Random(1)
    cells: dict = {}
    for _ in range(100_000):
        a = r.randrange(100_000)
        cell = min(100_000, a + max(1, round(r.expovariate(1)))) // 1000 + 1, a // 1000
        cells[cell] = cells.get(cell, 0) + 10
    h = cost.Histogram.of([(s, c, n) for (s, c), n in cells.items()], 1000)

    def totals(size, mb):
        at = lambda i: cost.CostParams(tuple_bytes=size, memory_pages=mb * 256, index_io=i)
        return cost.simulate("NL", h, h, at(0)).total(at(0)), [cost.simulate("P", h, h, at(i)).total(at(i)) for i in range(7)]

    for size, mb, wins in ((40, 32, True), (40, 64, False), (64, 32, True), (64, 64, False), (128, 64, True)):
        loops, ours = totals(size, mb)
        assert ours == sorted(ours) and all((x < loops) == wins for x in ours), (size, mb)


def test_bucket_and_unequal_trends(spark):
    p = cost.CostParams()
    total = lambda r, s: cost.simulate("P", r, s, p).total(p)
    by_strips = {n: total(h, h) for n in (4, 8, 20, 40, 100) for h in [generated(spark, 4000, 100_000 // n)]}
    best = min(by_strips, key=by_strips.get)
    assert best not in (4, 100)  # an inner optimum
    s = generated(spark, 1000, 1000)
    equal, fits, misfit = (total(generated(spark, 1000, t), s) for t in (1000, 2000, 7000))
    assert equal <= fits <= misfit


def test_streams(spark, sf, tmp_path):
    e = tables.event_span(spark, sf, 10_800).df
    moments = e.withColumn("moment", F.timestamp_seconds(F.col("ts")))
    for a in range(0, 2_700_000, 900_000):  # files in the order of time; a source hands out old files first
        moments.filter((F.col("ts") >= a) & (F.col("ts") < a + 900_000)).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    grid = Grid(7200, 2_700_000)
    read = lambda: spark.readStream.schema(moments.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    joined = streams.slab_join(read(), read(), grid, "moment", "1 hour", "10800 seconds")
    q = joined.writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
    q.awaitTermination(240)
    got = spark.read.parquet(f"{tmp_path}/out").count()
    want = e.alias("a").join(e.alias("b"), F.expr("a.ts <= b.te and a.te >= b.ts")).count()
    assert got == want
    part = [spark.createDataFrame([(t, t, t + 600, m) for t, m in rows], "tid long, ts long, te long, m double").withColumn("moment", F.timestamp_seconds("m")).drop("m") for rows in ([(0, 0.2)], [(600, 600.9), (601, 601.1)])]
    for name, rows in zip("ab", part, strict=True):
        rows.coalesce(1).write.parquet(f"{tmp_path}/{name}")
    far = streams.slab_join(*[spark.readStream.schema(part[0].schema).parquet(f"{tmp_path}/{x}") for x in "ab"], Grid(300, 2000), "moment", "1 hour", "600 seconds")
    got = streams.written(far.select("tid_l", "tid_r"), spark, "append")  # both begin 600 ticks apart, and a part of a second more
    assert [tuple(r) for r in got.collect()] == [(0, 600)]
    states = streams.close_open_rows(read().select((F.col("tid") % 7).alias("user"), "event_type", "ts", "moment", "tid"), "user")
    found = streams.written(states, spark, "append")  # three batches in order of time
    rows = sorted((r.tid % 7, r.ts, r.tid) for r in e.collect())
    assert sorted((r.user, r.ts, r.te) for r in found.collect()) == sorted((a[0], a[1], b[1]) for a, b in zip(rows, rows[1:], strict=False) if a[0] == b[0])
    sink = streams.cluster_sink(read().select("tid", "event_type", "ts", "te"), f"file://{tmp_path}/clustered", Grid(86_400, 2_700_000), f"{tmp_path}/ck2")
    sink.awaitTermination(240)
    assert layout.read_clustered(spark, f"file://{tmp_path}/clustered").count() == e.count()


@pytest.mark.parametrize("n", [1, 63, 64, 65, 4097])
def test_sort_runs(n):
    runs, passes = cost.sort_runs(n, cost.CostParams(memory_pages=64))
    assert runs == max(1, -(-n // 64)) and (passes == 0) == (runs == 1)


def test_ticks_do_not_depend_on_the_session_time_zone(spark, sf):
    total = lambda: tables.event_span(spark, sf, 600).df.agg(F.sum("ts")).first()[0]
    before = total()
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        assert total() == before
    finally:
        spark.conf.set("spark.sql.session.timeZone", "UTC")
