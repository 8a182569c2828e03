"""Nearest neighbours by inner product: p-stable hashing with multiprobe, and exact reranking.

Vectors get one more coordinate that makes all norms equal (queries get 0 there), so the order by inner product is
the order by distance, and Gaussian projections cut into slots of equal width are a p-stable hash for it. Slots are
clipped to ``-reach .. reach``, so a table has at most (2 reach + 1) ** hashes buckets, and the table of bucket sizes
that goes to the workers is bounded whatever the data.

A query visits the buckets of a table in the order of their squared distance from the query's projections, which is
the order of estimated success over all perturbations of its own bucket, until the buckets visited hold ``visit`` of
all vectors and at least ``least``. Buckets are dealt into slots of about ``slot_rows`` vectors, large ones in parts, so a hot bucket is several
slots. A slot's task takes exact inner products of its vectors with the queries that visit them and gives each query's
best; the tables' candidates are merged, and the same vector found twice counts once. A query that found fewer than
``k`` visits everything.

Equal vectors are one candidate with its ``k + 1`` smallest ids, which no answer can exceed.

Defined results: vectors that are null, empty, zero, hold null or non-finite components or differ in length from the
most frequent length take no part, neither as query nor as candidate; ties go to the smaller id; if there are fewer
than ``k`` candidates all are returned; rows with a null id take no part; rows that repeat an id and vector count once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from timeplane.llm.workers import lean
from timeplane.plans.lineage import cut


def _projections(dim: int, tables: int, hashes: int, seed: int) -> np.ndarray:
    """Gaussian directions; those of one table are made orthogonal, as long as there is room for them."""
    drawn = np.random.default_rng(seed).standard_normal((tables, dim + 1, hashes))
    return np.linalg.qr(drawn)[0] * np.sqrt(dim + 1) if hashes <= dim + 1 else drawn


class Hashing:
    """Everything a worker needs to hash: the norm to fill up to, slot width and offsets."""

    def __init__(self, dim: int, norm: float, spread: float, tables: int, hashes: int, width: float, reach: int, seed: int):
        self.args = (dim, tables, hashes, seed)
        self.norm, self.reach = norm, reach
        self.width = width * spread
        self.offsets = np.random.default_rng(seed + 1).random((tables, hashes)) * self.width
        self.base = 2 * reach + 1

    def project(self, x: np.ndarray, query: bool) -> np.ndarray:
        """(tables, rows, hashes)"""
        more = np.zeros(len(x)) if query else np.sqrt(np.maximum(self.norm**2 - (x * x).sum(axis=1), 0))
        full = np.concatenate([x, more[:, None]], axis=1)
        return np.stack([full @ a + b for a, b in zip(_projections(*self.args), self.offsets, strict=True)])

    def buckets(self, x: np.ndarray) -> np.ndarray:
        """(tables, rows) bucket numbers"""
        cell = np.clip(np.floor(self.project(x, False) / self.width), -self.reach, self.reach).astype(np.int64) + self.reach
        return cell @ (self.base ** np.arange(cell.shape[2]))

    def distances(self, projected: np.ndarray, buckets: np.ndarray) -> np.ndarray:
        """Squared distance of each query's projections (rows, hashes) from each bucket's cell."""
        cell = (buckets[:, None] // self.base ** np.arange(projected.shape[1])) % self.base - self.reach
        low = np.where(cell <= -self.reach, -np.inf, cell * self.width)
        high = np.where(cell >= self.reach, np.inf, (cell + 1) * self.width)
        out = np.zeros((len(projected), len(buckets)))
        for i in range(projected.shape[1]):
            x = projected[:, i : i + 1]
            out += np.maximum(np.maximum(low[:, i] - x, x - high[:, i]), 0) ** 2
        return out


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(len(column), -1)


def _hash_points(hashing: Hashing):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            found = hashing.buckets(_matrix(batch.column(1)))
            for t in range(len(found)):
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(batch.num_rows, t), pa.int32()), pa.array(found[t], pa.int64())], ["vid", "t", "bucket"])

    return run


def _route_queries(hashing: Hashing, shipped, visit: float, least: int):
    """Query rows -> one row for each slot to visit, with the squared distance up to which its buckets are visited."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 128):
                part = batch.slice(lo, 128)
                projected = hashing.project(_matrix(part.column(1)), True)
                for t, (buckets, sizes, pair_bucket, pair_slot) in enumerate(shipped.value):
                    far = hashing.distances(projected[t], buckets)
                    order = np.argsort(far, axis=1, kind="stable")
                    upto = np.cumsum(sizes[order], axis=1)
                    last = (upto < max(visit * sizes.sum(), least)).sum(axis=1).clip(max=len(buckets) - 1)
                    up_to = np.take_along_axis(far, np.take_along_axis(order, last[:, None], axis=1), axis=1)
                    head = np.flatnonzero(np.diff(pair_slot, prepend=-1))
                    query, slot = np.nonzero(np.minimum.reduceat(far[:, pair_bucket], head, axis=1) <= up_to)
                    take = pa.array(query)
                    cols = [part.column(0).take(take), part.column(1).take(take), pa.array(pair_slot[head][slot], pa.int64()), pa.array(np.full(len(query), t), pa.int32()), pa.array(up_to[query, 0], pa.float64())]
                    yield pa.RecordBatch.from_arrays(cols, ["query_id", "v", "slot", "t", "up_to"])

    return run


def _slot_best(hashing: Hashing, k: int):
    """All vectors of a slot against the queries that visit it; a query sees the buckets within its distance."""

    @lean
    def run(key: tuple, points: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        names = ["query_id", "vid", "score", "first"]
        if not len(points) or not len(queries):
            return pd.DataFrame({n: [] for n in names})
        x = np.stack(points["v"].to_numpy()).astype(np.float64)
        numbers, inverse = np.unique(points["bucket"].to_numpy(), return_inverse=True)
        vid, first = points["vid"].to_numpy(), points["first"].to_numpy()
        t = int(queries["t"].iloc[0])
        out: list[list[np.ndarray]] = [[], [], [], []]
        for lo in range(0, len(queries), 64):
            part = queries.iloc[lo : lo + 64]
            q = np.stack(part["v"].to_numpy()).astype(np.float64)
            near = hashing.distances(hashing.project(q, True)[t], numbers) <= part["up_to"].to_numpy()[:, None]
            scores = np.where(near[:, inverse], q @ x.T, -np.inf)
            keep = min(k + 1, len(x))
            bar = np.partition(scores, len(x) - keep, axis=1)[:, len(x) - keep]
            row, at = np.nonzero((scores >= bar[:, None]) & (scores > -np.inf))
            for col, values in zip(out, (part["query_id"].to_numpy()[row], vid[at], scores[row, at], first[at]), strict=True):
                col.append(values)
        return pd.DataFrame(dict(zip(names, map(np.concatenate, out), strict=True)))

    return run


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    v = F.col(vec_col)
    fine = v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = vectors.filter(F.col(id_col).isNotNull() & F.coalesce(fine, F.lit(False))).select(F.col(id_col).cast("long").alias("id"), v.cast("array<double>").alias("v"))
    length = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).select("n")
    return rows.join(F.broadcast(length), F.size("v") == F.col("n"), "left_semi")


def search(vectors: DataFrame, k: int = 20, every: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", tables: int = 3, hashes: int = 9, width: float = 2.5, reach: int = 1, visit: float = 0.25, least: int = 400, slot_rows: int = 16_384, seed: int = 7) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of each row whose id is divisible by ``every``."""
    spark = vectors.sparkSession
    rows = usable(vectors, id_col, vec_col).withColumn("vid", F.xxhash64("v"))
    near = Window.partitionBy("vid").orderBy("id")
    kept = rows.dropDuplicates(["id", "vid"]).withColumn("n", F.row_number().over(near)).filter(F.col("n") <= k + 1)
    points = kept.groupBy("vid").agg(F.array_sort(F.collect_list("id")).alias("ids"), F.min_by("v", "id").alias("v")).transform(cut)
    facts = points.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("v")).alias("dim"), F.max(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)).alias("top"), F.avg(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)).alias("mean")).first()
    out = "query_id long, rank int, vec_id long, score double"
    if not facts["n"]:
        return spark.createDataFrame([], out)
    norm, dim = float(np.sqrt(facts["top"])) * (1 + 1e-12), facts["dim"]
    hashing = Hashing(dim, norm, float(np.sqrt(facts["mean"] / dim)), tables, hashes, width, reach, seed)
    hashed = points.select("vid", "v").mapInArrow(_hash_points(hashing), "vid long, t int, bucket long").transform(cut)
    counted = hashed.groupBy("t", "bucket").count().orderBy("t", "bucket").collect()  # at most tables * base ** hashes rows

    directory, shipped_tables, next_slot = [], [], 0
    for t in range(tables):
        own = [(r["bucket"], r["count"]) for r in counted if r["t"] == t]
        pair_bucket, pair_slot, room = [], [], slot_rows
        for i, (bucket, count) in enumerate(own):
            parts = -(-count // slot_rows)
            if parts > 1 or room < count:
                next_slot, room = next_slot + 1, slot_rows
            directory.append((t, bucket, next_slot, parts))
            pair_bucket += [i] * parts
            pair_slot += range(next_slot, next_slot + parts)
            next_slot, room = next_slot + parts - 1, 0 if parts > 1 else room - count
        shipped_tables.append((np.array([b for b, _ in own]), np.array([c for _, c in own]), np.array(pair_bucket), np.array(pair_slot)))
        next_slot += 1
    shipped = spark.sparkContext.broadcast(shipped_tables)
    where = spark.createDataFrame(directory, "t int, bucket long, slot long, parts int")
    placed = hashed.join(F.broadcast(where), ["t", "bucket"]).withColumn("slot", F.col("slot") + F.pmod(F.xxhash64("vid", F.lit(3)), F.col("parts")))
    placed = placed.select("vid", "bucket", "slot").join(points.select("vid", "v", F.get("ids", F.lit(0)).alias("first")), "vid").select("slot", "bucket", "vid", "v", "first")

    queries = rows.filter(F.col("id") % every == 0).select(F.col("id").alias("query_id"), "v").dropDuplicates(["query_id"])
    spread = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def answer(asked: DataFrame, share: float) -> DataFrame:
        # By an expression of its own: the rows already lie by query_id, so that column alone would leave them where they are.
        routed = asked.repartition(4 * spread, F.xxhash64("query_id", F.lit(5))).mapInArrow(_route_queries(hashing, shipped, share, least), "query_id long, v array<double>, slot long, t int, up_to double")
        found = placed.groupBy("slot").cogroup(routed.groupBy("slot")).applyInPandas(_slot_best(hashing, k), "query_id long, vid long, score double, first long")
        by_vector = Window.partitionBy("query_id").orderBy(F.desc("score"), "first")
        # Ranks k + 1 vectors: one of them may be the query's own.
        best = found.dropDuplicates(["query_id", "vid"]).withColumn("n", F.row_number().over(by_vector)).filter(F.col("n") <= k + 1)
        each = best.join(points.select("vid", "ids"), "vid").select("query_id", "score", F.explode("ids").alias("vec_id")).filter("vec_id <> query_id")
        order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        return each.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

    first = answer(queries, visit).transform(cut)
    full = first.groupBy("query_id").count().filter(F.col("count") >= k).select("query_id")
    short = queries.join(full, "query_id", "left_anti").transform(cut)
    if short.isEmpty():
        return first
    return first.join(full, "query_id", "left_semi").unionByName(answer(short, 2.0))
