"""Exact n-gram Jaccard self join by a token-group matrix, and its connected components.

1. Tasks send the sorted names of their distinct shingles; shards add up in how many documents each occurs and keep
   those of two and more documents as sorted arrays in the shared folder.
2. On a second read each document looks up its shingles. A partner shares at least 75 % of them, so a document with
   fewer shared ones has no partner. What is left carries its shared shingles, and as its prefix the rarest ones
   that any partner must share one of. Documents with equal sets are one class from here on.
3. Classes with the same smallest shingle name are similar; they form groups of at most ``group_size`` classes (more
   are split by a hash). The matrix has a row for each shingle of the union of a group's prefixes. Two groups can hold a link
   only if they share a row and their set sizes are within reach of each other.
4. The tokens of every class are stored once, by group, in the shared folder; only numbers of groups travel in pairs. A
   pair of groups that qualifies is opened in one task: a query is first held against the other group's token union, and
   only if that bound allows a link are its overlaps with the members counted.
5. Each opened pair reports a spanning forest of its links and each class's number of linked documents, so a group
   of near copies never becomes all its pairs. Components follow by star contraction.

Shingles and classes are named by 64 bits. Among n distinct shingles the chance that any two share a name is about
n * n / 2**65 (3 % for 10**9); a shared name adds one to an overlap. Classes are told by two such sums and their size, and
their id is a hash of these.

Linked documents are counted one by one, so a group of m near copies of different texts takes m * m / 2 overlaps; they
are spread over pairs of groups, and neither rows nor tokens are written for them.

Defined results: texts of any length are read whole; documents without words have no shingle and stand alone; texts with fewer words than the shingle
width are one shingle; repeated rows link like any equal texts; null ids are never the smallest; an empty table gives
no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.components import connected_components
from timeplane.llm.ngram_lm import BLOCK_SCHEMA, _blocks, _merged
from timeplane.llm.store import SharedArrays, by_shard, look_up, shard_of, sum_by_key, with_every_shard
from timeplane.llm.workers import lean, small_batches
from timeplane.plans.lineage import cut

U64 = np.uint64
SLICE = 1 << 20
HELD = 1_000_000


def _sets(data: np.ndarray, off: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Each document's distinct shingle names, ascending, and the bounds of the documents."""
    starts, ends, first = ta.words(data, off)
    names, doc = ta.shingle_names(ta.word_names(data, starts, ends, lower=True), first, width)
    order = np.argsort(names)
    order = order[np.argsort(doc[order].astype(np.uint32), kind="stable")]
    names, doc = names[order], doc[order]
    fresh = np.ones(len(names), bool)
    fresh[1:] = (names[1:] != names[:-1]) | (doc[1:] != doc[:-1])
    names, doc = names[fresh], doc[fresh]
    return names, np.searchsorted(doc, np.arange(len(off)))


def _count_shingles(shards: int, width: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts, held = [], [], 0
        for _, data, off in ta.slices(batches, limit=SLICE):
            k, c = np.unique(_sets(data, off, width)[0], return_counts=True)
            keys.append(k), counts.append(c)
            held += len(k)
            if held > HELD:
                k, c = sum_by_key(np.concatenate(keys), np.concatenate(counts))
                yield _blocks(k, c, shard_of(k, shards), shards)
                keys, counts, held = [], [], 0
        if held:
            k, c = sum_by_key(np.concatenate(keys), np.concatenate(counts))
            yield _blocks(k, c, shard_of(k, shards), shards)

    return run


def _keep_shared(files: SharedArrays):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        names, counts = _merged(blocks)
        shared = counts >= 2
        files.write(f"names-{key[0]}", names[shared])
        files.write(f"counts-{key[0]}", np.minimum(counts[shared], 0xFFFFFFFF).astype(np.uint32))
        return pd.DataFrame({"shard": [key[0]], "n": [int(shared.sum())]})

    return run


def shared_shingles(texts: DataFrame, width: int) -> tuple[SharedArrays, int]:
    spark = texts.sparkSession
    shards = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    files = SharedArrays.create(spark, "shingles")
    with_every_shard(texts.mapInArrow(_count_shingles(shards, width), BLOCK_SCHEMA), shards).groupBy("shard").applyInPandas(_keep_shared(files), "shard int, n long").agg(F.sum("n")).collect()
    return files, shards


def _documents(files: SharedArrays, shards: int, width: int, percent: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in ta.slices(batches, limit=SLICE):
            names, bounds = _sets(data, off, width)
            order = np.argsort(names, kind="stable")
            wanted = names[order]
            at = by_shard(shard_of(wanted, shards), shards)
            found = np.zeros(len(names), np.int64)
            for s in np.flatnonzero(np.diff(at)):
                part = order[at[s] : at[s + 1]]
                place = look_up(files.read(f"names-{s}", U64), names[part])
                if (place >= 0).any():
                    found[part] = np.where(place >= 0, files.read(f"counts-{s}", np.uint32)[place], 0)
            one, two = ta.mix64(names ^ U64(0x9E6C63D0876A9A47)), ta.mix64(names + U64(0xD6E8FEB86659FD93))
            rows = []
            for d, doc_id in enumerate(batch.column(0).to_pylist()):
                own = slice(bounds[d], bounds[d + 1])
                n = bounds[d + 1] - bounds[d]
                row = [doc_id, int(n), int(np.sum(one[own], dtype=U64).view(np.int64)), int(np.sum(two[own], dtype=U64).view(np.int64)), None, None, None]
                shared = found[own] > 0
                need = -(-percent * int(n) // 100)
                if n and shared.sum() >= need:
                    tokens, often = names[own][shared], found[own][shared]
                    rare = np.lexsort((tokens, often))[: n - need + 1 - int((~shared).sum())]
                    row[4:] = [tokens.tobytes(), tokens[rare].view(np.int64), int(tokens[np.argmin(ta.mix64(tokens))].view(np.int64))]
                rows.append(row)
            kinds = [pa.int64()] * 4 + [pa.binary(), pa.list_(pa.int64()), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["doc_id", "n_shingles", "k1", "k2", "tokens", "prefix", "least"])

    return run


#: Bytes that a table of which member has which token may take; beyond it overlaps are counted token by token.
DENSE_BYTES = 32 << 20


def _overlaps(part: list[np.ndarray], queries: np.ndarray, others: np.ndarray, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """Each query with the number of tokens it shares with every other; tokens are numbers below ``width``."""
    theirs = np.concatenate([part[i] for i in others])
    if 4 * width * (len(others) + 128) <= DENSE_BYTES and width * len(others) <= 64 * len(theirs):
        table = np.zeros((width, len(others)), np.float32)  # whole numbers below 2**24 are exact
        table[theirs, np.repeat(np.arange(len(others)), [len(part[i]) for i in others])] = 1
        for lo in range(0, len(queries), 128):
            some = queries[lo : lo + 128]
            mine = np.zeros((len(some), width), np.float32)
            mine[np.repeat(np.arange(len(some)), [len(part[q]) for q in some]), np.concatenate([part[q] for q in some])] = 1
            yield from zip(some.tolist(), (mine @ table).astype(np.int64), strict=True)
        return
    begins = np.cumsum([0, *[len(part[i]) for i in others[:-1]]])
    mark = np.zeros(width, np.int32)
    for q in queries.tolist():
        mark[part[q]] = 1
        yield q, np.add.reduceat(mark[theirs], begins)
        mark[part[q]] = 0


def links_within(tokens: list[np.ndarray], sizes: np.ndarray, copies: np.ndarray, side: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Queries are the members with side 0, held against those with side 1; if there is no side 1, against each other.

    Gives each member's root in the forest of links, and its number of linked documents.
    """
    m = len(tokens)
    root, degree = np.arange(m), np.zeros(m, np.int64)
    alone = not side.any()
    others = np.arange(m) if alone else np.flatnonzero(side)
    flat, local = np.unique(np.concatenate(tokens), return_inverse=True)
    ends = np.cumsum([len(t) for t in tokens])
    part = [local[e - len(t) : e] for e, t in zip(ends, tokens, strict=True)]
    union = np.bincount(np.concatenate([part[i] for i in others]), minlength=len(flat))
    # The bound: a query can't share more tokens with one member than with the union of all (others).
    bound = np.array([int((union[p] > (1 if alone else 0)).sum()) for p in part])
    queries = np.flatnonzero((side == 0) & (100 * bound >= percent * sizes))
    for q, common in _overlaps(part, queries, others, len(flat)):
        linked = others[100 * common >= percent * (sizes[q] + sizes[others] - common)]
        linked = linked[linked != q]
        if not len(linked):
            continue
        degree[q] += int(copies[linked].sum())
        if not alone:
            degree[linked] += int(copies[q])
        roots = np.unique(np.append(root[linked], root[q]))
        if len(roots) > 1:
            root[np.isin(root, roots)] = roots[0]
    return root, degree


def _write_groups(files: SharedArrays):
    """The classes of a shard's groups, group by group, each class's tokens once."""

    @lean
    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["g", "cid"])
        g, first = np.unique(rows["g"].to_numpy(), return_index=True)
        files.write(f"groups-{key[0]}", g)
        files.write(f"group_ends-{key[0]}", np.append(first[1:], len(rows)).astype(np.int64))
        for name in ("cid", "n", "copies"):
            files.write(f"{name}-{key[0]}", rows[name].to_numpy(np.int64))
        files.write(f"token_ends-{key[0]}", np.cumsum([len(t) // 8 for t in rows["tokens"]], dtype=np.int64))
        files.write(f"tokens-{key[0]}", np.frombuffer(b"".join(rows["tokens"]), U64))
        return pd.DataFrame({"shard": [key[0]], "n": [len(rows)]})

    return run


@dataclass
class Groups:
    files: SharedArrays
    shards: int

    def members(self, g: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]:
        """Class ids, set sizes, copies and tokens of a group's classes."""
        s = g % self.shards
        read = lambda name: self.files.read(f"{name}-{s}", np.int64)
        at = int(np.searchsorted(read("groups"), g))
        ends = read("group_ends")
        span = slice(int(ends[at - 1]) if at else 0, int(ends[at]))
        upto = read("token_ends")[span]
        low = int(read("token_ends")[span.start - 1]) if span.start else 0
        tokens = np.array(self.files.read(f"tokens-{s}", U64)[low : int(upto[-1])])
        return read("cid")[span], read("n")[span], read("copies")[span], np.split(tokens, (upto[:-1] - low).tolist())


def _open_pairs(groups: Groups, percent: int):
    """Rows (g1, g2), in order of g1 as far as they are: a group is held while its pairs go by."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple = (None, None)
        for batch in batches:
            for g1, g2 in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if held[0] != g1:
                    held = (g1, groups.members(g1))
                one, two = held[1], groups.members(g2) if g1 != g2 else None
                cid, n, copies = (np.concatenate([a, b]) for a, b in zip(one[:3], two[:3], strict=True)) if two else one[:3]
                side = np.zeros(len(cid), np.int64)
                side[len(one[0]) :] = 1
                root, degree = links_within(one[3] + (two[3] if two else []), n, copies, side, percent)
                hit = degree > 0
                if hit.any():
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (cid[hit], cid[root[hit]], degree[hit])], ["cid", "root", "links"])

    return run


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 75, group_size: int = 512, group_shingles: int = 1_000_000) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, n_links (documents it is linked with)."""
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    files, shards = shared_shingles(rows.select("text"), width)
    schema = "doc_id long, n_shingles long, k1 long, k2 long, tokens binary, prefix array<long>, least long"
    facts = rows.mapInArrow(_documents(files, shards, width, percent), schema).withColumn("cid", F.xxhash64("k1", "k2", "n_shingles")).transform(cut)
    every = facts.filter("n_shingles > 0").groupBy("cid").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("copies"))
    found = facts.filter("tokens is not null").groupBy("cid").agg(F.min(F.struct("doc_id", "n_shingles", "least", "prefix", "tokens")).alias("x"))
    found = found.join(every, "cid").select("cid", "copies", F.col("x.n_shingles").alias("n"), "x.least", "x.prefix", "x.tokens").transform(cut)

    crowd = found.groupBy("least").agg(F.greatest(F.ceil(F.count(F.lit(1)) / group_size), F.ceil(F.sum("n") / group_shingles)).alias("parts"))
    grouped = found.join(crowd, "least").withColumn("g", F.xxhash64("least", F.pmod(F.xxhash64(F.col("cid"), F.lit(7)), F.col("parts")))).drop("parts", "least").transform(cut)
    spans = grouped.groupBy("g").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    matrix = grouped.select("g", F.explode("prefix").alias("token")).distinct().join(spans, "g")
    mine, theirs = matrix.select("token", F.col("g").alias("g1"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1")), matrix.select("token", F.col("g").alias("g2"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    reach = (F.col("g1") < F.col("g2")) & (F.col("hi1") * 100 >= F.col("lo2") * percent) & (F.col("hi2") * 100 >= F.col("lo1") * percent)
    pairs = mine.join(theirs, "token").filter(reach).select("g1", "g2").distinct()
    crowded = grouped.groupBy("g").count().filter("count > 1").select(F.col("g").alias("g1"), F.col("g").alias("g2"))
    stored = 4 * shards
    kept = grouped.select("g", "cid", "n", "copies", "tokens", F.pmod("g", F.lit(stored)).cast("int").alias("shard"))
    kept.groupBy("shard").applyInPandas(_write_groups(files), "shard int, n long").agg(F.sum("n")).collect()
    pairs = pairs.unionByName(crowded).repartition(stored, "g1", "g2").sortWithinPartitions("g1", "g2")
    links = pairs.mapInArrow(_open_pairs(Groups(files, stored), percent), "cid long, root long, links long").transform(cut)
    comp = connected_components(links.select(F.col("cid").alias("u"), F.col("root").alias("v")))
    classes = every.join(comp.withColumnRenamed("node", "cid"), "cid", "left").join(links.groupBy("cid").agg(F.sum("links").alias("links")), "cid", "left")
    classes = classes.withColumn("component", F.coalesce("component", "cid")).transform(cut)
    least = classes.groupBy("component").agg(F.min("first_id").alias("component_id")).transform(cut)  # so that a large component can be split in the join
    classes = classes.join(least, "component").select("cid", "component_id", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    out = facts.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("cid")).alias("cid")).join(classes, "cid", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **settings) -> DataFrame:
    """The document of smallest id of each component, with all columns."""
    kept = jaccard_components(docs, id_col, text_col, **settings).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_id")).distinct()
    return docs.join(kept, docs[id_col].eqNullSafe(kept["_id"]), "left_semi")
