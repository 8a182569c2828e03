"""Interpolated modified Kneser-Ney over two or three words, counted in Spark, looked up in memory-mapped arrays.

The first read of the text counts words: tasks send the sorted 64-bit names of their distinct words with
counts, one block a shard, and each shard merges its blocks into a sorted array. A word's id is its place in the
shards in order. The second counts word pairs, named by the two ids together, hence free of collisions; a shard has
the pairs whose first word it owns, but the pairs of frequent first words are spread over all shards by the second
word. Continuation counts and the numbers of successors seen once, twice and more often follow from the merged
pairs. With ``order`` 3 another read counts triples, named by the place of their first pair in its shard and the id of
the third word, and kept in that shard. The last read scores: a slice's words, pairs and triples are sorted and looked
up in the mapped arrays. What follows from a count of one is not stored: a pair seen once has one predecessor and one
successor.

With ``order`` 2:

    p(w)    = (max(N(w) - D(N(w)), 0) + sum of D / (V + 1) ) / sum of N        N(w): distinct predecessors of w
    p(w|u)  = (c(uw) - D(c(uw))) / c(u) + share(u) p(w)                        c(u): times u has a successor

With ``order`` 3 p(w|u) has N(uw), the distinct predecessors of the pair, in place of c(uw), and the sum of them over w
in place of c(u); a pair that begins a text has no predecessor and keeps c(uw). On top of it

    p(w|vu) = (c(vuw) - D(c(vuw))) / c(vu) + share(vu) p(w|u)

with the three discounts of each order from the counts of counts. Text starts with one begin mark that is never
predicted, so its first word has the pair alone, and ends with one end token. An unknown word has N = 0; where the words
before were never seen together, the next shorter form is used.

Defined results: a null or empty text has the end token alone; nothing to learn from leaves probability 1 / (V + 1)
a token; texts of any length are scored whole; rows that repeat count and score each on their own.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.langid import held_out
from timeplane.llm.store import SharedArrays, by_shard, look_up, pack_sorted, planes, shard_of, squeeze, sum_by_key, unpack_sorted, unplanes, unsqueeze, with_every_shard
from timeplane.llm.workers import lean, small_batches
from timeplane.plans.lineage import cut

U64 = np.uint64
END_NAME = U64(0x5DEECE66D5DEECE6)
ID_BITS = 32
SLICE = 3 << 20
FLUSH = 4_000_000


def _with_ends(names: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word names with END_NAME after each document's last, and the bounds of the documents."""
    n_docs = len(first) - 1
    out = np.full(len(names) + n_docs, END_NAME, dtype=U64)
    bounds = first + np.arange(n_docs + 1)
    inner = np.ones(len(out), bool)
    inner[bounds[1:] - 1] = False
    out[inner] = names
    return out, bounds


def _tokens(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    starts, ends, first = ta.words(data, off)
    return _with_ends(ta.word_names(data, starts, ends, lower=True), first)


def _blocks(keys: np.ndarray, counts: np.ndarray, shards: np.ndarray, n: int) -> pa.RecordBatch:
    """Keys ascend inside each shard; shards ascend."""
    at = by_shard(shards, n)
    full = [s for s in range(n) if at[s] < at[s + 1]]
    cols = [
        pa.array(full, pa.int32()),
        pa.array([pack_sorted(keys[at[s] : at[s + 1]]) for s in full], pa.binary()),
        pa.array([planes(counts[at[s] : at[s + 1]].astype(np.uint32)) for s in full], pa.binary()),
    ]
    return pa.RecordBatch.from_arrays(cols, ["shard", "keys", "counts"])


BLOCK_SCHEMA = "shard int, keys binary, counts binary"


def _count_words(shards: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = [], []
        held = 0
        for _, data, off in ta.slices(batches, limit=SLICE):
            k, c = np.unique(_tokens(data, off)[0], return_counts=True)
            keys.append(k), counts.append(c)
            held += len(k)
            if held > FLUSH:
                k, c = sum_by_key(np.concatenate(keys), np.concatenate(counts))
                keys, counts, held = [k], [c], len(k)
                if held > FLUSH // 2:
                    yield _blocks(k, c, shard_of(k, shards), shards)
                    keys, counts, held = [], [], 0
        if held:
            k, c = sum_by_key(np.concatenate(keys), np.concatenate(counts))
            yield _blocks(k, c, shard_of(k, shards), shards)

    return run


def _merged(blocks: pd.DataFrame, opened=bytes) -> tuple[np.ndarray, np.ndarray]:
    """Sums over the blocks of a shard; ``opened`` undoes a compression of their own."""
    return sum_by_key(np.concatenate([unpack_sorted(opened(b)) for b in blocks["keys"]]), np.concatenate([unplanes(opened(b), np.uint32).astype(np.int64) for b in blocks["counts"]]))


def _write_words(files: SharedArrays):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        names, counts = _merged(blocks)
        files.write(f"names-{key[0]}", names)
        files.write(f"counts-{key[0]}", counts)
        return pd.DataFrame({"shard": [key[0]], "n_words": [len(names)], "n_tokens": [int(counts.sum())]})

    return run


def _heavy_words(files: SharedArrays, least: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                at = np.flatnonzero(files.read(f"counts-{shard}", np.int64) >= least)
                yield pa.RecordBatch.from_arrays([pa.array(at + base, pa.int64())], ["id"])

    return run


@dataclass
class Lexicon:
    """Ids of words: place in the shards' arrays laid end to end."""

    files: SharedArrays
    shards: int
    bases: np.ndarray
    n_words: int
    n_tokens: int
    heavy: np.ndarray

    @property
    def begin_id(self) -> int:
        return self.n_words

    @property
    def unknown_id(self) -> int:
        return self.n_words + 1

    def ids(self, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Id and count of each name; unknown names have unknown_id and 0. Names ascend."""
        at = by_shard(shard_of(names, self.shards), self.shards)
        ids, counts = np.full(len(names), self.unknown_id, np.int64), np.zeros(len(names), np.int64)
        for s in np.flatnonzero(np.diff(at)):
            part = slice(at[s], at[s + 1])
            place = look_up(self.files.read(f"names-{s}", U64), names[part])
            known = place >= 0
            ids[part] = np.where(known, place + self.bases[s], self.unknown_id)
            if known.any():
                counts[part] = np.where(known, self.files.read(f"counts-{s}", np.int64)[place], 0)
        return ids, counts

    def owner(self, ids: np.ndarray) -> np.ndarray:
        return np.clip(np.searchsorted(self.bases, ids, side="right") - 1, 0, self.shards - 1)

    def pair_shard(self, u: np.ndarray, w: np.ndarray) -> np.ndarray:
        spread = np.isin(u, self.heavy)
        return np.where(spread, (ta.mix64(w.astype(U64)) >> U64(40)).astype(np.int64) % self.shards, self.owner(u))

    def gather(self, name: str, dtype, ids: np.ndarray, width: int = 1) -> np.ndarray:
        """Items of an array that is kept by shards; ids ascend, those beyond the words get 0."""
        out = np.zeros((len(ids), width), dtype)
        at = by_shard(np.where(ids < self.n_words, self.owner(ids), self.shards), self.shards)
        for s in np.flatnonzero(np.diff(at)):
            part = slice(at[s], at[s + 1])
            kept = self.files.read(f"{name}-{s}", dtype)
            if len(kept):
                out[part] = kept.reshape(-1, width)[ids[part] - self.bases[s]]
        return out


def _token_ids(lexicon: Lexicon, data: np.ndarray, off: np.ndarray):
    names, bounds = _tokens(data, off)
    distinct, inverse = np.unique(names, return_inverse=True)
    ids, counts = lexicon.ids(distinct)
    return ids, counts, inverse, bounds


def _previous(ids: np.ndarray, bounds: np.ndarray, begin_id: int) -> np.ndarray:
    before = np.empty_like(ids)
    before[1:] = ids[:-1]
    before[bounds[:-1]] = begin_id
    return before


def _pair_keys(u: np.ndarray, w: np.ndarray) -> np.ndarray:
    return (u.astype(U64) << U64(ID_BITS)) | w.astype(U64)


def _pair_blocks(lexicon: Lexicon, keys: np.ndarray, counts: np.ndarray) -> pa.RecordBatch:
    u, w = (keys >> U64(ID_BITS)).astype(np.int64), (keys & U64(0xFFFFFFFF)).astype(np.int64)
    shards = lexicon.pair_shard(u, w)
    order = np.argsort(shards, kind="stable")
    return _blocks(keys[order], counts[order], shards[order], lexicon.shards)


def _count_pairs(lexicon: Lexicon):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts, held = [], [], 0
        for _, data, off in ta.slices(batches, limit=SLICE):
            ids, _, inverse, bounds = _token_ids(lexicon, data, off)
            ids = ids[inverse]
            k, c = np.unique(_pair_keys(_previous(ids, bounds, lexicon.begin_id), ids), return_counts=True)
            keys.append(k), counts.append(c)
            held += len(k)
            if held > FLUSH:
                yield _pair_blocks(lexicon, *sum_by_key(np.concatenate(keys), np.concatenate(counts)))
                keys, counts, held = [], [], 0
        if held:
            yield _pair_blocks(lexicon, *sum_by_key(np.concatenate(keys), np.concatenate(counts)))

    return run


def _write_pairs(lexicon: Lexicon, order: int):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        shard = int(key[0])
        keys, counts = _merged(blocks)
        lexicon.files.write(f"pairs-{shard}", keys)
        _write_often(lexicon, shard, "pairs", counts)
        u, w = (keys >> U64(ID_BITS)).astype(np.int64), (keys & U64(0xFFFFFFFF)).astype(np.int64)
        steps = [(counts == 1), (counts == 2), (counts >= 3)]
        base, size = lexicon.bases[shard], int(np.append(lexicon.bases, lexicon.n_words)[shard + 1] - lexicon.bases[shard])
        own = ~np.isin(u, lexicon.heavy) & (u < lexicon.n_words)
        if order == 2:
            table = np.zeros((size, 3), np.uint32)
            for k, step in enumerate(steps):
                table[:, k] = np.bincount(u[own & step] - base, minlength=size)[:size] if size else 0
            lexicon.files.write(f"successors-{shard}", table)
        rows = []
        words, which = np.unique(u[~own], return_inverse=True)
        kinds = [np.bincount(which, weights=step[~own], minlength=len(words)).astype(np.int64).tolist() for step in steps]
        rows += [(-1, word, *n, 0, None, None) for word, *n in zip(words.tolist(), *kinds, strict=True)]
        rows.append((-2, 0, *[int((counts == k).sum()) for k in (1, 2, 3)], int((counts == 4).sum()), None, None))
        seen, n = np.unique(w, return_counts=True)
        owners = lexicon.owner(seen)
        at = by_shard(owners, lexicon.shards)
        for s in np.flatnonzero(np.diff(at)).tolist():
            rows.append((s, 0, 0, 0, 0, 0, pack_sorted(seen[at[s] : at[s + 1]].astype(U64)), planes(n[at[s] : at[s + 1]].astype(np.uint32))))
        return pd.DataFrame(rows, columns=["shard", "word", "n1", "n2", "n3", "n4", "keys", "counts"])

    return run


PAIR_FACTS = "shard int, word long, n1 long, n2 long, n3 long, n4 long, keys binary, counts binary"


def _write_continuations(lexicon: Lexicon):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        shard = int(key[0])
        ids, n = _merged(blocks)
        size = int(np.append(lexicon.bases, lexicon.n_words)[shard + 1] - lexicon.bases[shard])
        table = np.zeros(size, np.uint32)
        table[ids.astype(np.int64) - lexicon.bases[shard]] = n
        lexicon.files.write(f"predecessors-{shard}", table)
        return pd.DataFrame([[int((n == k).sum()) for k in (1, 2, 3, 4)] + [int((n >= 3).sum()), int(n.sum())]], columns=["n1", "n2", "n3", "n4", "more", "total"])

    return run


def _once_or_more(lexicon: Lexicon, shard: int, name: str, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where places of a shard stand among those counted twice and more, and their counts; -1 and 1 for the others."""
    often = look_up(lexicon.files.read(f"{name}_often-{shard}", np.uint32), places.astype(np.uint32))
    counts = np.ones(len(places), np.int64)
    hit = often >= 0
    if hit.any():
        counts[hit] = lexicon.files.read(f"{name}_often_counts-{shard}", np.uint32)[often[hit]]
    return often, counts


def _write_often(lexicon: Lexicon, shard: int, name: str, counts: np.ndarray) -> np.ndarray:
    often = np.flatnonzero(counts >= 2)
    lexicon.files.write(f"{name}_often-{shard}", often.astype(np.uint32))
    lexicon.files.write(f"{name}_often_counts-{shard}", np.minimum(counts[often], 0xFFFFFFFF).astype(np.uint32))
    return often


@dataclass
class PairFacts:
    """By distinct pair: shard, place in it (-1: never seen), count, predecessors, successors seen once, twice, more."""

    shard: np.ndarray
    place: np.ndarray
    count: np.ndarray
    before: np.ndarray | None
    after: np.ndarray | None


def _pair_facts(lexicon: Lexicon, keys: np.ndarray, whole: bool) -> PairFacts:
    """Keys ascend. Without ``whole`` places and counts alone."""
    u, w = (keys >> U64(ID_BITS)).astype(np.int64), (keys & U64(0xFFFFFFFF)).astype(np.int64)
    shards = lexicon.pair_shard(u, w)
    order = np.argsort(shards, kind="stable")
    at = by_shard(shards[order], lexicon.shards)
    place, count = np.full(len(keys), -1, np.int64), np.zeros(len(keys), np.int64)
    before, after = (np.zeros(len(keys), np.int64), np.zeros((len(keys), 3), np.int64)) if whole else (None, None)
    for s in np.flatnonzero(np.diff(at)):
        part = order[at[s] : at[s + 1]]
        found = look_up(lexicon.files.read(f"pairs-{s}", U64), keys[part])
        part, found = part[found >= 0], found[found >= 0]
        place[part] = found
        often, count[part] = _once_or_more(lexicon, s, "pairs", found)
        if whole:
            # A pair that ends a text has no successor, and is never asked for as words before.
            before[part], after[part] = 1, (1, 0, 0)
            hit = often >= 0
            if hit.any():
                before[part[hit]] = lexicon.files.read(f"pair_predecessors-{s}", np.uint32)[often[hit]]
                after[part[hit]] = lexicon.files.read(f"pair_successors-{s}", np.uint32).reshape(-1, 3)[often[hit]]
    return PairFacts(shards, place, count, before, after)


def _triple_keys(place: np.ndarray, w: np.ndarray) -> np.ndarray:
    return (place.astype(U64) << U64(ID_BITS)) | w.astype(U64)


def _count_triples(lexicon: Lexicon):
    def blocks(held: dict[int, list]) -> pa.RecordBatch:
        rows = []
        for s, parts in sorted(held.items()):
            keys, counts = sum_by_key(np.concatenate([k for k, _ in parts]), np.concatenate([c for _, c in parts]))
            rows.append((s, squeeze(pack_sorted(keys)), squeeze(planes(counts.astype(np.uint32)))))
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.binary(), pa.binary()), strict=True)], ["shard", "keys", "counts"])

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = {}, 0
        for _, data, off in ta.slices(batches, limit=SLICE):
            ids, _, inverse, bounds = _token_ids(lexicon, data, off)
            token = ids[inverse]
            pairs, back = np.unique(_pair_keys(_previous(token, bounds, lexicon.begin_id), token), return_inverse=True)
            facts = _pair_facts(lexicon, pairs, False)
            inner = np.ones(len(token), bool)
            inner[bounds[:-1]] = False
            at = np.flatnonzero(inner)
            shards, keys = facts.shard[back[at - 1]], _triple_keys(facts.place[back[at - 1]], token[at])
            order = np.argsort(shards, kind="stable")
            upto = by_shard(shards[order], lexicon.shards)
            for s in np.flatnonzero(np.diff(upto)).tolist():
                k, c = np.unique(keys[order[upto[s] : upto[s + 1]]], return_counts=True)
                held.setdefault(s, []).append((k, c))
                n += len(k)
            if n > FLUSH:
                yield blocks(held)
                held, n = {}, 0
        if held:
            yield blocks(held)

    return run


def _write_triples(lexicon: Lexicon):
    """Sends the number of predecessors of each repeated pair to the shard of the pair."""

    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        shard = int(key[0])
        keys, counts = _merged(blocks, unsqueeze)
        lexicon.files.write(f"triples-{shard}", keys)
        _write_often(lexicon, shard, "triples", counts)
        pairs = lexicon.files.read(f"pairs-{shard}", U64)
        place, w = (keys >> U64(ID_BITS)).astype(np.int64), keys & U64(0xFFFFFFFF)
        often = lexicon.files.read(f"pairs_often-{shard}", np.uint32)
        at = look_up(often, place.astype(np.uint32))
        table = [np.bincount(at[(at >= 0) & step], minlength=len(often)) for step in (counts == 1, counts == 2, counts >= 3)]
        lexicon.files.write(f"pair_successors-{shard}", np.stack(table, axis=1).astype(np.uint32))
        rows = [(-2, *[int((counts == k).sum()) for k in (1, 2, 3, 4)], None, None)]
        ends, n = np.unique((pairs[place] << U64(ID_BITS)) | w, return_counts=True)
        facts = _pair_facts(lexicon, ends, False)
        repeated = np.flatnonzero(facts.count >= 2)
        order = repeated[np.argsort(facts.shard[repeated], kind="stable")]
        at = by_shard(facts.shard[order], lexicon.shards)
        for s in np.flatnonzero(np.diff(at)).tolist():
            part = order[at[s] : at[s + 1]]
            rows.append((s, 0, 0, 0, 0, pack_sorted(ends[part]), planes(n[part].astype(np.uint32))))
        return pd.DataFrame(rows, columns=["shard", "n1", "n2", "n3", "n4", "keys", "counts"])

    return run


TRIPLE_FACTS = "shard int, n1 long, n2 long, n3 long, n4 long, keys binary, counts binary"


def _write_predecessors(lexicon: Lexicon):
    """Predecessors of the repeated pairs, and by first word their sum and how many are one, two and more."""

    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        shard = int(key[0])
        ends, n = _merged(blocks)
        pairs = lexicon.files.read(f"pairs-{shard}", U64)
        u = (pairs >> U64(ID_BITS)).astype(np.int64)
        often = lexicon.files.read(f"pairs_often-{shard}", np.uint32).astype(np.int64)
        before = np.ones(len(pairs), np.int64)
        before[often] = lexicon.files.read(f"pairs_often_counts-{shard}", np.uint32)  # stays where a text begins
        inside = often[u[often] != lexicon.begin_id]
        before[inside] = n[look_up(ends, pairs[inside])] if len(inside) else 0
        lexicon.files.write(f"pair_predecessors-{shard}", np.minimum(before[often], 0xFFFFFFFF).astype(np.uint32))
        steps = [before == 1, before == 2, before >= 3]
        base, size = lexicon.bases[shard], int(np.append(lexicon.bases, lexicon.n_words)[shard + 1] - lexicon.bases[shard])
        own = ~np.isin(u, lexicon.heavy) & (u < lexicon.n_words)
        table = np.zeros((size, 4), np.uint32)  # words with larger sums are the frequent ones, which go to the driver
        if size:
            table[:, 0] = np.bincount(u[own] - base, before[own], size)
            for k, step in enumerate(steps):
                table[:, k + 1] = np.bincount(u[own & step] - base, minlength=size)
        lexicon.files.write(f"words_before-{shard}", table)
        words, which = np.unique(u[~own], return_inverse=True)
        kinds = [np.bincount(which, weights=x[~own], minlength=len(words)).astype(np.int64).tolist() for x in (before, *steps)]
        rows = [(-1, word, *n, 0) for word, *n in zip(words.tolist(), *kinds, strict=True)]
        rows.append((-2, 0, 0, *[int((before == k).sum()) for k in (1, 2, 3, 4)]))
        return pd.DataFrame(rows, columns=["shard", "word", "total", "n1", "n2", "n3", "n4"])

    return run


def discounts(n1: int, n2: int, n3: int, n4: int) -> np.ndarray:
    """Discounts of counts 0, 1, 2, 3 and more. Where counts of counts vanish, a half, one and one and a half."""
    if not (n1 and n2 and n3):
        return np.array([0.0, 0.5, 1.0, 1.5])
    y = n1 / (n1 + 2 * n2)
    raw = [1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3]
    return np.array([0.0, *[min(max(d, 0.05), k + 0.95) for k, d in enumerate(raw)]])


def _put_heavy(table: np.ndarray, ids: np.ndarray, heavy: dict[int, tuple]) -> None:
    """Rows of the frequent words among ``ids``, whose numbers come from the driver."""
    if not heavy:
        return
    words = np.array(sorted(heavy))
    at = np.minimum(np.searchsorted(words, ids), len(words) - 1)
    hit = words[at] == ids
    table[hit] = np.array([heavy[w] for w in words.tolist()])[at[hit]]


@dataclass
class Model:
    lexicon: Lexicon
    heavy_successors: dict[int, tuple[int, int, int]]
    pair_discounts: np.ndarray
    word_discounts: np.ndarray
    word_types: tuple[int, int, int]
    pair_total: int
    n_docs: int
    #: With order 3: sum and kinds of the predecessors of pairs that begin with a frequent word, discounts of both orders.
    heavy_before: dict[int, tuple[int, int, int, int]] | None = None
    before_discounts: np.ndarray | None = None
    triple_discounts: np.ndarray | None = None

    def word_probability(self, predecessors: np.ndarray) -> np.ndarray:
        uniform = 1.0 / (self.lexicon.n_words + 1)
        if not self.pair_total:
            return np.full(len(predecessors), uniform)
        d = self.word_discounts
        left = float(np.dot(d[1:], self.word_types))
        return (predecessors - d[np.minimum(predecessors, 3)] + left * uniform) / self.pair_total

    def score(self, data: np.ndarray, off: np.ndarray):
        """Per document: tokens, known tokens, base score, model score."""
        lex = self.lexicon
        ids, counts, inverse, bounds = _token_ids(lex, data, off)
        order = np.argsort(ids, kind="stable")
        pred = np.zeros(len(ids), np.int64)
        pred[order] = lex.gather("predecessors", np.uint32, ids[order])[:, 0]
        low = self.word_probability(pred)
        token = ids[inverse]
        start = np.zeros(len(token), bool)
        start[bounds[:-1]] = True
        at_u = np.zeros(len(token), np.int64)
        at_u[1:] = inverse[:-1]
        at_u[start] = 0
        pairs, back = np.unique(_pair_keys(_previous(token, bounds, lex.begin_id), token), return_inverse=True)
        facts = _pair_facts(lex, pairs, self.triple_discounts is not None)
        if self.triple_discounts is None:
            succ = np.zeros((len(ids), 3))
            succ[order] = lex.gather("successors", np.uint32, ids[order], 3)
            _put_heavy(succ, ids, self.heavy_successors)
            begin = np.array(self.heavy_successors.get(lex.begin_id, (0, 0, 0)), float)
            p = self._step(facts.count[back], self.pair_discounts, np.where(start, self.n_docs, counts[at_u]), np.where(start[:, None], begin, succ[at_u]), low[inverse])
        else:
            table = np.zeros((len(ids), 4))
            table[order] = lex.gather("words_before", np.uint32, ids[order], 4)
            _put_heavy(table, ids, self.heavy_before)
            begin = np.array(self.heavy_before.get(lex.begin_id, (0, 0, 0, 0)), float)
            given = np.where(start[:, None], begin, table[at_u])
            p = self._step(facts.before[back], self.before_discounts, given[:, 0], given[:, 1:], low[inverse])
            at = np.flatnonzero(~start)
            ahead = back[at - 1]
            p[at] = self._step(self._triple_counts(facts, ahead, token[at]), self.triple_discounts, facts.count[ahead], facts.after[ahead], p[at])
        known = counts[inverse] > 0
        base = np.log10((counts + 1.0) / (lex.n_tokens + lex.n_words + 1.0))[inverse]
        sums = [np.add.reduceat(x, bounds[:-1]) for x in (known.astype(np.int64), base, np.log10(p))]
        return np.diff(bounds), *sums

    @staticmethod
    def _step(found: np.ndarray, d: np.ndarray, total: np.ndarray, kinds: np.ndarray, low: np.ndarray) -> np.ndarray:
        """One order over the next lower one; where the words before were never seen, the lower one."""
        safe = np.maximum(total, 1.0)
        return np.where(total > 0, (found - d[np.minimum(found, 3)]) / safe + kinds @ d[1:] / safe * low, low)

    def _triple_counts(self, facts: PairFacts, ahead: np.ndarray, w: np.ndarray) -> np.ndarray:
        lex = self.lexicon
        out = np.zeros(len(w), np.int64)
        seen = np.flatnonzero(facts.place[ahead] >= 0)
        shards, keys = facts.shard[ahead[seen]], _triple_keys(facts.place[ahead[seen]], w[seen])
        order = np.lexsort((keys, shards))
        at = by_shard(shards[order], lex.shards)
        for s in np.flatnonzero(np.diff(at)):
            part = order[at[s] : at[s + 1]]
            place = look_up(lex.files.read(f"triples-{s}", U64), keys[part])
            part, place = part[place >= 0], place[place >= 0]
            out[seen[part]] = _once_or_more(lex, s, "triples", place)[1]
        return out


@contextmanager
def short_shuffles(spark: SparkSession) -> Iterator[None]:
    """Inside, the shuffle files of a step go when the step has ended: what follows reads the arrays alone."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def train(texts: DataFrame, order: int = 2) -> Model:
    """texts: one column ``text``. Counts every row; the driver gets a few numbers for each shard."""
    if order not in (2, 3):
        raise ValueError("the order is 2 or 3")
    with short_shuffles(texts.sparkSession):
        return _train(texts, order)


def _train(texts: DataFrame, order: int) -> Model:
    spark = texts.sparkSession
    files = SharedArrays.create(spark, "ngrams")
    shards = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    words = with_every_shard(texts.mapInArrow(_count_words(shards), BLOCK_SCHEMA), shards).groupBy("shard").applyInPandas(_write_words(files), "shard int, n_words long, n_tokens long")
    sizes = {r["shard"]: r for r in words.collect()}
    per = [sizes[s]["n_words"] if s in sizes else 0 for s in range(shards)]
    n_tokens = sum(r["n_tokens"] for r in sizes.values())
    bases = np.concatenate([[0], np.cumsum(per)])[:-1].astype(np.int64)
    if sum(per) + 2 >= 1 << ID_BITS:
        raise ValueError("more distinct words than pair keys have room for")
    # At most 4 * shards words have so large a share of all tokens; they alone are spread over the shards.
    listed = spark.createDataFrame([(s, int(bases[s])) for s in range(shards)], "shard int, base long")
    heavy = listed.mapInArrow(_heavy_words(files, max(64, n_tokens // (4 * shards))), "id long").collect()
    lexicon = Lexicon(files, shards, bases, sum(per), n_tokens, np.array(sorted([r["id"] for r in heavy] + [sum(per)]), np.int64))
    pairs = with_every_shard(texts.mapInArrow(_count_pairs(lexicon), BLOCK_SCHEMA), shards).groupBy("shard").applyInPandas(_write_pairs(lexicon, order), PAIR_FACTS).transform(cut)
    facts = pairs.filter("shard < 0").groupBy("shard", "word").agg(*[F.sum(f"n{k}").alias(f"n{k}") for k in (1, 2, 3, 4)]).collect()
    heavy_successors = {r["word"]: (r["n1"], r["n2"], r["n3"]) for r in facts if r["shard"] == -1}
    over = next((r for r in facts if r["shard"] == -2), None)
    cont = with_every_shard(pairs.filter("shard >= 0").select("shard", "keys", "counts"), shards).groupBy("shard").applyInPandas(_write_continuations(lexicon), "n1 long, n2 long, n3 long, n4 long, more long, total long").agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n1", "n2", "n3", "n4", "more", "total")]).first()
    n_docs = texts.count()
    model = Model(
        lexicon, heavy_successors,
        discounts(over["n1"], over["n2"], over["n3"], over["n4"]) if over else discounts(0, 0, 0, 0),
        discounts(cont["n1"], cont["n2"], cont["n3"], cont["n4"]), (cont["n1"], cont["n2"], cont["more"]), cont["total"], n_docs,
    )
    return _with_triples(model, texts) if order == 3 else model


def _with_triples(model: Model, texts: DataFrame) -> Model:
    lexicon = model.lexicon
    kinds = [F.coalesce(F.sum(f"n{k}"), F.lit(0)).alias(f"n{k}") for k in (1, 2, 3, 4)]
    triples = with_every_shard(texts.mapInArrow(_count_triples(lexicon), BLOCK_SCHEMA), lexicon.shards).groupBy("shard").applyInPandas(_write_triples(lexicon), TRIPLE_FACTS).transform(cut)
    over = triples.filter("shard = -2").agg(*kinds).first()
    ends = with_every_shard(triples.filter("shard >= 0").select("shard", "keys", "counts"), lexicon.shards)
    facts = ends.groupBy("shard").applyInPandas(_write_predecessors(lexicon), "shard int, word long, total long, n1 long, n2 long, n3 long, n4 long")
    facts = facts.groupBy("shard", "word").agg(F.sum("total").alias("total"), *kinds).collect()
    model.heavy_before = {r["word"]: (r["total"], r["n1"], r["n2"], r["n3"]) for r in facts if r["shard"] == -1}
    before = next(r for r in facts if r["shard"] == -2)
    model.before_discounts = discounts(before["n1"], before["n2"], before["n3"], before["n4"])
    model.triple_discounts = discounts(over["n1"], over["n2"], over["n3"], over["n4"])
    return model


def _score(shipped):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shipped.value
        for batch, data, off in ta.slices(batches, limit=SLICE):
            n, known, base, score = model.score(data, off)
            rows = batch.num_rows
            cols = [batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array(np.full(rows, model.lexicon.n_tokens), pa.int64()), pa.array(base, pa.float64()), pa.array(score, pa.float64())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return run


def score(docs: DataFrame, parts: int = 7, part: int = 2, order: int = 2) -> DataFrame:
    """Learns n-grams of up to ``order`` words from the documents outside the held-out part and scores all of them."""
    small_batches(docs.sparkSession)
    out = F.coalesce(held_out("doc_id", parts, part), F.lit(False))
    model = train(docs.filter(~out).select("text"), order)
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), out.alias("held_out"), "text")
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return rows.mapInArrow(_score(shipped), schema)
