"""Removal of long byte strings that an earlier document has, by prefix doubling with early discard.

A byte is removed if some string of ``span`` (50) bytes over it also starts in a document with a smaller id.

Every string of 50 bytes holds 25 runs of 26 bytes; the positions of its smallest ones by hash depend on the string
alone. Only these positions ("anchors", about one in thirteen) are ranked, since equal strings have equal anchors.

1. First rank, by 26 bytes at the anchor: tasks send distinct names, shards count documents. Anchors whose name is
   unique drop out; nothing longer at them can repeat. The names left are sorted arrays in the shared folder.
2. A second read sends the 74 bytes around each anchor that is left (all 25 strings of 50 bytes over its run of 26),
   once per distinct surrounding with its smallest document. Where an anchor has one surrounding only, all its strings
   are settled. The others are ranked on by doubling: 8 bytes, then pairs of ranks at offset 8, 16 and 18 give the
   ranks of 16, 32 and 50 bytes; positions drop out as soon as their rank is unique. A shard's sorts see whole
   surroundings, so pairs of ranks are local to it, and ranks compare content.
   An anchor of more than ``crowd`` occurrences would gather in one shard: its strings are sent one by one instead, dealt
   by string, and ranked by doubling there.
3. A third read looks its surroundings (or strings) up and marks bytes.

Ranks compare bytes; what is counted in step 1 and looked up in step 3 are 64-bit names of byte strings. Among n distinct
strings the chance that any two share a name is about n * n / 2**65: one in a thousand for 2 * 10**8, and to be expected
beyond 6 * 10**9, where a wrongly found name removes a string of 50 bytes.

Defined results: a null text counts as empty; texts shorter than 50 bytes lose nothing; rows with the same id don't
remove each other; null ids count as larger than all others; what is left may end inside a character, hence bytes;
an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.ngram_lm import BLOCK_SCHEMA, _blocks, _merged, short_shuffles
from timeplane.llm.store import SharedArrays, by_shard, look_up, planes, shard_of, squeeze, sum_by_key, unplanes, unsqueeze, with_every_shard
from timeplane.llm.workers import lean, small_batches

U64 = np.uint64
SLICE = 1 << 20
HELD = 500_000
PAD = 255  # no byte of UTF-8
AHEAD = U64(0xB5297A4D3F84D5B5)
CROWD = 20_000
LAST = np.iinfo(np.int64).max


@dataclass(frozen=True)
class Geometry:
    span: int = 50
    run: int = 26

    @property
    def starts(self) -> int:
        """Strings of ``span`` bytes over one run."""
        return self.span - self.run + 1

    @property
    def around(self) -> int:
        return self.span + self.starts - 1


def _sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick over each ``width`` neighbours, by doubling."""
    step = 1
    while step * 2 <= width:
        x = pick(x[:-step], x[step:])
        step *= 2
    return pick(x[: len(x) - (width - step)], x[width - step :]) if width > step else x


def anchors(sums: np.ndarray, off: np.ndarray, geo: Geometry) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions, names and documents of the anchors of a slice."""
    n = int(off[-1])
    if n < geo.span:
        return np.zeros(0, np.int64), np.zeros(0, U64), np.zeros(0, np.int64)
    names = ta.run_names(sums, geo.run)
    low = _sliding(names, geo.starts, np.minimum)
    size = np.diff(off)
    inside = np.zeros(n + 1, np.int32)  # starts of strings that stay in their document
    long = size >= geo.span
    np.add.at(inside, off[:-1][long], 1)
    np.add.at(inside, (off[1:] - geo.span + 1)[long], -1)
    low[np.cumsum(inside)[: len(low)] == 0] = 0
    edge = np.zeros(geo.starts - 1, U64)
    high = _sliding(np.concatenate([edge, low, edge]), geo.starts, np.maximum)
    pos = np.flatnonzero((high[: len(names)] == names) & (names > 0))
    # Anchors have small names; mixed once more (one to one), they spread evenly over the shards.
    return pos, ta.mix64(names[pos]), np.searchsorted(off, pos, side="right") - 1


def _count_anchors(shards: int, geo: Geometry):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts, held = [], [], 0
        for _, data, off in ta.slices(batches, limit=SLICE):
            _, names, doc = anchors(ta.prefix_sums(data, False), off, geo)
            order = np.argsort(names, kind="stable")
            names, doc = names[order], doc[order]
            fresh = np.ones(len(names), bool)
            fresh[1:] = (names[1:] != names[:-1]) | (doc[1:] != doc[:-1])
            k, c = sum_by_key(names[fresh], np.ones(int(fresh.sum()), np.int64))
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


def _keep_repeated(files: SharedArrays, crowd: int):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        names, counts = _merged(blocks)
        files.write(f"anchors-{key[0]}", names[(counts >= 2) & (counts <= crowd)])
        files.write(f"crowded-{key[0]}", names[counts > crowd])
        return pd.DataFrame({"shard": [key[0]], "n": [int((counts >= 2).sum())]})

    return run


@dataclass
class Ranked:
    files: SharedArrays
    shards: int
    geo: Geometry

    def repeated(self, sums: np.ndarray, off: np.ndarray):
        """Anchors of a slice that are not unique, without the crowded ones: position, name, document, name of the
        surrounding bytes. And the strings over crowded anchors: where they begin, document, name."""
        geo = self.geo
        pos, names, doc = anchors(sums, off, geo)
        order = np.argsort(names, kind="stable")
        at = by_shard(shard_of(names[order], self.shards), self.shards)
        keep, crowded = np.zeros(len(names), bool), np.zeros(len(names), bool)
        for s in np.flatnonzero(np.diff(at)):
            part = order[at[s] : at[s + 1]]
            keep[part] = look_up(self.files.read(f"anchors-{s}", U64), names[part]) >= 0
            crowded[part] = look_up(self.files.read(f"crowded-{s}", U64), names[part]) >= 0
        starts = (pos[crowded][:, None] - np.arange(geo.starts)).ravel()
        owners = np.repeat(doc[crowded], geo.starts)
        inside = (starts >= off[owners]) & (starts + geo.span <= off[owners + 1])
        starts, fresh = np.unique(starts[inside], return_index=True)
        strings = starts, owners[inside][fresh], ta.span_names(sums, starts, starts + geo.span)
        pos, names, doc = pos[keep], names[keep], doc[keep]
        begin = pos - geo.starts + 1
        lo, hi = np.maximum(begin, off[doc]), np.minimum(begin + geo.around, off[doc + 1])
        around = ta.mix64(ta.span_names(sums, lo, hi) + (lo - begin).astype(U64) * AHEAD)
        return pos, names, doc, around, strings


def row_names(text: np.ndarray, geo: Geometry) -> tuple[np.ndarray, np.ndarray]:
    """The names of the anchors and of the surroundings, from rows of surrounding bytes."""
    inside = text != PAD
    upto = np.cumsum(np.where(inside, ta.byte_numbers(text), U64(0)) * ta.powers(ta.MULTIPLIER, geo.around), axis=1, dtype=U64)
    back, at, lead = ta.powers(ta.INVERSE, geo.around), geo.starts - 1, inside.argmax(axis=1)
    run = upto[:, at + geo.run - 1] - (upto[:, at - 1] if at else U64(0))
    names = ta.mix64(ta.finished(run * back[at], geo.run))
    return names, ta.mix64(ta.finished(upto[:, -1] * back[lead], inside.sum(axis=1)) + lead.astype(U64) * AHEAD)


def _ids(batch: pa.RecordBatch) -> np.ndarray:
    return np.array([LAST if i is None else i for i in batch.column(0).to_pylist()], np.int64)


def _first_of_equals(ids: np.ndarray, last: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The row of smallest id of each group of equal keys, in order of the keys, and the group's largest ``last``."""
    order = np.lexsort((ids, *keys))
    fresh = np.zeros(len(order), bool)
    fresh[:1] = True
    for key in keys:
        fresh[1:] |= key[order][1:] != key[order][:-1]
    return order[fresh], np.maximum.reduceat(last[order], np.flatnonzero(fresh)) if len(order) else last


def _surroundings(ranked: Ranked):
    """Shards from ``ranked.shards`` on hold the strings over crowded anchors, dealt by string."""
    geo, shards = ranked.geo, ranked.shards

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in ta.slices(batches, limit=SLICE):
            sums = ta.prefix_sums(data, False)
            pos, names, doc, around, (starts, owner, strings) = ranked.repeated(sums, off)
            del sums
            every = _ids(batch)
            rows = []
            for base, begin, width, d, keys in ((0, pos - geo.starts + 1, geo.around, doc, (around, names)), (shards, starts, geo.span, owner, (strings,))):
                first, last = _first_of_equals(every[d], every[d], *keys)
                begin, d, ids = begin[first].astype(np.int32), d[first], every[d[first]]
                at = by_shard(shard_of(keys[-1][first], shards), shards)
                for s in np.flatnonzero(np.diff(at)).tolist():
                    part = slice(at[s], at[s + 1])
                    place = begin[part, None] + np.arange(width, dtype=np.int32)
                    within = (place >= off[d[part]][:, None]) & (place < off[d[part] + 1][:, None])
                    text = np.where(within, data[np.clip(place, 0, len(data) - 1)], np.uint8(PAD))
                    rows.append((base + s, squeeze(text.tobytes()), squeeze(planes(ids[part])), squeeze(planes(last[part] - ids[part]))))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), [pa.int32(), *[pa.binary()] * 3], strict=True)], ["shard", "text", "ids", "more"])

    return run


SURROUNDING_SCHEMA = "shard int, text binary, ids binary, more binary"


def _next_rank(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Ranks of pairs of ranks; -1 for a pair that is unique or has a part that is (so has no equal)."""
    alive = (left >= 0) & (right >= 0)
    out = np.full(left.shape, -1, np.int64)
    pairs = (left[alive].astype(U64) << U64(32)) | right[alive].astype(U64)
    _, rank, count = np.unique(pairs, return_inverse=True, return_counts=True)
    out[alive] = np.where(count[rank] > 1, rank, -1)
    return out


def ranks_by_doubling(text: np.ndarray, geo: Geometry) -> np.ndarray:
    """Rank of each of the strings of ``span`` bytes in each row of surroundings; -1 where the string is unique or leaves the document."""
    length = 8
    words = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(text, length, axis=1)).view(U64)[..., 0]
    _, rank, count = np.unique(words, return_inverse=True, return_counts=True)
    rank = rank.reshape(words.shape).astype(np.int64)
    rank[count[rank] == 1] = -1
    padded = (text == PAD).cumsum(axis=1)
    beyond = np.concatenate([padded[:, length - 1 : length], padded[:, length:] - padded[:, :-length]], axis=1) > 0
    rank[beyond] = -1
    while length < geo.span:
        step = min(length, geo.span - length)
        rank = _next_rank(rank[:, : rank.shape[1] - step], rank[:, step:])
        length += step
    return rank


def ranks_by_offset(text: np.ndarray, geo: Geometry) -> np.ndarray:
    """The same ranks, except that strings are compared at equal offsets only, for many surroundings of one anchor.

    That suffices: an equal string at another offset holds its own smallest run elsewhere. One offset at a time keeps
    memory at a few numbers per surrounding.
    """
    out = np.full((len(text), geo.starts), -1, np.int64)
    steps = sorted({*range(0, geo.span - 7, 8), geo.span - 8})
    for a in range(geo.starts):
        piece = text[:, a : a + geo.span]
        rank = np.where((piece == PAD).any(axis=1), -1, 0)
        for step in steps:
            word = np.unique(np.ascontiguousarray(piece[:, step : step + 8]).view(U64)[:, 0], return_inverse=True)[1]
            rank = _next_rank(rank, word)
        out[:, a] = np.where(rank >= 0, rank + a * len(text), -1)
    return out


def leaves_document(text: np.ndarray, geo: Geometry) -> np.ndarray:
    """True for each string of ``span`` bytes that holds padding."""
    padded = np.concatenate([np.zeros((len(text), 1), np.int64), (text == PAD).cumsum(axis=1)], axis=1)
    return padded[:, geo.span :] > padded[:, : -geo.span]


def _portions(keys: np.ndarray, most: int) -> Iterator[slice]:
    """Runs of ascending keys of about ``most`` items, and always all items of a key."""
    i = 0
    while i < len(keys):
        j = min(i + most, len(keys))
        if j < len(keys):
            first = int(np.searchsorted(keys, keys[j]))
            j = first if first > i else int(np.searchsorted(keys, keys[j], side="right"))
        yield slice(i, j)
        i = j


def _gathered(blocks: pd.DataFrame, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    text = np.frombuffer(b"".join(unsqueeze(b) for b in blocks["text"] if len(b)), np.uint8).reshape(-1, width)
    ids, more = (np.frombuffer(b"".join(unplanes(unsqueeze(b), np.int64).tobytes() for b in blocks[c] if len(b)), np.int64) for c in ("ids", "more"))
    return text, ids, ids + more


def _settle_strings(files: SharedArrays, geo: Geometry, shard: int, blocks: pd.DataFrame, most: int) -> int:
    """Strings over crowded anchors: the name of each that two documents have, and the smaller document."""
    whole = Geometry(geo.span, geo.span)
    text, ids, last = _gathered(blocks, geo.span)
    names = np.concatenate([np.zeros(0, U64), *[ta.finished_rows(text[i : i + most]) for i in range(0, len(text), most)]])
    order = np.argsort(names, kind="stable")
    kept, least = [np.zeros(0, U64)], [np.zeros(0, np.int64)]
    for part in _portions(names[order], most):
        here = order[part]
        rank = ranks_by_doubling(text[here], whole)[:, 0]
        rank = np.where(rank >= 0, rank, len(here) + np.arange(len(here)))
        _, group = np.unique(rank, return_inverse=True)
        low, high = np.full(len(here), LAST), np.full(len(here), np.iinfo(np.int64).min)
        np.minimum.at(low, group, ids[here])
        np.maximum.at(high, group, last[here])
        _, first = np.unique(group, return_index=True)
        first = np.sort(first[high[group[first]] > low[group[first]]])
        kept.append(names[here[first]])
        least.append(low[group[first]])
    files.write(f"strings-{shard}", np.concatenate(kept))
    files.write(f"string_ids-{shard}", np.concatenate(least))
    return len(names)


def _settle(files: SharedArrays, geo: Geometry, shards: int, most: int = 8_000):
    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        shard = int(key[0])
        if shard >= shards:
            return pd.DataFrame({"shard": [shard], "n": [_settle_strings(files, geo, shard - shards, blocks, most)]})
        text, ids, last = _gathered(blocks, geo.around)
        del blocks
        found = [row_names(text[i : i + most], geo) for i in range(0, len(text), most)]
        names, around = (np.concatenate([np.zeros(0, U64), *x]) for x in zip(*found, strict=True)) if found else (np.zeros(0, U64),) * 2
        first, high = _first_of_equals(ids, last, around, names)
        shared = high > ids[first]
        names, around, ids, order = names[first], around[first], ids[first], first
        begin = np.flatnonzero(np.concatenate([np.ones(min(1, len(names)), bool), names[1:] != names[:-1]]))
        size = np.diff(np.append(begin, len(names)))
        single = np.repeat(size == 1, size)
        up = np.argsort(around[single], kind="stable")
        files.write(f"single-{shard}", around[single][up])
        files.write(f"single_ids-{shard}", ids[single][up])
        many = np.flatnonzero(~single)
        group = np.repeat(np.arange(len(begin)), size)[many]
        settled, least = [], []
        for piece in _portions(group, most):
            part = many[piece]
            rank = (ranks_by_doubling if len(part) <= most else ranks_by_offset)(text[order[part]], geo)
            hit = rank >= 0
            low = np.full(int(rank.max(initial=-1)) + 1, LAST)
            np.minimum.at(low, rank[hit], np.broadcast_to(ids[part][:, None], rank.shape)[hit])
            # A string without an equal elsewhere still is in all documents with these surroundings.
            out = np.where(leaves_document(text[order[part]], geo), LAST, ids[part][:, None])
            out[hit] = low[rank[hit]]
            some = hit.any(axis=1) | shared[part]
            settled.append(around[part][some]), least.append(out[some])
        keys = np.concatenate([np.zeros(0, U64), *settled])
        values = np.concatenate([np.zeros((0, geo.starts), np.int64), *least])
        del text, settled, least
        up = np.argsort(keys, kind="stable")
        files.write(f"many-{shard}", keys[up])
        files.write(f"many_ids-{shard}", values[up])
        return pd.DataFrame({"shard": [shard], "n": [len(names)]})

    return run


def rank_positions(docs: DataFrame, geo: Geometry, crowd: int = CROWD) -> Ranked:
    """docs: doc_id, text. The driver gets one row a shard. A task takes its shards one after the other, so more of them
    than partitions keep its memory low. Anchors of more than ``crowd`` occurrences are dealt by string."""
    spark = docs.sparkSession
    shards = max(8, 2 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    files = SharedArrays.create(spark, "anchors")
    with short_shuffles(spark):
        counted = with_every_shard(docs.select("text").mapInArrow(_count_anchors(shards, geo), BLOCK_SCHEMA), shards)
        counted.groupBy("shard").applyInPandas(_keep_repeated(files, crowd), "shard int, n long").agg(F.sum("n")).collect()
        ranked = Ranked(files, shards, geo)
        around = with_every_shard(docs.mapInArrow(_surroundings(ranked), SURROUNDING_SCHEMA), 2 * shards)
        around.groupBy("shard").applyInPandas(_settle(files, geo, shards), "shard int, n long").agg(F.sum("n")).collect()
    return ranked


def removed_bytes(ranked: Ranked, ids: np.ndarray, data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """True for each byte of the slice that goes."""
    geo = ranked.geo
    pos, names, doc, around, (starts, owner, strings) = ranked.repeated(ta.prefix_sums(data, False), off)
    change = np.zeros(len(data) + 1, np.int64)
    order = np.lexsort((around, shard_of(names, ranked.shards)))
    pos, names, doc, around = (x[order] for x in (pos, names, doc, around))
    begin = pos - geo.starts + 1
    at = by_shard(shard_of(names, ranked.shards), ranked.shards)
    for s in np.flatnonzero(np.diff(at)).tolist():
        part = np.arange(at[s], at[s + 1])
        place = look_up(ranked.files.read(f"single-{s}", U64), around[part])
        if (place >= 0).any():
            earlier = part[(place >= 0) & (ranked.files.read(f"single_ids-{s}", np.int64)[place] < ids[doc[part]])]
            lo, hi = np.maximum(begin[earlier], off[doc[earlier]]), np.minimum(begin[earlier] + geo.around, off[doc[earlier] + 1])
            np.add.at(change, lo, 1)
            np.add.at(change, hi, -1)
        place = look_up(ranked.files.read(f"many-{s}", U64), around[part])
        here = part[place >= 0]
        if len(here):
            least = ranked.files.read(f"many_ids-{s}", np.int64).reshape(-1, geo.starts)[place[place >= 0]]
            row, k = np.nonzero(least < ids[doc[here]][:, None])
            np.add.at(change, begin[here[row]] + k, 1)
            np.add.at(change, begin[here[row]] + k + geo.span, -1)
    order = np.argsort(strings, kind="stable")
    at = by_shard(shard_of(strings[order], ranked.shards), ranked.shards)
    for s in np.flatnonzero(np.diff(at)).tolist():
        part = order[at[s] : at[s + 1]]
        place = look_up(ranked.files.read(f"strings-{s}", U64), strings[part])
        here = part[place >= 0]
        if len(here):
            later = here[ranked.files.read(f"string_ids-{s}", np.int64)[place[place >= 0]] < ids[owner[here]]]
            np.add.at(change, starts[later], 1)
            np.add.at(change, starts[later] + geo.span, -1)
    return np.cumsum(change)[:-1] > 0


def _strip(ranked: Ranked, with_text: bool):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in ta.slices(batches, limit=SLICE):
            gone = removed_bytes(ranked, _ids(batch), data, off)
            edge = gone.copy()
            edge[1:] &= ~gone[:-1]
            inner = off[1:-1]
            inner = inner[inner < len(data)]
            edge[inner] = gone[inner]
            n_gone, n_spans = (np.concatenate([[0], np.cumsum(x)])[off] for x in (gone, edge))
            kept = [data[a:b][~gone[a:b]].tobytes() for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
            cols = [batch.column(0), pa.array(np.diff(off), pa.int64()), pa.array(np.diff(n_gone), pa.int64()), pa.array(np.diff(n_spans), pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(kept, pa.binary())] if with_text else cols, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 5 + with_text])

    return run


def strip_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", geo: Geometry | None = None, with_text: bool = False, crowd: int = CROWD) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, the kept bytes."""
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    ranked = rank_positions(rows, geo or Geometry(), crowd)
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    return rows.mapInArrow(_strip(ranked, with_text), schema + (", kept binary" if with_text else ""))
