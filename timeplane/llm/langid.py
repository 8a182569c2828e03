"""Language identification by words first, then shorter and shorter character runs.

Learning counts words and character runs per language over a sample of labelled documents of a stated size
(``train_docs``, picked by a hash of the id, so the same rows at every run). Every word and run of the sample is
kept, by its 64-bit name, in sorted arrays in the shared folder that workers map; the driver gets a few sums. A known
word adds its log frequency in every language. In an unknown word each position takes the longest known run of at most
``longest`` characters that begins there, and falls back to shorter ones until a known run is found.

Defined results: a null text, an empty text and a text without a letter are ``und`` with score 0, as is every text
when nothing could be learned; ties go to the first language by name; the score is the share of the winner in the
softmax of the languages' sums; texts of any length are read whole; repeated rows are predicted each on its own.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.store import SharedArrays, by_shard, look_up, pack_sorted, planes, shard_of, sum_by_key, unpack_sorted, unplanes, with_every_shard
from timeplane.llm.wordcodes import Slots, grown
from timeplane.llm.workers import lean, small_batches
from timeplane.plans.lineage import cut

U64 = np.uint64
UNKNOWN = "und"
# When a text counts as written in one of the learned languages, see keep_identified.
FEW_WORDS, KNOWN_SHARE, CLEAR_LEAD = 5, 0.25, 2.0
_SEPARATOR = np.ones(256, dtype=bool)
_SEPARATOR[[*range(65, 91), *range(97, 123), *range(128, 256)]] = False


def held_out(id_col: str, parts: int, part: int) -> Column:
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(parts)) == part


def letter_words(data: np.ndarray, off: np.ndarray):
    """Runs of letters (bytes beyond ASCII count as letters), per document."""
    blank = np.where(_SEPARATOR[data], np.uint8(32), data)
    return ta.words(blank, off)


def _encoded(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of the texts laid end to end, the place of each code point (and of the end), code points of each text."""
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    return data, np.append(np.flatnonzero((data & 0xC0) != 0x80), len(data)), np.fromiter(map(len, texts), np.int64, len(texts))


def word_names(texts: list[str]) -> np.ndarray:
    data, places, sizes = _encoded(texts)
    upto = places[np.concatenate([[0], np.cumsum(sizes)])]
    return ta.word_names(data, upto[:-1], upto[1:], False)


def run_names(texts: list[str], longest: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each length, longest first: the word each run of a marked word stands in, its place, and the run's name."""
    data, places, sizes = _encoded([f"^{word}$" for word in texts])
    sums = ta.prefix_sums(data, False)
    word = np.repeat(np.arange(len(sizes)), sizes)
    left = np.repeat(np.cumsum(sizes), sizes) - np.arange(len(word))
    for n in range(longest, 0, -1):
        at = np.flatnonzero(left >= max(n, 2))  # no run is the end mark alone
        yield word[at], at, ta.span_names(sums, places[at], places[at + n])


@dataclass
class Table:
    """Counts by language of named parts, in shards that are one sorted array laid end to end."""

    files: SharedArrays
    kind: str
    shards: int
    totals: np.ndarray

    def logs(self, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which names are known, and their log frequencies (0 for unknown ones)."""
        order = np.argsort(names)
        wanted = names[order]
        at = by_shard(shard_of(wanted, self.shards), self.shards)
        known, out = np.zeros(len(names), bool), np.zeros((len(names), len(self.totals)))
        for s in np.flatnonzero(np.diff(at)):
            part = slice(at[s], at[s + 1])
            place = look_up(self.files.read(f"{self.kind}-{s}", U64), wanted[part])
            hit = place >= 0
            if hit.any():
                counts = self.files.read(f"{self.kind}_counts-{s}", np.int64).reshape(-1, len(self.totals))[place[hit]]
                known[order[part][hit]] = True
                out[order[part][hit]] = np.log((counts + 0.25) / self.totals)
        return known, out


@dataclass
class Model:
    langs: list[str]
    words: Table
    runs: Table
    longest: int

    def unknown_words(self, words: list[str]) -> np.ndarray:
        sums, slots, taken = np.zeros((len(words), len(self.langs))), np.zeros(len(words)), None
        for word, at, names in run_names(words, self.longest):
            if taken is None:
                taken = np.zeros(sum(map(len, words)) + 2 * len(words), bool)
            free = ~taken[at]
            word, at = word[free], at[free]
            known, logs = self.runs.logs(names[free])
            taken[at[known]] = True
            slots += np.bincount(word[known], minlength=len(words))
            for k in range(len(self.langs)):
                sums[:, k] += np.bincount(word[known], logs[known, k], len(words))
        return sums / np.maximum(slots, 1)[:, None]

    def score_words(self, texts: list[str]) -> np.ndarray:
        return self.scores_and_known(texts)[0]

    def scores_and_known(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """A row of scores for each word, and whether the word itself was learned."""
        texts = [word.lower() for word in texts]
        known, out = self.words.logs(word_names(texts))
        rest = np.flatnonzero(~known)
        if len(rest):
            out[rest] = self.unknown_words([texts[i] for i in rest])
        return out, known


def _count_parts(longest: int, shards: int):
    def blocks(lang: str, kind: str, names: np.ndarray, counts: np.ndarray) -> Iterator[tuple]:
        names, counts = sum_by_key(names, counts)
        at = by_shard(shard_of(names, shards), shards)
        for s in np.flatnonzero(np.diff(at)).tolist():
            yield kind, s, lang, pack_sorted(names[at[s] : at[s + 1]]), planes(counts[at[s] : at[s + 1]])

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in ta.slices(batches):
            langs = batch.column(batch.schema.names.index("lang")).to_pylist()
            starts, ends, first = letter_words(data, off)
            raw = data.tobytes()
            words: dict[str, Counter] = {}
            for d, lang in enumerate(langs):
                own = slice(first[d], first[d + 1])
                words.setdefault(lang, Counter()).update(raw[a:b].decode().lower() for a, b in zip(starts[own].tolist(), ends[own].tolist(), strict=True))
            rows = []
            for lang, found in words.items():
                if not found:
                    continue
                counts = np.fromiter(found.values(), np.int64, len(found))
                rows.extend(blocks(lang, "w", word_names(list(found)), counts))
                each = list(run_names(list(found), longest))
                rows.extend(blocks(lang, "r", np.concatenate([names for _, _, names in each]), np.concatenate([counts[word] for word, _, _ in each])))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.string(), pa.int32(), pa.string(), pa.binary(), pa.binary()), strict=True)], PART_COLUMNS)

    return run


PART_COLUMNS = ["kind", "shard", "lang", "names", "counts"]


def _write_parts(files: SharedArrays, langs: list[str]):
    """A shard's words and its runs, one after the other; either may be empty."""

    def write(shard: int, kind: str, blocks: pd.DataFrame) -> tuple:
        by_lang = {}
        for lang, own in blocks.groupby("lang"):
            by_lang[lang] = sum_by_key(np.concatenate([unpack_sorted(b) for b in own["names"]]), np.concatenate([unplanes(b, np.int64) for b in own["counts"]]))
        names = np.unique(np.concatenate([np.zeros(0, U64), *[n for n, _ in by_lang.values()]]))
        grid = np.zeros((len(names), len(langs)), np.int64)
        for lang, (own, counts) in by_lang.items():
            grid[np.searchsorted(names, own), langs.index(lang)] = counts
        files.write(f"{kind}-{shard}", names)
        files.write(f"{kind}_counts-{shard}", grid)
        return kind, len(names), grid.sum(axis=0).tolist()

    @lean
    def run(key: tuple, blocks: pd.DataFrame) -> pd.DataFrame:
        rows = [write(int(key[0]), kind, blocks[blocks["kind"] == kind]) for kind in ("w", "r")]
        return pd.DataFrame(rows, columns=["kind", "n", "totals"])

    return run


def learn(labelled: DataFrame, train_docs: int = 8000, longest: int = 4) -> Model:
    """labelled: doc_id, text, lang. All that reaches the driver is the languages and a few sums for each shard."""
    spark = labelled.sparkSession
    small_batches(spark)
    usable = labelled.filter("lang is not null and text is not null")
    n = usable.count()
    cells = 1 << 20
    share = min(cells, max(1, -(-train_docs * cells // max(n, 1))))
    sample = usable.filter(F.pmod(F.xxhash64("doc_id"), F.lit(cells)) < share).select("lang", "text")
    files = SharedArrays.create(spark, "languages")
    shards = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    parts = cut(sample.mapInArrow(_count_parts(longest, shards), "kind string, shard int, lang string, names binary, counts binary"))
    langs = sorted(r["lang"] for r in parts.select("lang").distinct().collect())
    sizes = with_every_shard(parts, shards).groupBy("shard").applyInPandas(_write_parts(files, langs), "kind string, n long, totals array<long>").collect()

    def table(kind: str) -> Table:
        own = [r for r in sizes if r["kind"] == kind]
        totals = np.sum([r["totals"] for r in own], axis=0) if own else np.zeros(len(langs))
        return Table(files, kind, shards, totals + 0.25 * sum(r["n"] for r in own))

    return Model(langs, table("w"), table("r"), longest)


def _predicted(model: Model, batches: Iterator[pa.RecordBatch], text_col: str, most: int = 300_000) -> Iterator[tuple[pa.RecordBatch, list[str], np.ndarray, np.ndarray]]:
    """Slices of the batches with each row's language and score, and whether these can be relied on."""
    n_langs = len(model.langs)
    slots, grid = Slots(), np.zeros((1 << 12, n_langs + 1))  # the last column: is the word a learned one
    for batch, data, off in ta.slices(batches, text_col):
        rows = batch.num_rows
        starts, ends, first = letter_words(data, off)
        sums = np.zeros((rows, n_langs + 1))
        if len(starts) and n_langs:
            if len(slots) > most:
                slots, grid = Slots(), np.zeros((1 << 12, n_langs + 1))
            names, at, inverse = np.unique(ta.word_names(data, starts, ends, lower=True), return_index=True, return_inverse=True)
            where, place = slots.find(names)
            new = np.flatnonzero(where < 0)
            if len(new):
                raw = data.tobytes()
                scores, known = model.scores_and_known([raw[a:b].decode() for a, b in zip(starts[at[new]].tolist(), ends[at[new]].tolist(), strict=True)])
                where[new] = slots.add(names[new], place[new])
                grid = grown(grid, len(slots))
                grid[where[new], :-1], grid[where[new], -1] = scores, known
            sums = ta.sums_by_document(grid[where[inverse]], first)
        sums, n_known, n_words = sums[:, :-1], sums[:, -1], np.diff(first)
        ascii_letter = np.concatenate([[0], np.cumsum((data | 32) - 97 < 26)])
        has = ascii_letter[off[1:]] > ascii_letter[off[:-1]]
        for d in np.flatnonzero(~has & (np.diff(first) > 0)):
            has[d] = any(c.isalpha() for c in data[off[d] : off[d + 1]].tobytes().decode())
        if n_langs:
            best = sums.argmax(axis=1)
            share = 1 / np.exp(np.minimum(sums - sums[np.arange(rows), best][:, None], 0)).sum(axis=1)
            pred = [model.langs[b] if h else UNKNOWN for b, h in zip(best.tolist(), has.tolist(), strict=True)]
            score = np.where(has, share, 0.0)
            ahead = np.diff(np.sort(sums, axis=1)[:, -2:], axis=1)[:, 0] if n_langs > 1 else np.full(rows, np.inf)
            sure = has & ((n_words < FEW_WORDS) | (n_known >= KNOWN_SHARE * n_words) | (ahead >= CLEAR_LEAD * n_words))
        else:
            pred, score, sure = [UNKNOWN] * rows, np.zeros(rows), has
        yield batch, pred, score, sure


def _predict(shipped):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, pred, score, _ in _predicted(shipped.value, batches, "text"):
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return run


def keep_identified(docs: DataFrame, model: Model, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows whose language can be told; no join and no shuffle. Where the language column is null, the prediction
    takes its place; all else stays as it is.

    Rejected are texts without a letter, and texts of ``FEW_WORDS`` words or more in none of the learned languages: less
    than ``KNOWN_SHARE`` of their words were learned, and the best language is less than ``CLEAR_LEAD`` nats a word
    ahead of the next (which languages written without spaces are). Where nothing could be learned, every text with a
    letter stays.
    """
    small_batches(docs.sparkSession)
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, pred, _, sure in _predicted(shipped.value, batches, text_col):
            if lang_col in batch.schema.names:
                at = batch.schema.names.index(lang_col)
                told = pa.array([None if p == UNKNOWN else p for p in pred], pa.string()).cast(batch.column(at).type)
                batch = batch.set_column(at, batch.schema.field(at), pc.if_else(pc.is_null(batch.column(at)), told, batch.column(at)))
            yield batch.filter(pa.array(sure, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", parts: int = 4, part: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row; only the text is an input of the prediction."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(held_out(id_col, parts, part), F.lit(False)).alias("held_out"), F.col("text"))
    return rows.mapInArrow(_predict(shipped), "doc_id long, held_out boolean, lang_pred string, score double")


def identify(docs: DataFrame, parts: int = 4, part: int = 2, **bounds) -> DataFrame:
    """Learns from the documents outside the held-out part and predicts all of them."""
    return predict(docs, learn(docs.filter(F.coalesce(~held_out("doc_id", parts, part), F.lit(True))).select("doc_id", "text", "lang"), **bounds), "doc_id", parts, part)
