"""Encoding with a piece vocabulary by streaming Viterbi, and decoding.

The best segmentation maximises the sum of piece scores; of equal sums at a boundary the one whose last piece begins
first is kept. A character that no piece covers becomes its UTF-8 byte pieces. The text is read once from left to right
with scores and back pointers for the last ``longest`` positions, as no later piece can begin before them. Whenever
the paths back from all these positions meet in one boundary, ids up to there are final and leave.

A piece never holds a space mark behind another character (checked when the vocabulary is read), so all paths meet at
the first of each run of spaces. Ids between two such meeting points depend on the characters between them only;
each distinct stretch is therefore coded once per worker and remembered.

The public vocabulary at hand was made for pair merging: its scores are negative merge ranks. Ids here are the best
path under these scores, which is not what the merging library returns; decoding gives back the same text.

Defined results: a null or empty text has no ids; texts of any length are coded whole with memory for the longest
stretch without a meeting point; the mark U+2581 in a text is read as a space; rows that repeat are coded alike.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.wordcodes import worker_memo
from timeplane.llm.workers import lean, small_batches

MARK = "▁"


def model_path() -> str:
    from timeplane import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Vocabulary:
    def __init__(self, pieces: list[tuple[str, float]], byte_ids: dict[int, int]):
        """pieces: text and score by id, with "" for ids that text never gives; byte_ids: id of each byte piece."""
        self.ids = {p: (i, s) for i, (p, s) in enumerate(pieces) if p}
        if any(MARK in p.lstrip(MARK) for p in self.ids):
            raise ValueError("a piece holds a space mark behind another character")
        self.heads = {p[:n] for p in self.ids for n in range(1, len(p))}
        self.longest = max(map(len, self.ids), default=1)
        self.byte_ids = byte_ids
        self.scores = np.array([s for _, s in pieces] or [0.0])
        self.unknown = min((s for _, s in self.ids.values()), default=0.0) - 10.0
        text = [p.replace(MARK, " ").encode() for p, _ in pieces]
        for b, i in byte_ids.items():
            text[i] = bytes([b])
        self.text_len = np.fromiter(map(len, text), np.int64, len(text))
        self.text_at = np.cumsum(self.text_len) - self.text_len
        self.text = np.frombuffer(b"".join(text), np.uint8)

    @classmethod
    def read(cls, path: str) -> Vocabulary:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        hidden = lambda i: sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)
        byte_ids = {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}
        return cls([("" if hidden(i) else sp.id_to_piece(i), sp.get_score(i)) for i in range(n)], byte_ids)


class StreamingViterbi:
    """Feed characters in portions of any size; ``feed`` and ``finish`` return ids that are final."""

    def __init__(self, vocab: Vocabulary):
        self.v = vocab
        self.text = ""  # characters from the last commit on
        self.best: list[float] = [0.0]
        self.back: list[tuple[int, int]] = [(0, -1)]  # begin and id (-1: unknown character)
        self.done = 0  # positions whose outgoing pieces are settled

    def _settle(self, last: bool) -> None:
        v, text = self.v, self.text
        n = len(text)
        limit = n if last else n - v.longest
        ids, heads, best, back = v.ids, v.heads, self.best, self.back
        low = float("-inf")
        while len(best) <= n:
            best.append(low)
            back.append((0, -1))
        for i in range(self.done, max(limit, self.done)):
            here = best[i]
            for j in range(i + 1, min(n, i + v.longest) + 1):
                part = text[i:j]
                hit = ids.get(part)
                if hit is not None:
                    if here + hit[1] > best[j]:
                        best[j], back[j] = here + hit[1], (i, hit[0])
                if part not in heads:
                    break
            if here + v.unknown > best[i + 1]:
                best[i + 1], back[i + 1] = here + v.unknown, (i, -1)
        self.done = max(limit, self.done)

    def _ids(self, upto: int) -> list[int]:
        out: list[list[int]] = []
        j = upto
        while j > 0:
            i, piece = self.back[j]
            out.append([piece] if piece >= 0 else [self.v.byte_ids[b] for b in self.text[i:j].encode() if b in self.v.byte_ids])
            j = i
        return [x for part in reversed(out) for x in part]

    def _commit(self) -> list[int]:
        """All surviving paths lead through positions done .. done+longest that are reached; they meet in the lowest common one."""
        live = {j for j in range(self.done, min(self.done + self.v.longest, len(self.best) - 1) + 1) if j <= self.done or self.best[j] > float("-inf")}
        while len(live) > 1:
            top = max(live)
            live.discard(top)
            live.add(self.back[top][0])
        meet = live.pop()
        if not meet:
            return []
        ids = self._ids(meet)
        base = self.best[meet]
        self.text = self.text[meet:]
        self.best = [b - base for b in self.best[meet:]]
        self.back = [(0, -1)] + [(i - meet, p) for i, p in self.back[meet + 1 :]]
        self.done -= meet
        return ids

    def feed(self, text: str) -> list[int]:
        self.text += text
        self._settle(last=False)
        return self._commit() if self.done else []

    def finish(self) -> list[int]:
        self._settle(last=True)
        ids = self._ids(len(self.text))
        self.text, self.best, self.back, self.done = "", [0.0], [(0, -1)], 0
        return ids


def encode_stretch(coder: StreamingViterbi, text: str, portion: int = 256) -> list[int]:
    """Ids of one stretch; ``text`` already has marks for spaces."""
    if len(text) <= portion:
        coder.text = text
        return coder.finish()
    out: list[int] = []
    for at in range(0, len(text), portion):
        out += coder.feed(text[at : at + portion])
    return out + coder.finish()


def _marked(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A space before each text that is not empty."""
    full = np.diff(off) > 0
    out = np.full(len(data) + int(full.sum()), 32, dtype=np.uint8)
    shift = np.concatenate([[0], np.cumsum(full)])
    new_off = off + shift
    keep = np.ones(len(out), bool)
    keep[new_off[:-1][full]] = False
    out[keep] = data
    return out, new_off


def _stretches(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and each document's first of the stretches that begin at the first space of a run."""
    space = data == 32
    head = space.copy()
    head[1:] &= ~space[:-1]
    head[off[:-1][np.diff(off) > 0]] = True
    starts = np.flatnonzero(head)
    return starts, np.append(starts[1:], len(data)), np.searchsorted(starts, off)


def _stretch_coder(vocab: Vocabulary):
    coder = StreamingViterbi(vocab)
    return lambda parts: [encode_stretch(coder, p.replace(" ", MARK)) for p in parts]


def _encode(path: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = Vocabulary.read(path)
        memo = worker_memo(("pieces", path), lambda: _stretch_coder(vocab))
        for batch, data, off in ta.slices(batches):
            data, off = _marked(data, off)
            starts, ends, first = _stretches(data, off)
            ids, lengths = memo.ids(data, starts, ends, ta.word_names(data, starts, ends, lower=False)) if len(data) else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
            upto = np.concatenate([[0], np.cumsum(lengths)])[first]
            ids = ids.astype(np.int32)
            text = decode_bytes(vocab, ids)
            text_upto = np.concatenate([[0], np.cumsum(vocab.text_len[ids])])[upto]
            total = ta.sums_by_document(vocab.scores[ids], upto)
            same = [np.array_equal(text[text_upto[d] : text_upto[d + 1]], data[off[d] : off[d + 1]]) for d in range(batch.num_rows)]
            lists = pa.ListArray.from_arrays(pa.array(upto, pa.int32()), pa.array(ids, pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists, pa.array(np.diff(upto), pa.int64()), pa.array(total, pa.float64()), pa.array(same, pa.bool_())], ["doc_id", "ids", "n_ids", "score", "round_trip"])

    return run


def decode_bytes(vocab: Vocabulary, ids: np.ndarray) -> np.ndarray:
    return ta.take_ranges(vocab.text, vocab.text_at[ids], vocab.text_len[ids])


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """doc_id, ids, n_ids, score (sum of piece scores), round_trip (decoding gave the same bytes)."""
    small_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(_encode(path or model_path()), "doc_id long, ids array<int>, n_ids long, score double, round_trip boolean")


def _decode(path: str):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = Vocabulary.read(path)
        for batch in batches:
            texts = [None if ids is None else decode_bytes(vocab, np.array(ids, np.int64)).tobytes().decode("utf-8", "replace").removeprefix(" ") for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return run


def decode(coded: DataFrame, id_col: str = "doc_id", ids_col: str = "ids", path: str | None = None) -> DataFrame:
    """Texts of id lists; byte pieces that form no valid UTF-8 give replacement characters; null lists give null."""
    rows = coded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).cast("array<int>").alias("ids"))
    return rows.mapInArrow(_decode(path or model_path()), "doc_id long, text string")
