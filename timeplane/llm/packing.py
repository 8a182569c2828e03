"""Packing token sequences into windows by multiway differencing.

Every document becomes the ids of a public tokenizer and one end id. Full windows are cut off its front; what is
left, and never more than ``piece`` tokens of it at a time, is a piece to be packed. Pieces are dealt into lots of
at most ``lot`` pieces by the row's own number, so no lot depends on a key. In a lot the differencing method starts
from one partial partition a piece (that piece against empty windows), and again and again merges the two partial
partitions of largest imbalance, the largest window of one upon the smallest of the other. The first window count
that could hold the lot is tried; while a window is over capacity, the count rises by one.

Tokenising ends in a checkpoint that holds piece lengths and checksums, not ids, so no text or id is shuffled and a
lost executor can't change a lot.

Defined results: a null or empty text has the end id alone; a document of any length is cut; repeated rows are
packed each on its own; null ids stay null; of equal imbalances the part with the smaller number, that is the earlier row
or merge, goes first, and windows of equal sums keep their order; other columns are not looked at, whatever their names;
an empty table gives no rows.
"""

from __future__ import annotations

import heapq
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from timeplane.llm import textarrays as ta
from timeplane.llm.wordcodes import worker_memo
from timeplane.llm.workers import lean, small_batches
from timeplane.plans.lineage import cut

WINDOW = 4096
END_ID = 2


def tokenizer_path() -> str:
    from timeplane import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _word_coder(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks already fill the cores
    from tokenizers import Tokenizer

    coder = Tokenizer.from_file(path)
    return lambda words: [e.ids for e in coder.encode_batch_fast(words, add_special_tokens=False)]


def _piece_rows(path: str, id_col: str, text_col: str, window: int, piece: int, end_id: int):
    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = worker_memo(("tokenizer", path), lambda: _word_coder(path))
        for batch, data, off in ta.slices(batches, text_col):
            starts, ends, first = ta.words(data, off)
            ids, lengths = memo.ids(data, starts, ends, ta.word_names(data, starts, ends, lower=False))
            upto = np.concatenate([[0], np.cumsum(lengths)])[first]
            rows: list[tuple] = []
            for d, doc in enumerate(batch.column(batch.schema.names.index(id_col)).to_pylist()):
                own = np.append(ids[upto[d] : upto[d + 1]], end_id).astype("<u4")
                full = len(own) // window * window
                for a in [*range(0, full, window), *range(full, len(own), piece)]:
                    b = min(a + (window if a < full else piece), len(own))
                    rows.append((doc, a, b - a, zlib.crc32(own[a:b].tobytes()), len(own)))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return run


def differencing(sizes: np.ndarray, windows: int) -> np.ndarray:
    """Window of each item after multiway differencing.

    A partial partition is its window sums in falling order and, once merged, which window of each part became which
    of its own; members are only worked out at the end, from the last merge back.
    """
    n = len(sizes)
    single = np.zeros(windows, dtype=np.int64)
    back = np.arange(windows)[::-1]
    sums: dict[int, np.ndarray] = {}
    merges: list[tuple[int, int, np.ndarray]] = []
    heap = [(-int(s), i) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    while len(heap) > 1:
        _, i = heapq.heappop(heap)
        _, j = heapq.heappop(heap)
        a, b = sums.pop(i, None), sums.pop(j, None)
        if a is None:
            a = single.copy()
            a[0] = sizes[i]
        if b is None:
            b = single.copy()
            b[0] = sizes[j]
        both = a + b[::-1]
        order = np.argsort(-both, kind="stable")
        both = both[order]
        merges.append((i, j, order))
        sums[n + len(merges) - 1] = both
        heapq.heappush(heap, (-int(both[0] - both[-1]), n + len(merges) - 1))
    out = np.zeros(n, dtype=np.int64)
    places: dict[int, np.ndarray] = {heap[0][1]: np.arange(windows)} if heap else {}
    for k in range(len(merges) - 1, -1, -1):
        i, j, order = merges[k]
        where = np.empty(windows, dtype=np.int64)  # final window of each window before the sort of merge k
        where[order] = places.pop(n + k)
        for part, place in ((i, where), (j, where[back])):
            if part < n:
                out[part] = place[0]
            else:
                places[part] = place
    return out


def pack_lot(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Window of each item, none over ``capacity``; the count of windows rises until differencing fits."""
    windows = max(1, -(-int(sizes.sum()) // capacity))
    while len(sizes):
        packed = differencing(sizes, windows)
        if int(np.bincount(packed, weights=sizes).max()) <= capacity:
            return packed
        windows += 1
    return np.zeros(0, np.int64)


def _pack(window: int):
    @lean
    def run(key: tuple, lot: pd.DataFrame) -> pd.DataFrame:
        lot = lot.sort_values("row").reset_index(drop=True)
        sizes = lot["length"].to_numpy()
        whole = np.flatnonzero(sizes >= window)
        part = np.flatnonzero(sizes < window)
        which, at = np.zeros(len(lot), np.int64), np.zeros(len(lot), np.int64)
        which[whole] = np.arange(len(whole))
        which[part] = len(whole) + np.unique(pack_lot(sizes[part], window), return_inverse=True)[1]
        order = np.argsort(which, kind="stable")
        ends = np.cumsum(sizes[order])
        head = np.flatnonzero(np.diff(which[order], prepend=-1))
        at[order] = ends - sizes[order] - np.repeat((ends - sizes[order])[head], np.diff(np.append(head, len(order))))
        lot["sequence_id"] = (int(key[0]) << 20) + which
        lot["offset"] = at
        return lot[["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]]

    return run


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, piece: int = 1024, lot: int = 2048, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    small_batches(docs.sparkSession)
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    pieces = rows.mapInArrow(_piece_rows(path or tokenizer_path(), "doc_id", "text", window, piece, end_id), schema)
    pieces = pieces.withColumn("row", F.monotonically_increasing_id()).transform(cut)
    lots = max(1, -(-pieces.count() // lot))
    dealt = pieces.withColumn("lot", F.pmod(F.xxhash64("row"), F.lit(lots)))
    out = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return dealt.groupBy("lot").applyInPandas(_pack(window), out)
