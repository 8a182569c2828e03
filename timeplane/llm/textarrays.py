"""Numpy views of Arrow text: bytes, tokens, 64-bit token names. Nulls count as empty texts.

Everything here works on slices of bounded size, so memory follows ``SLICE_BYTES`` and the longest single
document, never the partition.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 2 << 20
U64 = np.uint64

MULTIPLIER = 0x9E3779B97F4A7C15
INVERSE = pow(MULTIPLIER, -1, 1 << 64)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the whole word."""
    x = (x ^ (x >> U64(31))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(32))


def _byte_table(lower: bool) -> np.ndarray:
    codes = np.arange(256, dtype=U64)
    if lower:
        codes[65:91] += U64(32)
    return mix64((codes + U64(1)) * U64(0xD1342543DE82EF95))


_TABLES = {True: _byte_table(True), False: _byte_table(False)}
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_powers: dict[int, np.ndarray] = {}
PLACES = 256


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64; grown on demand and kept."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), U64(base), dtype=U64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        if n <= 8 * SLICE_BYTES:
            _powers[base] = have
    return have[:n]


def forget_powers() -> None:
    """Drops what is beyond a usual slice."""
    for base in [b for b, kept in _powers.items() if len(kept) > SLICE_BYTES + (SLICE_BYTES >> 2)]:
        del _powers[base]


def prefix_sums(data: np.ndarray, lower: bool) -> np.ndarray:
    """Running polynomial sums: a substring's name is a difference of two, scaled back to its start. For short substrings
    only: over a thousand letters and more, regular patterns could meet modulo 2**64."""
    n = len(data)
    out = np.zeros(n + 1, dtype=U64)
    np.cumsum(_TABLES[lower][data] * powers(MULTIPLIER, n), out=out[1:])
    return out


def byte_numbers(data: np.ndarray) -> np.ndarray:
    return _TABLES[False][data]


def finished(scaled: np.ndarray, lengths) -> np.ndarray:
    """Names from sums that are scaled to begin at place 0, and lengths."""
    return mix64(scaled + np.asarray(lengths).astype(U64) * U64(0xA24BAED4963EE407))


def finished_rows(rows: np.ndarray) -> np.ndarray:
    """span_names of whole rows of bytes."""
    return finished((byte_numbers(rows) * powers(MULTIPLIER, rows.shape[1])).sum(axis=1, dtype=U64), rows.shape[1])


def span_names(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit names of the byte spans [starts, ends)."""
    inverse = powers(INVERSE, len(sums))
    return finished((sums[ends] - sums[starts]) * inverse[starts], ends - starts)


def run_names(sums: np.ndarray, width: int) -> np.ndarray:
    """span_names of all spans of ``width`` bytes, in order, with fewer copies."""
    out = sums[width:] - sums[:-width]
    out *= powers(INVERSE, len(sums))[: len(out)]
    out += U64(width * 0xA24BAED4963EE407 % (1 << 64))
    return mix64(out)


def as_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts together and the n+1 offsets."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not (pa.types.is_string(column.type) or pa.types.is_large_string(column.type)):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = pc.fill_null(column, "")
    _, offsets, data = column.buffers()
    width = np.int32 if pa.types.is_string(column.type) else np.int64
    off = np.frombuffer(offsets, dtype=width)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Record batches cut so that each holds about ``limit`` bytes of text (a longer document stands alone)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        data, off = as_bytes(batch.column(batch.schema.names.index(text)))
        i = 0
        while i < batch.num_rows:
            j = max(i + 1, int(np.searchsorted(off, off[i] + limit, side="right")) - 1)
            j = min(j, batch.num_rows)
            yield batch.slice(i, j - i), data[off[i] : off[j]], off[i : j + 1] - off[i]
            i = j


def words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs of non-space bytes, which never cross documents, and each document's first word."""
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(off), np.int64)
    solid = ~_SPACE[data]
    inner = off[1:-1]
    before = np.empty(n, bool)
    before[0], before[1:] = False, solid[:-1]
    before[inner[inner < n]] = False
    starts = np.flatnonzero(solid & ~before)
    after = np.empty(n, bool)
    after[-1], after[:-1] = False, solid[1:]
    after[inner[inner > 0] - 1] = False
    ends = np.flatnonzero(solid & ~after) + 1
    return starts, ends, np.searchsorted(starts, off)


@functools.cache
def _placed(lower: bool) -> np.ndarray:
    """A number for each place (modulo PLACES) and byte."""
    codes = np.arange(256, dtype=U64)
    if lower:
        codes[65:91] += U64(32)
    places = mix64(np.arange(1, PLACES + 1, dtype=U64) * U64(0x9E3779B97F4A7C15))
    return mix64(places[:, None] + mix64(codes * U64(0xD1342543DE82EF95) + U64(1))).ravel()


def word_names(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool) -> np.ndarray:
    """64-bit names of spans that don't overlap, in order, none of them empty.

    A name is a sum of numbers picked by byte and place, so no regular pattern in long spans makes two sums equal;
    different spans share a name with the chance of random 64-bit numbers.
    """
    if not len(starts):
        return np.zeros(0, U64)
    lengths = ends - starts
    total = int(lengths.sum())
    kind = np.int32 if max(total, len(data)) < 1 << 31 else np.int64
    heads = np.cumsum(lengths) - lengths
    at = np.arange(total, dtype=kind)
    bytes_ = data if total == len(data) else data[at + np.repeat((starts - heads).astype(kind), lengths)]
    at -= np.repeat(heads.astype(kind), lengths)
    values = _placed(lower)[((at & (PLACES - 1)) << 8) | bytes_]
    if int(lengths.max()) > PLACES:
        rounds = mix64(np.arange(int(lengths.max()) // PLACES + 1, dtype=U64) + U64(0x632BE59BD9B4E019)) | U64(1)
        rounds[0] = 1  # words of up to PLACES bytes have one name, whatever else is in the slice
        values *= rounds[at >> 8]
    return mix64(np.add.reduceat(values, heads) + lengths.astype(U64) * U64(0xA24BAED4963EE407))


def shingle_names(names: np.ndarray, first: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Names of every run of ``width`` words inside one document, with the document's index.

    A document of fewer words gives its whole sequence as one shingle; one without words gives none.
    """
    counts = np.diff(first)
    keys = powers(0xC2B2AE3D27D4EB4F, width + 1)[1:]
    n_runs = np.where(counts >= width, counts - width + 1, 0)
    doc = np.repeat(np.arange(len(counts)), n_runs)
    at = np.arange(n_runs.sum()) - np.repeat(np.cumsum(n_runs) - n_runs, n_runs) + np.repeat(first[:-1], n_runs)
    total = np.zeros(len(at), dtype=U64)
    for k in range(width):
        total += names[at + k] * keys[k]
    short = np.flatnonzero((counts > 0) & (counts < width))
    extra = [np.sum(names[first[d] : first[d + 1]] * keys[: counts[d]], dtype=U64) + U64(int(counts[d])) for d in short]
    return mix64(np.concatenate([total, np.array(extra, dtype=U64)])), np.concatenate([doc, short])


def sums_by_document(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of the values (rows of numbers) of each document; they don't depend on how documents are sliced."""
    out = np.zeros((len(first) - 1, *values.shape[1:]), values.dtype)
    full = np.flatnonzero(np.diff(first) > 0)
    if len(full):
        out[full] = np.add.reduceat(values, first[full], axis=0)
    return out


def take_ranges(flat: np.ndarray, begins: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """flat[begins[0]:begins[0]+lengths[0]], then the next range, and so on, as one array."""
    total = int(lengths.sum())
    if not total:
        return flat[:0]
    out = np.cumsum(lengths)
    return flat[np.arange(total) + np.repeat(begins - (out - lengths), lengths)]
