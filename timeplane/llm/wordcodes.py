"""Ids of whole texts by way of their distinct words.

A text's ids are the joined ids of its words wherever a coder never looks across white space. Each slice names its
words by 64 bits, codes only names that the worker has not met, and gathers the flat ids by index arithmetic.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import chain

import numpy as np

from timeplane.llm import textarrays as ta


PORTION = 4000
_memos: dict[tuple, WordMemo] = {}


def worker_memo(key: tuple, make: Callable[[], Callable[[list[str]], list]]) -> WordMemo:
    """The memo of this worker process for a coder; tasks that the process runs later find it filled."""
    if key not in _memos:
        _memos[key] = WordMemo(make())
    return _memos[key]


class Slots:
    """Numbers of 64-bit names in the order of their first coming, in sorted arrays: 12 bytes a name."""

    def __init__(self):
        self.names, self.slots = np.zeros(0, np.uint64), np.zeros(0, np.int32)

    def __len__(self) -> int:
        return len(self.names)

    def find(self, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Slots of ascending distinct names, -1 for new ones, and where these belong."""
        if not len(self.names):
            return np.full(len(names), -1, np.int64), np.zeros(len(names), np.int64)
        at = np.searchsorted(self.names, names)
        inside = np.minimum(at, len(self.names) - 1)
        return np.where(self.names[inside] == names, self.slots[inside], -1).astype(np.int64), at

    def add(self, names: np.ndarray, at: np.ndarray) -> np.ndarray:
        new = np.arange(len(self.names), len(self.names) + len(names))
        self.slots = np.insert(self.slots, at, new.astype(np.int32))
        self.names = np.insert(self.names, at, names)
        return new


def grown(array: np.ndarray, n: int) -> np.ndarray:
    """The array with room for n items and a half more, if it has less."""
    if n <= len(array):
        return array
    out = np.zeros((n + n // 2, *array.shape[1:]), array.dtype)
    out[: len(array)] = array
    return out


class WordMemo:
    """Flat ids of the words met so far, forgotten as a whole when it holds ``most`` words or 8 times as many ids."""

    def __init__(self, code: Callable[[list[str]], list], most: int = 1_000_000):
        self.code, self.most = code, most
        self._clear()

    def _clear(self) -> None:
        self.slots, self.used = Slots(), 0
        self.flat, self.begin, self.length = np.zeros(1 << 16, np.uint32), np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int32)

    def _learn(self, raw: bytes, starts: list[int], ends: list[int]) -> None:
        """Codes the words that take the next slots."""
        n = len(self.slots) - len(starts)
        self.begin, self.length = grown(self.begin, len(self.slots)), grown(self.length, len(self.slots))
        for lo in range(0, len(starts), PORTION):
            coded = self.code([raw[a:b].decode("utf-8") for a, b in zip(starts[lo : lo + PORTION], ends[lo : lo + PORTION], strict=True)])
            lengths = np.fromiter(map(len, coded), np.int64, len(coded))
            total = int(lengths.sum())
            self.flat = grown(self.flat, self.used + total)
            self.flat[self.used : self.used + total] = np.fromiter(chain.from_iterable(coded), np.uint32, total)
            here = slice(n + lo, n + lo + len(coded))
            self.begin[here], self.length[here] = self.used + np.cumsum(lengths) - lengths, lengths
            self.used += total

    def ids(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all words in order, and how many each word has."""
        if len(self.slots) > self.most or self.used > 8 * self.most:
            self._clear()
        distinct, first, inverse = np.unique(names, return_index=True, return_inverse=True)
        slots, at = self.slots.find(distinct)
        new = np.flatnonzero(slots < 0)
        if len(new):
            slots[new] = self.slots.add(distinct[new], at[new])
            self._learn(data.tobytes(), starts[first[new]].tolist(), ends[first[new]].tolist())
        slots = slots[inverse]
        lengths = self.length[slots].astype(np.int64)
        return ta.take_ranges(self.flat, self.begin[slots], lengths), lengths
