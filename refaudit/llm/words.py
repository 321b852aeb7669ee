"""Words of whole texts as integer arrays.

A word is a run of bytes other than 0x20 and 0x09-0x0D; UTF-8 never uses those bytes inside a
character, so splitting bytes equals splitting text. Lower-casing touches A-Z only.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterator
from itertools import count

import numpy as np

#: Python holds the words of at most so many bytes of text at a time (one longer text is held alone).
BLOCK_BYTES = 3 << 20
#: Distinct words remembered between blocks before the table starts anew.
TABLE_WORDS = 300_000


def utf8(text: str | bytes | None) -> bytes:
    return text if isinstance(text, bytes) else text.encode("utf-8", "surrogatepass") if isinstance(text, str) else b""


def blocks(texts: list, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, list[bytes]]]:
    """Runs of consecutive texts as UTF-8 (null as empty), each with the index of its first."""
    at, held, size = 0, [], 0
    for i, text in enumerate(texts):
        raw = utf8(text)
        if held and size + len(raw) > limit:
            yield at, held
            at, held, size = i, [], 0
        held.append(raw)
        size += len(raw)
    if held:
        yield at, held


class WordTable:
    """Numbers words as they come and holds one feature row for each, made by `describe` for new words."""

    def __init__(self, describe: Callable[[list[bytes]], np.ndarray], limit: int = TABLE_WORDS):
        self.describe, self.limit = describe, limit
        self._reset()

    def _reset(self) -> None:
        self.index: dict[bytes, int] = defaultdict(count().__next__)
        self.rows: np.ndarray | None = None
        self.used = 0

    def encode(self, raw: list[bytes], lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """(word numbers of all texts in a row, offsets of the texts in them)."""
        if len(self.index) > self.limit:
            self._reset()
        every: list[bytes] = []
        ends = [0]
        for text in raw:
            every += (text.lower() if lower else text).split()
            ends.append(len(every))
        ids = np.fromiter(map(self.index.__getitem__, every), np.int32, len(every))
        if len(self.index) > self.used:
            fresh = list(self.index)[self.used :]
            made = np.asarray(self.describe(fresh))
            if self.rows is None:
                self.rows = np.empty((max(1024, 2 * len(fresh)), *made.shape[1:]), made.dtype)
            elif len(self.index) > len(self.rows):
                grown = np.empty((2 * len(self.index), *made.shape[1:]), made.dtype)
                grown[: self.used] = self.rows[: self.used]
                self.rows = grown
            self.rows[self.used : len(self.index)] = made
            self.used = len(self.index)
        return ids, np.asarray(ends)

    def features(self, ids: np.ndarray) -> np.ndarray:
        return self.rows[ids] if len(ids) else np.empty((0, *(self.rows.shape[1:] if self.rows is not None else ())), self.rows.dtype if self.rows is not None else np.int64)


def owner(ends: np.ndarray) -> np.ndarray:
    """For each word the index of its text."""
    return np.repeat(np.arange(len(ends) - 1), np.diff(ends))


def per_text(values: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sums of `values` (words first) over each text, 0 for texts without words."""
    total = np.zeros((len(values) + 1, *values.shape[1:]), np.float64 if values.dtype.kind == "f" else np.int64)
    np.cumsum(values, axis=0, out=total[1:])
    return total[ends[1:]] - total[ends[:-1]]
