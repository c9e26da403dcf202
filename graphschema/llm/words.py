"""Words of a batch of texts as arrays: places and 64-bit hashes of words, prefixes and runs, without a loop over words."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once, unless one text is longer: bounds the arrays of a worker.
BYTES_AT_ONCE = 1_000_000

_P = np.uint64(0x9E6C63D0876A9A35)  # odd, so invertible modulo 2**64
_P_INVERSE = np.uint64(pow(int(_P), -1, 1 << 64))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_NOT_LETTER = np.ones(256, bool)
_NOT_LETTER[list(range(97, 123)) + list(range(128, 256))] = False
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, BYTES_AT_ONCE + 1)
        one = np.ones(1, np.uint64)
        _powers[:] = [np.concatenate([one, np.cumprod(np.full(size, p, np.uint64))]) for p in (_P, _P_INVERSE)]
    return _powers[0], _powers[1]


@dataclass
class Words:
    """starts, ends: bytes of each word in data; first: of each document, its first word, and the number of words last."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray
    _sums: np.ndarray
    _inverse: np.ndarray

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    def hashes(self, longest: int | None = None) -> np.ndarray:
        """Hash of every word, or of its first `longest` bytes."""
        ends = self.ends if longest is None else np.minimum(self.ends, self.starts + longest)
        return mix((self._sums[ends] - self._sums[self.starts]) * self._inverse[self.starts])

    def text(self, a: int, b: int) -> bytes:
        """Words a..b-1 joined by one space."""
        data = self.data
        return b" ".join([data[s:e].tobytes() for s, e in zip(self.starts[a:b].tolist(), self.ends[a:b].tolist())])


def runs(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of every n neighbouring words; they may cross documents, see run_ok()."""
    total = np.zeros(max(0, len(hashes) - n + 1), np.uint64)
    for k in range(n):
        total = total * _P + hashes[k : k + len(total)]
    return mix(total)


def run_ok(words: Words, n: int) -> np.ndarray:
    """Of every start of runs(): does the run stay in one document?"""
    size = max(0, len(words.starts) - n + 1)
    ok = np.ones(size, bool)
    for stop in words.first[1:-1]:  # one step for each document
        ok[max(0, stop - n + 1) : stop] = False
    return ok


def slices(column: pa.Array) -> Iterator[tuple[int, int]]:
    """(first, stop) rows with about BYTES_AT_ONCE bytes."""
    sizes = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_string(column.type) else np.int64)[column.offset : column.offset + len(column) + 1]
    at = 0
    while at < len(column):
        stop = max(at + 1, int(np.searchsorted(sizes, sizes[at] + BYTES_AT_ONCE, side="right")) - 1)
        yield at, min(stop, len(column))
        at = stop


def words_of(column: pa.Array, letters: bool = False, lower: bool = False) -> Words:
    """Words of a string array (null: none): runs of non-white-space bytes, or of lower-case letters and non-ASCII bytes."""
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None and len(column) else np.zeros(0, np.uint8)
    offsets = offsets - offsets[0] if len(offsets) else np.zeros(1, np.int64)
    if lower:
        data = _LOWER[data]
    inside = ~(_NOT_LETTER if letters else _SPACE)[data]
    n = len(data)
    before = np.zeros(n + 1, bool)
    before[1:] = inside
    here = np.zeros(n + 1, bool)
    here[:-1] = inside
    edge = np.zeros(n + 1, bool)  # a document begins here
    edge[offsets] = True
    starts = np.flatnonzero(here & (~before | edge))
    ends = np.flatnonzero(before & (~here | edge))
    first = np.searchsorted(starts, offsets)
    powers, inverse = _tables(n + 1)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * powers[:n], out=sums[1:])
    return Words(data, starts, ends, first, sums, inverse)
