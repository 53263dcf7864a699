"""Words, lines and hashes of whole Arrow string columns, by numpy over UTF-8 bytes.

White space, ASCII letters and the ASCII punctuation of the contracts are single bytes of
UTF-8 and never part of a longer character, so byte classes find exact word limits. A batch
is worked on in blocks of a few MB (one document at least), which bounds memory."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa

BLOCK = 1 << 21
_GOLD, _M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BASE = 0xD1342543DE82EF95


def byte_class(*ranges: tuple[int, int]) -> np.ndarray:
    """A table of 256 booleans, true inside the given inclusive ranges."""
    t = np.zeros(256, bool)
    for low, high in ranges:
        t[low : high + 1] = True
    return t


NOT_SPACE = ~byte_class((0x20, 0x20), (0x09, 0x0D))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    return x ^ (x >> np.uint64(31))


@lru_cache(1)
def _letters() -> np.ndarray:
    return mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * _GOLD)


_powers: list[np.ndarray] = []


def _powers_to(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, BLOCK + (BLOCK >> 2))
        out = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            with np.errstate(over="ignore"):
                out.append(np.multiply.accumulate(p))
        _powers[:] = out
    return _powers[0], _powers[1]


@dataclass
class Block:
    """Rows [first, last) of a batch: their bytes and where each row begins in them."""

    first: int
    last: int
    data: np.ndarray
    starts: np.ndarray

    @property
    def rows(self) -> int:
        return self.last - self.first

    def prefix(self) -> np.ndarray:
        n = len(self.data)
        out = np.zeros(n + 1, np.uint64)
        np.cumsum(_letters()[self.data] * _powers_to(n + 1)[0][:n], out=out[1:])
        return out

    def hashes(self, prefix: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Rolling hash of every span [begin, end), the same wherever the span stands."""
        return mix((prefix[end] - prefix[begin]) * _powers_to(len(self.data) + 1)[1][begin])

    def spans(self, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Begin, end and row of each longest run of bytes of a class, inside one row."""
        if not len(self.data):
            none = np.zeros(0, np.int64)
            return none, none, none
        w = inside[self.data]
        first = w.copy()
        first[1:] &= ~w[:-1]
        heads = self.starts[:-1][self.starts[:-1] < self.starts[1:]]
        first[heads] = w[heads]
        last = w.copy()
        last[:-1] &= ~w[1:]
        tails = self.starts[1:][self.starts[:-1] < self.starts[1:]] - 1
        last[tails] = w[tails]
        begin, end = np.flatnonzero(first), np.flatnonzero(last) + 1
        return begin, end, self.row_of(begin)

    def row_of(self, at: np.ndarray) -> np.ndarray:
        """Row of each of the ascending byte places ``at``."""
        return np.repeat(np.arange(self.rows), np.diff(np.searchsorted(at, self.starts)))

    def lines(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Begin, end and row of each \\n-split line; a row of no bytes has one empty line."""
        breaks = np.flatnonzero(self.data == 10)
        begin = np.sort(np.concatenate([self.starts[:-1], breaks + 1]), kind="stable")
        row = np.repeat(np.arange(self.rows), 1 + np.diff(np.searchsorted(breaks, self.starts)))
        # a break at the end of a row and the start of the next row stand at the same place, in this order
        end = np.empty_like(begin)
        end[:-1] = begin[1:] - (row[1:] == row[:-1])
        if len(end):
            end[-1] = self.starts[-1]
        return begin, end, row


def blocks(column: pa.Array, limit: int = BLOCK) -> Iterator[Block]:
    """The rows of an Arrow string column in turn; null counts as empty."""
    if pa.types.is_large_string(column.type):
        column, width = column.fill_null(""), np.int64
    else:
        column, width = column.cast(pa.string()).fill_null(""), np.int32
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, width)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(at, at[i] + limit, "right")) - 1)
        yield Block(i, j, raw[at[i] : at[j]], at[i : j + 1] - at[i])
        i = j


def ngrams(words: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every window of ``n`` words inside one row, and where each begins."""
    if len(words) < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    size = len(words) - n + 1
    acc = words[:size].copy()
    for k in range(1, n):
        acc *= np.uint64(_BASE)
        acc += words[k : k + size]
    at = np.flatnonzero(row[:size] == row[n - 1 :])
    return mix(acc[at] + np.uint64(n)), at


def repeated(keys: np.ndarray) -> np.ndarray:
    """True where a key occurs at least twice."""
    s = np.sort(keys)
    twice = s[1:][s[1:] == s[:-1]]
    if not len(twice):
        return np.zeros(len(keys), bool)
    twice = np.unique(twice)
    at = np.minimum(np.searchsorted(twice, keys), len(twice) - 1)
    return twice[at] == keys


def later_copies(keys: np.ndarray) -> np.ndarray:
    """True where a key occurred before."""
    order = np.argsort(keys, kind="stable")
    out = np.zeros(len(keys), bool)
    out[order[1:]] = keys[order[1:]] == keys[order[:-1]]
    return out


def in_row(keys: np.ndarray, row: np.ndarray) -> np.ndarray:
    """Keys that differ between rows."""
    return mix(keys + (row.astype(np.uint64) + np.uint64(1)) * _GOLD)


def code_points(data: np.ndarray) -> np.ndarray:
    """Prefix counts of code points."""
    out = np.zeros(len(data) + 1, np.int64)
    np.cumsum((data & 0xC0) != 0x80, out=out[1:])
    return out


def prefix_count(flags: np.ndarray) -> np.ndarray:
    out = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=out[1:])
    return out
