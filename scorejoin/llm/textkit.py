"""Vectorised hashing of words, lines and shingles over Arrow text columns.

A word is a maximal run of bytes other than space and 0x09-0x0D; a text is read as UTF-8
bytes, so code points outside ASCII never split a word. Everything works on whole texts.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_U = np.uint64
#: Bytes of text handled by one numpy step; a longer single text is one step of its own.
STEP_BYTES = 1 << 20


def release() -> None:
    """Give free memory back at the end of a task. Spark uses a worker process for many tasks, and both
    Arrow's pool and the C library keep what they once had."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit. Works in place."""
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def codes(n: int, seed: int) -> np.ndarray:
    """``n`` fixed pseudo-random 64-bit numbers."""
    return mix(np.arange(1, n + 1, dtype=_U) * _U(0x9E3779B97F4A7C15) + _U(seed))


_BASE = 0x5851F42D4C957F2D
_INVERSE = pow(_BASE, -1, 1 << 64)
_BYTE_CODE = codes(256, 11)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LOWER_CODE = _BYTE_CODE[_LOWER]
IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

_powers: dict[int, np.ndarray] = {}


def _power_table(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(n, 2 * len(have) if have is not None else 1 << 16)
        table = np.full(size, base, dtype=_U)
        table[0] = 1
        have = _powers[base] = np.multiply.accumulate(table)
    return have[:n]


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows; a null row is empty."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or not len(offs) or offs[-1] == offs[0]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8)[offs[0] : offs[-1]]
    return raw, offs - offs[0]


def steps(offs: np.ndarray, limit: int = STEP_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``limit`` bytes."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def spans_of(member: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and rows of the runs of True in ``member``, cut at row boundaries."""
    n = len(member)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    edge = np.zeros(n + 1, dtype=bool)
    edge[offs] = True
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = member[:-1]
    starts = np.flatnonzero(member & (~before | edge[:n]))
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = member[1:]
    ends = np.flatnonzero(member & (~after | edge[1:])) + 1
    rows = np.searchsorted(offs, starts, "right") - 1
    return starts, ends, rows


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool) -> np.ndarray:
    """A 64-bit hash of each byte span: a random-coefficient polynomial, then a finaliser."""
    if not len(starts):
        return np.zeros(0, _U)
    prefix = np.zeros(len(data) + 1, dtype=_U)
    np.cumsum((_LOWER_CODE if lower else _BYTE_CODE)[data] * _power_table(_BASE, len(data)), out=prefix[1:])
    h = (prefix[ends] - prefix[starts]) * _power_table(_INVERSE, len(data))[starts]
    h += (ends - starts).astype(_U) * _U(0xD6E8FEB86659FD93)
    return mix(h)


class Words:
    """The words of a range of rows: byte spans, row numbers, hashes, first word of each row."""

    def __init__(self, data: np.ndarray, offs: np.ndarray, lower: bool = True):
        self.rows_n = len(offs) - 1
        self.starts, self.ends, self.rows = spans_of(~IS_SPACE[data], offs)
        self.hashes = span_hashes(data, self.starts, self.ends, lower)
        self.counts = np.bincount(self.rows, minlength=self.rows_n)
        self.first = np.zeros(self.rows_n + 1, np.int64)
        np.cumsum(self.counts, out=self.first[1:])

    def windows(self, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes and first-word indices of all windows of ``width`` words inside one row."""
        n = len(self.rows) - width + 1
        if n <= 0:
            return np.zeros(0, _U), np.zeros(0, np.int64)
        at = np.flatnonzero(self.rows[:n] == self.rows[width - 1 :])
        h = np.zeros(len(at), _U)
        for i in range(width):
            h *= _U(0x2545F4914F6CDD1D)
            h += self.hashes[at + i]
        return mix(h), at


def shingle_sets(data: np.ndarray, offs: np.ndarray, width: int = 5) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each row; a row of fewer words has its whole
    sequence as its one shingle, a row without words none."""
    w = Words(data, offs)
    h, at = w.windows(width)
    cut = np.searchsorted(w.rows[at], np.arange(w.rows_n + 1)) if len(at) else np.zeros(w.rows_n + 1, np.int64)
    out = []
    for r in range(w.rows_n):
        n = int(w.counts[r])
        if n == 0:
            out.append(h[:0])
        elif n < width:
            few = w.hashes[w.first[r] : w.first[r + 1]]
            one = np.full(1, n, dtype=_U)
            for x in few:
                one = one * _U(0x9E3779B97F4A7C15) + x
            out.append(mix(one))
        else:
            s = np.sort(h[cut[r] : cut[r + 1]])
            out.append(s[np.concatenate(([True], s[1:] != s[:-1]))])
    return out


def set_digest(s: np.ndarray) -> tuple[int, int]:
    """128 bits of a sorted set as two signed 64-bit numbers."""
    d = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)
