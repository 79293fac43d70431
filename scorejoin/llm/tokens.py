"""Token ids of whole texts by a public tokenizer, with a memory of pieces.

The byte-level tokenizer splits a text by a fixed pattern and encodes each part by itself. Its pattern
always cuts in front of the last space before a word and around any other white space there, so a text
falls into pieces (a word with the one space before it, or the rest of a run of white space) whose ids
do not depend on what stands around them. Pieces are found, looked up and put together as arrays: a
piece of at most 15 bytes is its own key (two 64-bit numbers that hold its bytes and its length), so a
look-up compares all bytes. The library encodes each distinct unknown piece once, many in one call.

A text that holds a special token of the vocabulary, or white space outside ASCII, is given to the
library as a whole. The ids are those the library gives for the whole text.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from . import textkit as tk
from .merges import Merges

VOCABULARY = "byte_bpe_50k.json"
#: Remembered pieces of a worker; beyond it the memory starts anew. About 60 bytes a piece.
MEMORY = 500_000
_U = np.uint64
_SHORT = 15
#: What is kept of the first and the second eight bytes of a piece of 0 to 15 bytes.
_KEEP = [np.array([(1 << 8 * min(max(n - at, 0), 8)) - 1 for n in range(_SHORT + 1)], dtype=_U) for at in (0, 8)]
#: White space outside ASCII, as the numbers that its UTF-8 bytes make (fixed values).
_WIDE_SPACE = np.array([int.from_bytes(chr(c).encode(), "big") for c in (0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)])
_LEAD = np.zeros(256, dtype=bool)
_LEAD[[0xC2, 0xE1, 0xE2, 0xE3]] = True


def vocabulary_path(name: str = VOCABULARY) -> str:
    from scorejoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _inserted(a: np.ndarray, at: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.insert(a, at, b) if len(b) else a


def cut(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and rows of the pieces of all rows, in order; they cover every byte."""
    space = tk.IS_SPACE[data]
    starts, ends, rows = tk.spans_of(~space, offs)
    first = np.zeros(len(data) + 1, dtype=bool)
    first[offs] = True
    own = ~first[starts] & (data[starts - 1] == 0x20) if len(starts) else np.zeros(0, bool)
    starts = starts - own
    # What is left of the white space: runs but for the space that went to the word after them.
    space[starts[own]] = False
    low, high, home = tk.spans_of(space, offs)
    if len(low):
        # A last character other than a space stands alone before a word; at the end of a text it does not.
        split = (high - low > 1) & ~first[high] & (np.append(data, 0)[high] != 0x20)
        both_low, both_high = np.concatenate((low, high[split] - 1)), np.concatenate((np.where(split, high - 1, high), high[split]))
        order = np.argsort(both_low, kind="stable")
        low, high, home = both_low[order], both_high[order], np.concatenate((home, home[split]))[order]
        at = np.searchsorted(starts, low)
        starts, ends, rows = _inserted(starts, at, low), _inserted(ends, at, high), _inserted(rows, at, home)
    return starts, ends, rows


class _Memory:
    """Keys of short pieces and where their ids stand, in one hash table."""

    def __init__(self, pieces: int):
        self.most = pieces
        self.clear()

    def clear(self) -> None:
        self._resize(max(8, int(2 * self.most - 1).bit_length()))

    def _resize(self, bits: int) -> None:
        self.bits, self.held = bits, 0
        self.low, self.high = np.zeros(1 << bits, _U), np.zeros(1 << bits, _U)
        self.first, self.count = np.zeros(1 << bits, np.int32), np.zeros(1 << bits, np.int32)

    def make_room(self, n: int) -> None:
        """Grow so that ``n`` more keys leave a quarter of the table free."""
        if 4 * (self.held + n) > 3 << self.bits:
            old = np.flatnonzero(self.high)
            had = self.low[old], self.high[old], self.first[old], self.count[old]
            self._resize(int(2 * (self.held + n)).bit_length())
            self.add(*had)

    def home(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        h = low * _U(0x9E3779B97F4A7C15) + high * _U(0xC2B2AE3D27D4EB4F)
        h ^= h >> _U(29)
        h *= _U(0xBF58476D1CE4E5B9)
        return (h >> _U(64 - self.bits)).astype(np.int64)

    def find(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 if it is not there. No key has a second half of 0."""
        slot = self.home(low, high)
        there = self.high[slot]
        out = np.where((there == high) & (self.low[slot] == low), slot, -1)
        at = np.flatnonzero((out < 0) & (there != 0))
        slot = slot[at]
        while len(at):
            slot = (slot + 1) & ((1 << self.bits) - 1)
            there = self.high[slot]
            hit = (there == high[at]) & (self.low[slot] == low[at])
            out[at[hit]] = slot[hit]
            on = ~hit & (there != 0)
            at, slot = at[on], slot[on]
        return out

    def add(self, low: np.ndarray, high: np.ndarray, first: np.ndarray, count: np.ndarray) -> None:
        """Distinct keys that are not there yet."""
        slot, at = self.home(low, high), np.arange(len(low))
        self.held += len(low)
        while len(at):
            free = np.flatnonzero(self.high[slot] == 0)
            # Of several keys for one free slot, the one written last has it.
            self.high[slot[free]], self.low[slot[free]] = high[at[free]], low[at[free]]
            done = (self.high[slot] == high[at]) & (self.low[slot] == low[at])
            self.first[slot[done]], self.count[slot[done]] = first[at[done]], count[at[done]]
            at, slot = at[~done], (slot[~done] + 1) & ((1 << self.bits) - 1)


class Encoder:
    """Encodes texts; ``end`` is appended to each. A null text is empty and has the end id alone."""

    def __init__(self, path: str | None = None, end: int = 0, memory: int = MEMORY):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path or vocabulary_path())
        self.merges = Merges(path or vocabulary_path())
        self.specials = [t.content.encode() for t in self.model.get_added_tokens_decoder().values()]
        self.memory = _Memory(memory)
        self.ids = np.full(1 << 16, end, np.uint32)  # the end id, then those of all remembered pieces
        self.used = 1

    def _put(self, ids: np.ndarray) -> int:
        at, self.used = self.used, self.used + len(ids)
        if self.used > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros(max(len(self.ids), len(ids)), np.uint32)))
        self.ids[at : self.used] = ids
        return at

    def _each(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the ids of each piece now stand, encoded one by one."""
        raw = data.tobytes() if len(starts) > 64 else None
        texts = [(raw[i:j] if raw is not None else data[i:j].tobytes()).decode(errors="replace") for i, j in zip(starts.tolist(), ends.tolist())]
        got = [e.ids for e in self.model.encode_batch_fast(texts, add_special_tokens=False)]
        count = np.array([len(x) for x in got], dtype=np.int64)
        at = self._put(np.fromiter((i for x in got for i in x), np.uint32, int(count.sum())))
        return at + np.cumsum(count) - count, count

    def _learn(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, low: np.ndarray, high: np.ndarray) -> None:
        """Remember distinct short pieces."""
        self.memory.make_room(len(starts))
        second = np.minimum(starts + 1, len(data) - 1)
        word = ~tk.IS_SPACE[data[starts]] | ((data[starts] == 0x20) & (ends - starts > 1) & ~tk.IS_SPACE[data[second]])
        at = np.flatnonzero(word)
        able, count, ids = self.merges.encode(data, starts[at], ends[at])
        first = self._put(ids) + np.cumsum(count) - count
        fit = at[able]
        self.memory.add(low[fit], high[fit], first[able], count[able])
        word[fit] = False
        rest = np.flatnonzero(word | ~np.isin(np.arange(len(starts)), at))
        if len(rest):
            self.memory.add(low[rest], high[rest], *self._each(data, starts[rest], ends[rest]))

    def _whole(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Rows that go to the library as they are."""
        found = []
        raw = data.tobytes()
        for word in self.specials:
            at = raw.find(word)
            while at >= 0:
                found.append(at)
                at = raw.find(word, at + 1)
        if len(data) > 1 and data.max() >= 0xC2:
            at = np.flatnonzero(_LEAD[data[:-1]])
            two = data[at].astype(np.int64) << 8 | data[at + 1]
            three = two << 8 | data[np.minimum(at + 2, len(data) - 1)]
            found += at[np.isin(np.where(two < 0xE000, two, three), _WIDE_SPACE)].tolist()
        return np.unique(np.searchsorted(offs, np.array(found, dtype=np.int64), "right") - 1)

    def encode(self, data: np.ndarray, offs: np.ndarray, closed: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all rows one after the other, and the offsets of the rows."""
        n = len(offs) - 1
        if self.memory.held > self.memory.most:
            self.memory.clear()
            self.used = 1
        padded = np.concatenate((data, np.zeros(24, np.uint8)))
        starts, ends, rows = cut(data, offs)
        if len(data) and len(whole := self._whole(data, offs)):
            keep = ~np.isin(rows, whole)
            at = np.searchsorted(rows[keep], whole)
            starts, ends, rows = (np.insert(x[keep], at, y) for x, y in ((starts, offs[whole]), (ends, offs[whole + 1]), (rows, whole)))
        else:
            whole = np.zeros(0, np.int64)
        sizes = ends - starts
        short = sizes <= _SHORT
        if len(whole):
            short &= ~np.isin(rows, whole)
        all_short = bool(short.all())
        s, e, size = (starts, ends, sizes) if all_short else (starts[short], ends[short], sizes[short])
        low = np.ndarray((len(data) + 8,), "<u8", padded, 0, (1,))[s] & _KEEP[0][size]
        high = np.ndarray((len(data) + 8,), "<u8", padded, 8, (1,))[s] & _KEEP[1][size]
        high |= size.astype(_U) << _U(56)
        slot = self.memory.find(low, high)
        gone = np.flatnonzero(slot < 0)
        if len(gone):
            order = gone[np.lexsort((high[gone], low[gone]))]
            new = np.ones(len(order), dtype=bool)
            new[1:] = (low[order[1:]] != low[order[:-1]]) | (high[order[1:]] != high[order[:-1]])
            one, bits = order[new], self.memory.bits
            self._learn(data, s[one], e[one], low[one], high[one])
            if self.memory.bits == bits:
                slot[gone] = self.memory.find(low[gone], high[gone])
            else:
                slot = self.memory.find(low, high)
        first, count = self.memory.first[slot].astype(np.int64), self.memory.count[slot].astype(np.int64)
        kept = self.used
        if not all_short:
            at = np.flatnonzero(~short)
            long_first, long_count = self._each(data, starts[at], ends[at])
            both = np.zeros((2, len(starts)), np.int64)
            both[:, short], both[:, at] = (first, count), (long_first, long_count)
            first, count = both
        if closed:
            ahead = np.searchsorted(rows, np.arange(1, n + 1))
            first, count, rows = np.insert(first, ahead, 0), np.insert(count, ahead, 1), np.insert(rows, ahead, np.arange(n))
        to = np.cumsum(count) - count
        total = int(count.sum())
        ids = self.ids[np.repeat(first - to, count) + np.arange(total)]
        self.used = kept
        bounds = np.append(to, total)[np.searchsorted(rows, np.arange(n + 1))]
        return ids, bounds

    def batches(self, column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """(first row, row behind the last, ids, offsets) of ranges of rows of a text column. A very
        long text is a range of its own, encoded in parts."""
        data, offs = tk.text_bytes(column)
        for i, j in tk.steps(offs):
            part, own = data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
            if j == i + 1 and len(part) > 2 * tk.STEP_BYTES and not len(self._whole(part, own)):
                ids = self._long(part)
                yield i, j, ids, np.array([0, len(ids)])
            else:
                yield i, j, *self.encode(part, own)

    def _long(self, data: np.ndarray) -> np.ndarray:
        """One long text, cut in front of single white space between words, where pieces are cut anyway."""
        gap = ~tk.IS_SPACE[data]
        at = 1 + np.flatnonzero(gap[:-2] & ~gap[1:-1] & gap[2:])
        out, i = [], 0
        while i < len(data):
            k = int(np.searchsorted(at, i + tk.STEP_BYTES))
            j = int(at[k]) if k < len(at) else len(data)
            out.append(self.encode(data[i:j], np.array([0, j - i]), closed=j == len(data))[0])
            i = j
        return np.concatenate(out)

    def __call__(self, texts: list[str | None]) -> list[np.ndarray]:
        """An array of ids for each text."""
        out = []
        for _, _, ids, bounds in self.batches(pa.array(texts, pa.large_string())):
            out += [ids[a:b] for a, b in zip(bounds.tolist(), bounds[1:].tolist())]
        return out


_encoders: dict[tuple, Encoder] = {}


def encoder(path: str | None = None, end: int = 0, memory: int = MEMORY) -> Encoder:
    """The encoder of this worker process, loaded once."""
    if (path, end, memory) not in _encoders:
        _encoders[path, end, memory] = Encoder(path, end, memory)
    return _encoders[path, end, memory]
