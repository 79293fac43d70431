"""Byte-pair merges of many short pieces at once, as numpy arrays.

A column of a matrix holds a piece, a row a byte position. In every round each unfinished piece merges
its pair of least rank, the leftmost of equals, which is the order the merges are defined by. Parts
that the tokenizer's pattern keeps apart (letters, numbers, other signs, short English endings after an
apostrophe; a space goes with what follows it) never merge. Pieces with characters above U+07FF or with
bytes that are no UTF-8 are left to the library.
"""

from __future__ import annotations

import json
import unicodedata

import numpy as np

_WIDE = 15
_NONE = np.int32(1 << 30)
_LETTER, _NUMBER, _OTHER = 0, 1, 2
#: Endings the pattern cuts off with their apostrophe (fixed values).
_ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")


def _class_of(code: int) -> int:
    kind = unicodedata.category(chr(code))[0]
    return _LETTER if kind == "L" else _NUMBER if kind == "N" else _OTHER


_CLASS = np.array([_class_of(c) for c in range(0x800)], dtype=np.int8)


def byte_letters() -> list[str]:
    """The character by which a byte-level vocabulary writes each byte: itself if it is printable in
    Latin-1, else the next unused one from U+0100."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class Merges:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, cut = spec["model"], spec["pre_tokenizer"] or {}
        #: Whether the file describes what this class does.
        self.usable = model["type"] == "BPE" and cut.get("type") == "ByteLevel" and cut.get("use_regex", True) and not cut.get("add_prefix_space") and not any((spec["normalizer"], model.get("dropout"), model.get("continuing_subword_prefix"), model.get("end_of_word_suffix"), model.get("ignore_merges"))) and len(model["vocab"]) <= 1 << 16 and all(c in model["vocab"] for c in byte_letters())
        if not self.usable:
            return
        ids = model["vocab"]
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.of_byte = np.array([ids[c] for c in byte_letters()], dtype=np.int32)
        self.made = np.array([ids[a + b] for a, b in pairs], dtype=np.int32)
        keys = np.array([ids[a] << 16 | ids[b] for a, b in pairs], dtype=np.uint32)
        self.bits = max(8, int(8 * len(keys)).bit_length())
        self.key, self.rank = np.full(1 << self.bits, 0xFFFFFFFF, np.uint32), np.full(1 << self.bits, _NONE, np.int32)
        at, slot = np.arange(len(keys)), self._home(keys)
        while len(at):
            free = self.rank[slot] == _NONE
            self.key[slot[free]], self.rank[slot[free]] = keys[at[free]], at[free]
            on = self.rank[slot] != at
            at, slot = at[on], (slot[on] + 1) & ((1 << self.bits) - 1)

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint32(0x9E3779B1)) >> np.uint32(32 - self.bits)).astype(np.int64)

    def _ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The rank of each pair of ids, ``_NONE`` if they never merge."""
        keys = left.astype(np.uint32) << np.uint32(16) | right.astype(np.uint32)
        slot = self._home(keys)
        out = self.rank[slot]
        at = np.flatnonzero((self.key[slot] != keys) & (out != _NONE))
        slot = slot[at]
        while len(at):
            slot = (slot + 1) & ((1 << self.bits) - 1)
            out[at] = self.rank[slot]
            on = (self.key[slot] != keys[at]) & (out[at] != _NONE)
            at, slot = at[on], slot[on]
        return out

    def encode(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(able, count, ids): which pieces (1 to 15 bytes, no white space but one space in front) were
        encoded, how many ids each has, and the ids of all in a row."""
        able, counts, ids = [np.zeros(0, bool)], [np.zeros(0, np.int64)], [np.zeros(0, np.int32)]
        for i in range(0, len(starts), 1 << 14):
            a, table = self._some(data, starts[i : i + (1 << 14)], ends[i : i + (1 << 14)])
            there = table >= 0
            able.append(a)
            counts.append(there.sum(axis=1))
            ids.append(table[there])
        return np.concatenate(able), np.concatenate(counts), np.concatenate(ids)

    def _some(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sizes = ends - starts
        n = len(starts)
        text = np.zeros((_WIDE + 1, n), np.uint8)
        for j in range(int(sizes.max(initial=0))):
            text[j] = data[np.minimum(starts + j, len(data) - 1)]
        inside = np.arange(_WIDE + 1)[:, None] < sizes[None, :]
        text[~inside] = 0
        able = np.ones(n, dtype=bool)
        kind = _CLASS[text]
        if text.max(initial=0) >= 0x80:
            lead, tail = (text >= 0xC2) & (text < 0xE0), (text >= 0x80) & (text < 0xC0)
            after = np.zeros_like(lead)
            after[1:] = lead[:-1]
            able = ~((after != tail) | ((text >= 0xC0) & ~lead)).any(axis=0)
            j, c = np.nonzero(lead[:-1])
            kind[j, c] = kind[j + 1, c] = _CLASS[((text[j, c].astype(np.int64) & 0x1F) << 6 | text[j + 1, c] & 0x3F)]
        # wall[j]: nothing merges over the place in front of byte j.
        wall = np.ones((_WIDE + 1, n), dtype=bool)
        wall[1:] = kind[1:] != kind[:-1]
        spaced = text[0] == 0x20
        wall[1, spaced] = False
        if (quotes := np.nonzero(text[:-1] == 0x27))[0].size:
            self._endings(text, kind, wall, spaced, *quotes)
        wall |= ~inside
        owner = np.flatnonzero(able)
        ids = np.where(inside, self.of_byte[text], np.int32(-1))[:, owner]
        result = np.full((n, _WIDE), -1, np.int32)
        self._rounds(ids, wall[:, owner], owner, result)
        return able, result

    @staticmethod
    def _endings(text, kind, wall, spaced, j, c) -> None:
        first = (j == 0) | ((kind[j - 1, c] != _OTHER) & ~((j == 1) & spaced[c]))
        j, c = j[first], c[first]
        for ending in _ENDINGS:
            at = np.ones(len(j), dtype=bool)
            for k, letter in enumerate(ending, 1):
                at &= text[np.minimum(j + k, _WIDE), c] == ord(letter)
            wall[j[at] + 1, c[at]] = False
            behind = j[at] + 1 + len(ending)
            wall[np.minimum(behind, _WIDE), c[at]] = True

    def _rounds(self, ids: np.ndarray, wall: np.ndarray, owner: np.ndarray, result: np.ndarray) -> None:
        """Merge until nothing merges; finished columns go to their rows of ``result``."""
        while len(owner):
            n = len(owner)
            ids, wall = np.ascontiguousarray(ids), np.ascontiguousarray(wall)
            # For every pair that may merge: its rank and place in one number, so that the least is the leftmost.
            low = np.full((_WIDE, n), _NONE, np.int32)
            open_ = ~wall[1:]
            j, c = np.nonzero(open_)
            rank = self._ranks(ids[j, c], ids[j + 1, c])
            low[j, c] = np.where(rank < _NONE, rank << 4 | j.astype(np.int32), _NONE)
            after = np.repeat(np.arange(1, _WIDE + 2, dtype=np.int8)[:, None], n, axis=1)
            before = after - np.int8(2)
            ids_, wall_, low_, after_, before_ = (x.reshape(-1) for x in (ids, wall, low, after, before))
            act = np.arange(n)
            while True:
                best = low.min(axis=0)[act]
                going = best < _NONE
                act, best = act[going], best[going]
                if 3 * len(act) < n:
                    break
                place = (best & 15).astype(np.int64)
                here = place * n + act
                gone = after_[here] * np.int64(n) + act
                made = self.made[best >> 4]
                ids_[here], ids_[gone] = made, -1
                low_[gone] = _NONE
                behind = after_[gone].astype(np.int64)
                after_[here] = behind
                next_ = behind * n + act
                before_[next_] = place
                right = ~wall_[next_]
                left = ~wall_[here]
                prior = before_[here[left]] * np.int64(n) + act[left]
                rank = self._ranks(np.concatenate((made[right], ids_[prior])), np.concatenate((ids_[next_[right]], made[left])))
                k = int(right.sum())
                fresh = np.full(len(act), _NONE, np.int32)
                fresh[right] = np.where(rank[:k] < _NONE, rank[:k] << 4 | place[right].astype(np.int32), _NONE)
                low_[here] = fresh
                low_[prior] = np.where(rank[k:] < _NONE, rank[k:] << 4 | (prior // n).astype(np.int32), _NONE)
            done = np.ones(n, dtype=bool)
            done[act] = False
            result[owner[done]] = ids[:_WIDE, done].T
            ids, wall, owner = self._packed(ids[:, act], wall[:, act], owner[act])

    @staticmethod
    def _packed(ids: np.ndarray, wall: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Columns without the places that merged away."""
        order = np.argsort(ids < 0, axis=0, kind="stable")
        ids = np.take_along_axis(ids, order, axis=0)
        return ids, np.take_along_axis(wall, order, axis=0) | (ids < 0), owner
