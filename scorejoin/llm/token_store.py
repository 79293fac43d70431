"""Token ids in coded blocks: adaptive context mixing drives a range coder.

A block of ``block_ids`` ids starts from nothing and is coded by itself. Three predictions are mixed
for every id: the id that last followed the two ids before it, the id that last followed the one id
before it (both from hashed tables, with the length of their present run of right guesses as their
level), and an order-0 distribution over the block's ids, brought up to date every ``refresh`` ids. How
much of the interval each gets is learned, for each pair of levels, from how often it was right, and
brought up to date every ``window`` ids. All blocks of a segment are coded in step, as lanes of numpy
arrays. A writer knows all ids, so it finds every prediction by sorting each lane by context and only
the arithmetic goes id by id; a reader keeps the tables themselves.

A segment is one record: magic, sizes, document table, block directory (words and CRC-32 of each
block), block alphabets, coded words, and a CRC-32 over all of it. Segments hold whole documents in
ascending doc_id order and are stored as rows of a Parquet table in the shared folder, so that any
file system Spark reaches can hold them; each row is read back by itself.

Edge cases: a null or empty text is the end id alone; rows with a null doc_id come first; repeated
ids keep all their rows, in the order of their texts; an empty table gives no segment; a damaged record
fails its checksum; other columns are not read.
"""

from __future__ import annotations

import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import textkit as tk
from . import tokens
from .store import materialize

MAGIC = b"IDB2"
#: Pieces of text a worker remembers the ids of: where the memory starts anew, it pays for all of them again.
PIECES = 1_000_000
_U = np.uint64
_T = 12  # order-0 counts sum up to 2 ** 12, the most ids a block may have
_S = 10  # the shares of the three predictions sum up to 2 ** 10
_LEVELS = 5  # 0 no guess yet, 1 a new guess, then one more for each right guess in a row


@dataclass(frozen=True)
class Coding:
    """block_ids: ids of a block, at most 4096; segment_ids: ids from which a segment is closed,
    if a quarter as many follow;
    refresh, window: ids after which the order-0 counts, the shares are brought up to date; slots: size
    of a block's context tables, a power of two of at most 65,536."""

    block_ids: int = 4096
    segment_ids: int = 4_000_000
    refresh: int = 1024
    slots: int = 1024
    window: int = 128


def _place2(before: np.ndarray, last: np.ndarray, c: Coding) -> np.ndarray:
    return before * 40503 + last & c.slots - 1


def _place1(last: np.ndarray, c: Coding) -> np.ndarray:
    return last & c.slots - 1


class _Shares:
    """How the interval is shared, by lane and pair of levels: ``second << 16 | first``, where the
    order-2 guess has [0, first), the order-1 guess [first, second) and order 0 the rest."""

    def __init__(self, lanes: int):
        self.right = np.tile(np.array([1, 1, 6], np.int64), (lanes * _LEVELS**2, 1))

    def learn(self, state: np.ndarray, way: np.ndarray) -> None:
        self.right += 2 * np.bincount(state.ravel().astype(np.int64) * 3 + way.ravel(), minlength=self.right.size).reshape(-1, 3)

    def table(self) -> np.ndarray:
        part = self.right[:, :2] * ((1 << _S) - 3) // self.right.sum(axis=1, keepdims=True)
        first = part[:, 0] + 1
        return (first + part[:, 1] + 1) << 16 | first


class _Counts:
    """The order-0 distributions of all lanes."""

    def __init__(self, sizes: np.ndarray):
        self.sizes, self.n, self.width, self.steps = sizes, len(sizes), int(sizes.max(initial=1)), 0
        self.seen = np.zeros((self.n, self.width), np.int32)

    def learn(self, symbols: np.ndarray) -> None:
        """``symbols``: lanes by ids."""
        at = symbols + (np.arange(self.n) * self.width)[:, None]
        self.seen += np.bincount(at.ravel(), minlength=self.seen.size).astype(np.int32).reshape(self.seen.shape)
        self.steps += symbols.shape[1]

    def shares(self) -> tuple[np.ndarray, np.ndarray]:
        """Frequencies and the sums of those before: one for every id of a block's alphabet, the rest in
        proportion to the counts so far."""
        whole = 1 << _T
        freq = self.seen * (whole - self.sizes).astype(np.int32)[:, None] // np.int32(max(self.steps, 1))
        freq += np.arange(self.width, dtype=np.int32)[None, :] < self.sizes[:, None]
        freq[:, 0] += (whole - freq.sum(1)).astype(np.int32)
        return freq, np.cumsum(freq, axis=1, dtype=np.int32) - freq


def _edges(steps: int, c: Coding) -> list[int]:
    return sorted({*range(0, steps, c.window), *range(0, steps, c.refresh), steps})


def _guesses(symbols: np.ndarray, slots: np.ndarray) -> np.ndarray:
    """What each context last saw (0 for nothing) and its level, as ``guess << 3 | level``, for whole
    lanes; ``slots`` are the places of the contexts."""
    order = np.argsort(slots, axis=1, kind="stable")
    order += (np.arange(len(order)) * order.shape[1])[:, None]
    slot, sym = slots.ravel().take(order), symbols.ravel().take(order)
    guess = np.zeros_like(sym)
    np.multiply(sym[:, :-1], slot[:, 1:] == slot[:, :-1], out=guess[:, 1:])
    right, run = guess == sym, guess > 0
    level = run.astype(np.uint16)
    for k in range(1, _LEVELS - 1):  # the k guesses before this one were right as well
        run[:, k:] &= right[:, :-k]
        run[:, :k] = False
        level += run
    guess <<= 3
    guess |= level
    out = np.empty_like(guess)
    out.ravel()[order.ravel()] = guess.ravel()
    return out


def _ways(symbols: np.ndarray, c: Coding) -> tuple[np.ndarray, np.ndarray]:
    """For every id its pair of levels and which prediction holds it (0 order 2, 1 order 1, 2 order 0)."""
    state, way = np.empty(symbols.shape, np.uint8), np.empty(symbols.shape, np.uint8)
    for i in range(0, len(symbols), 32):
        sym = symbols[i : i + 32]
        past = np.zeros((len(sym), symbols.shape[1] + 2), np.uint16)
        past[:, 2:] = sym
        # Slots are the last bits, at most 16, so 16-bit numbers that run over give the same ones.
        seen2 = _guesses(sym, _place2(past[:, :-2], past[:, 1:-1], c))
        seen1 = _guesses(sym, _place1(past[:, 1:-1], c))
        guess2, guess1 = seen2 >> 3, seen1 >> 3
        state[i : i + 32] = (seen2 & 7) * np.uint16(_LEVELS) + (seen1 & 7) * (guess1 != guess2)
        right2 = guess2 == sym
        way[i : i + 32] = np.uint8(2) - right2.view(np.uint8) - ((guess1 == sym) | right2).view(np.uint8)
    return state, way


_WORD = _U(1 << 32)
_LOW = _U((1 << 32) - 1)
_ALL = _U(_S + _T)
_SEVEN = np.uint16(7)


class _Interval:
    """The intervals of all lanes. Every step works on whole lanes in arrays that are made once: a choice
    of lanes would cost more than the work it saves."""

    def __init__(self, lanes: int):
        self.low, self.rng = np.zeros(lanes, _U), np.full(lanes, ~_U(0), _U)
        self.part, self.room, self.shift = (np.zeros(lanes, _U) for _ in range(3))

    def keep(self, lanes: int) -> None:
        """Go on with the first ``lanes``."""
        self.low, self.rng, self.part, self.room, self.shift = (x[:lanes] for x in (self.low, self.rng, self.part, self.room, self.shift))

    def split(self) -> np.ndarray:
        """The width of one share."""
        return np.right_shift(self.rng, _ALL, out=self.part)

    def take(self, start: np.ndarray, width: np.ndarray) -> None:
        """Go to the shares from ``start``, after ``split``."""
        self.low += np.multiply(self.part, start, out=self.room)
        np.multiply(self.part, width, out=self.rng)

    def narrow(self, moved: np.ndarray) -> None:
        """Mark in ``moved`` the lanes that must move on by a word, and move them; a small interval that
        spans two words is cut down to the first."""
        np.less(self.rng, _WORD, out=moved)
        np.subtract(_WORD, np.bitwise_and(self.low, _LOW, out=self.room), out=self.room)
        np.copyto(self.rng, np.minimum(self.rng, self.room, out=self.room), where=moved)
        self.shift[:] = moved
        self.shift *= _U(32)
        self.low <<= self.shift
        self.rng <<= self.shift


def encode_lanes(symbols: np.ndarray, lengths: np.ndarray, sizes: np.ndarray, c: Coding) -> tuple[np.ndarray, np.ndarray]:
    """Coded words of lanes (rows of ``symbols``, ``lengths`` descending), one lane after the other, and
    their counts."""
    n, steps = symbols.shape
    if not n:
        return np.zeros(0, np.uint32), np.zeros(0, np.int64)
    state, way = _ways(symbols + np.uint16(1), c)
    counts, shares, lane, at = _Counts(sizes), _Shares(n), np.arange(n), _Interval(n)
    # The first word of every lane at every step, and whether the lane is sure of it and moves on.
    words, sure = np.zeros((steps + 2, n), np.uint32), np.zeros((steps + 2, n), bool)
    live, edges, known = n, _edges(steps, c), 0

    def close(step: int, i: int, j: int) -> None:
        words[step, i:j], words[step + 1, i:j] = at.low[i:j] >> _U(32), at.low[i:j] & _LOW
        sure[step : step + 2, i:j] = True

    for t, end in zip(edges, edges[1:]):
        if t % c.refresh == 0:
            counts.learn(symbols[:, known:t].astype(np.int64))
            known = t
            freq, before = counts.shares()
            both = (before << 14 | freq).ravel()
        if t % c.window == 0:
            table = shares.table()
        own, kind = state[:, t:end].T + (lane * _LEVELS**2), np.ascontiguousarray(way[:, t:end].T)
        share, spot = table.take(own), both.take(symbols[:, t:end].T + lane * counts.width)
        first, second = share & 0xFFFF, share >> 16
        rest = (1 << _S) - second
        start = np.where(kind == 2, (second << _T) + rest * (spot >> 14), np.where(kind == 1, first << _T, 0)).view(_U)
        width = np.where(kind == 2, rest * (spot & 0x3FFF), np.where(kind == 1, second - first, first) << _T).view(_U)
        for k in range(t, end):
            if lengths[live - 1] <= k:
                still = int((lengths > k).sum())
                close(k, still, live)
                live = still
                at.keep(live)
            at.split()
            at.take(start[k - t, :live], width[k - t, :live])
            np.right_shift(at.low, _U(32), out=words[k, :live], casting="unsafe")
            at.narrow(sure[k, :live])
        shares.learn(own, kind)
    close(steps, 0, live)
    return np.ascontiguousarray(words.T)[np.ascontiguousarray(sure.T)], sure.sum(axis=0)


def decode_lanes(words: np.ndarray, lengths: np.ndarray, sizes: np.ndarray, c: Coding) -> np.ndarray:
    """The inverse of ``encode_lanes``; ``words`` has two columns of zeros at its end."""
    n, steps = len(sizes), int(lengths.max(initial=0))
    counts, shares, lane, at = _Counts(sizes), _Shares(n), np.arange(n), _Interval(n)
    out = np.zeros((steps, n), np.uint16)  # one more than the symbol
    flat, used = words.ravel(), lane * words.shape[1] + 2
    code = words[:, 0].astype(_U) << _U(32) | words[:, 1]
    at2, at1 = np.zeros(n * c.slots, np.uint16), np.zeros(n * c.slots, np.uint16)  # guess << 3 | level
    last, prior, moved = np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, bool)
    slot0, state0, find0, spot0 = lane * c.slots, lane * _LEVELS**2, lane << _T, lane * counts.width - 1
    live, edges, known, five, one, three = n, _edges(steps, c), 0, np.uint16(_LEVELS), np.uint16(1), np.uint16(3)
    for t, end in zip(edges, edges[1:]):
        if t % c.refresh == 0:
            counts.learn(np.maximum(out[known:t].T.astype(np.int64) - 1, 0))
            known = t
            freq, before = counts.shares()
            both = (before << 14 | freq).ravel()
            find = np.repeat(np.tile(np.arange(1, counts.width + 1, dtype=np.uint16), n), freq.ravel())
        if t % c.window == 0:
            table = shares.table()
            table = (table >> 16) << (32 + _T) | (table & 0xFFFF) << _T
        states, ways = np.tile(lane * _LEVELS**2, (end - t, 1)), np.full((end - t, n), 2, np.uint8)
        for k in range(end - t):
            if lengths[live - 1] <= t + k:
                live = int((lengths > t + k).sum())
                last, prior, used, moved, code = last[:live], prior[:live], used[:live], moved[:live], code[:live]
                slot0, state0, find0, spot0 = slot0[:live], state0[:live], find0[:live], spot0[:live]
                at.keep(live)
            s2, s1 = _place2(prior, last, c), _place1(last, c)
            s2 += slot0
            s1 += slot0
            e2, e1 = at2.take(s2), at1.take(s1)
            g2, g1, l2, l1 = e2 >> three, e1 >> three, e2 & _SEVEN, e1 & _SEVEN
            own = np.add(l2 * five + l1 * (g1 != g2), state0, out=states[k, :live])
            share = table.take(own)
            first, second = share & 0xFFFFFFFF, share >> 32
            value = code - at.low
            value //= at.split()
            value = value.view(np.int64)
            is1, is2 = value < second, value < first
            rest = (1 << _S) - (second >> _T)
            # In a lane with a right guess this runs out of its part of ``find``; the guess takes the place of what is found.
            value -= second
            slot = (value.view(_U) // rest.view(_U)).view(np.int64)
            slot += find0
            sym = np.where(is1, np.where(is2, g2, g1), find.take(slot, mode="clip"))
            last, prior = sym.astype(np.int64), last
            spot = both.take(last + spot0).astype(np.int64)
            start = np.where(is1, first, second + rest * (spot >> 14))
            np.copyto(start, 0, where=is2)
            width = np.where(is1, np.where(is2, first, second - first), rest * (spot & 0x3FFF))
            at.take(start.view(_U), width.view(_U))
            at.narrow(moved)
            code <<= at.shift
            code |= flat.take(used) * moved
            used += moved
            top = (sym << three) + one
            at2[s2] = top + np.minimum(l2, three) * is2
            at1[s1] = top + np.minimum(l1, three) * (g1 == sym)
            out[t + k, :live] = sym
            ways[k, :live] -= is1.view(np.uint8) + is2.view(np.uint8)
        shares.learn(states, ways)
    return np.maximum(out.T, 1) - np.uint16(1)


def encode_segment(doc_ids: list[int | None], ids: list[np.ndarray], c: Coding = Coding()) -> bytes:
    """One record of whole documents."""
    flat = np.concatenate([np.zeros(0, np.uint32), *ids]).astype(np.uint32)
    cuts = range(0, len(flat), c.block_ids)
    alphabets, sizes, crcs = [], [], []
    symbols = np.zeros((len(cuts), min(c.block_ids, max(len(flat), 1))), np.uint16)
    lengths = np.array([min(c.block_ids, len(flat) - i) for i in cuts], dtype=np.int64)
    place = np.zeros(int(flat.max(initial=0)) + 1, np.uint16) if flat.max(initial=0) < 1 << 20 else None
    there = np.zeros(0 if place is None else len(place), bool)
    for k, i in enumerate(cuts):
        part = flat[i : i + c.block_ids]
        if place is None:
            own, at = np.unique(part, return_inverse=True)
        else:
            there[part] = True
            own = np.flatnonzero(there)
            place[own] = np.arange(len(own))
            at, there[own], own = place[part], False, own.astype(np.uint32)
        symbols[k, : len(part)] = at
        alphabets.append(np.diff(own, prepend=np.uint32(0)))
        sizes.append(len(own))
        crcs.append(zlib.crc32(part.astype("<u4").tobytes()))
    body, used = encode_lanes(symbols, lengths, np.array(sizes, dtype=np.int64), c)
    letters = zlib.compress(np.concatenate([np.zeros(0, np.uint32), *alphabets]).astype("<u4").tobytes(), 1)
    known = np.array([d is not None for d in doc_ids], dtype=np.uint8)
    table = np.array([d or 0 for d in doc_ids], dtype="<i8").tobytes() + known.tobytes() + np.array([len(x) for x in ids], dtype="<u4").tobytes()
    directory = np.array([used, sizes, crcs], dtype="<u4").tobytes() if len(cuts) else b""
    record = MAGIC + struct.pack("<7I", len(ids), len(flat), c.block_ids, c.refresh, c.slots, c.window, len(letters)) + table + directory + letters + body.astype("<u4").tobytes()
    return record + struct.pack("<I", zlib.crc32(record))


def decode_segment(record: bytes) -> tuple[list[int | None], list[np.ndarray]]:
    """Document ids and their token ids. Raises ValueError if a checksum does not hold."""
    if record[:4] != MAGIC or zlib.crc32(record[:-4]) != struct.unpack("<I", record[-4:])[0]:
        raise ValueError("damaged segment")
    docs, total, block, refresh, slots, window, letters_n = struct.unpack("<7I", record[4:32])
    c, at = Coding(block, refresh=refresh, slots=slots, window=window), 32
    doc_ids = np.frombuffer(record, "<i8", docs, at)
    known = np.frombuffer(record, np.uint8, docs, at + 8 * docs)
    sizes = np.frombuffer(record, "<u4", docs, at + 9 * docs).astype(np.int64)
    at += 13 * docs
    blocks = -(-total // block)
    used, letters, crcs = np.frombuffer(record, "<u4", 3 * blocks, at).reshape(3, blocks).astype(np.int64)
    at += 12 * blocks
    deltas = np.frombuffer(zlib.decompress(record[at : at + letters_n]), "<u4")
    body = np.frombuffer(record, "<u4", int(used.sum()), at + letters_n)
    flat = np.zeros(total, np.uint32)
    if blocks:
        words = np.zeros((blocks, int(used.max()) + 2), np.uint32)
        ends = np.cumsum(used)
        for k in range(blocks):
            words[k, : used[k]] = body[ends[k] - used[k] : ends[k]]
        lengths = np.minimum(block, total - block * np.arange(blocks))
        symbols = decode_lanes(words, lengths, letters, c)
        ends = np.cumsum(letters)
        for k in range(blocks):
            own = np.cumsum(deltas[ends[k] - letters[k] : ends[k]], dtype=np.uint32)
            part = own[symbols[k, : lengths[k]]]
            if zlib.crc32(part.astype("<u4").tobytes()) != crcs[k]:
                raise ValueError(f"damaged block {k}")
            flat[k * block : k * block + len(part)] = part
    ends = np.cumsum(sizes)
    return [int(d) if ok else None for d, ok in zip(doc_ids, known)], [flat[e - s : e] for s, e in zip(sizes, ends)]


def write(docs: DataFrame, c: Coding = Coding(), vocabulary: str | None = None) -> DataFrame:
    """The stored segments: part, number in the part, n_ids, record. Documents are put in ascending
    order by ranges of doc_id, so texts are shuffled once and no task holds more than its range."""
    ordered = docs.select("doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").withColumn("part", F.spark_partition_id())

    def run(batches):
        encode = tokens.encoder(vocabulary, memory=PIECES)
        doc_ids, ids, held, number, part, full = [], [], 0, 0, 0, None

        def close(k):
            """A segment of the first k documents."""
            record = encode_segment(doc_ids[:k], ids[:k], c)
            return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([number], pa.int32()), pa.array([sum(map(len, ids[:k]))], pa.int64()), pa.array([record], pa.binary())], ["part", "number", "n_ids", "record"])

        for batch in batches:
            for i, j, flat, bounds in encode.batches(batch.column(1)):
                part = batch.column(2)[i].as_py()
                for doc, a, b in zip(batch.column(0).slice(i, j - i).to_pylist(), bounds.tolist(), bounds[1:].tolist()):
                    # A full segment is closed once a quarter of the next is there, so that the last of a
                    # task is never a small one, whose few lanes would cost as many steps.
                    if full is None and held >= c.segment_ids:
                        full = len(ids)
                    if full is not None and held >= 1.25 * c.segment_ids:
                        yield close(full)
                        doc_ids, ids, number, full = doc_ids[full:], ids[full:], number + 1, None
                        held = sum(map(len, ids))
                    doc_ids.append(doc)
                    ids.append(flat[a:b])
                    held += b - a
        if ids:
            yield close(len(ids))
        tk.release()

    return materialize(ordered.mapInArrow(run, "part int, number int, n_ids long, record binary"), "segments")


def read(segments: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the stored segments."""

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                doc_ids, ids = decode_segment(row["record"])
                sizes = np.array([len(x) for x in ids], dtype=np.int64)
                crcs = [zlib.crc32(x.astype("<u4").tobytes()) for x in ids]
                n = len(ids)
                yield pa.RecordBatch.from_arrays([pa.array([row["part"]] * n, pa.int32()), pa.array([row["number"]] * n, pa.int32()), pa.array(doc_ids, pa.int64()), pa.array(np.cumsum(sizes) - sizes), pa.array(sizes), pa.array(crcs, pa.int64())], ["part", "number", "doc_id", "inside", "n_tokens", "ids_crc32"])
        tk.release()

    rows = segments.select("part", "number", "record").mapInArrow(run, "part int, number int, doc_id long, inside long, n_tokens long, ids_crc32 long")
    parts = segments.groupBy("part").agg(F.sum("n_ids").alias("n"))
    parts = parts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before_part"))
    own = segments.select("part", "number", (F.sum("n_ids").over(Window.partitionBy("part").orderBy("number")) - F.col("n_ids")).alias("before"))
    starts = own.join(parts, "part").select("part", "number", (F.col("before") + F.col("before_part")).alias("before"))
    out = rows.join(starts, ["part", "number"])
    return out.select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32")
