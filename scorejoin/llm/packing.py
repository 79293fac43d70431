"""Packing token runs into sequences by a configuration linear program.

A configuration says how many pieces of each length class stand in one sequence. The program
(fewest sequences that cover the length histogram) is solved by multiplicative weights: prices of
the classes fall as they get covered, the best configuration at the current prices is found by
knapsack dynamic programming, and covered classes leave. The solution is rounded down and what is
left is packed best-fit on the histogram. Only the histogram (at most ``capacity / quantum`` counts)
comes to the driver, whatever the corpus is; pieces find their sequence by their rank in their class.

Edge cases: a null or empty text is one piece of the end id alone; a document longer than the
capacity is cut, its first piece being the shorter one; repeated rows are packed each; an empty
table gives an empty result; other columns are not read.
"""

from __future__ import annotations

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


@dataclass(frozen=True)
class Packing:
    """quantum: lengths are rounded up to its multiples in the program; step: share of a class that
    one round may cover; rate: how fast prices fall; near: a known configuration is used again while
    its value is this share of the best; rounds: most rounds of the program."""

    capacity: int = 2048
    quantum: int = 1
    step: float = 0.3
    rate: float = 2.0
    near: float = 0.98
    rounds: int = 40_000
    bucket_rows: int = 20_000


def pieces(docs: DataFrame, p: Packing, vocabulary: str | None = None, memory: int = tokens.MEMORY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece of every document."""

    def run(batches):
        encode = tokens.encoder(vocabulary, memory=memory)
        for batch in batches:
            for i, j, ids, bounds in encode.batches(batch.column(1)):
                raw = memoryview(ids.astype("<u4", copy=False)).cast("B")
                rows = []
                for doc, a, b in zip(batch.column(0).slice(i, j - i).to_pylist(), bounds.tolist(), bounds[1:].tolist()):
                    n = b - a
                    first = n % p.capacity or p.capacity if n > p.capacity else n
                    cuts = [0, *range(first, n + 1, p.capacity)]
                    rows += [(doc, k, x, y - x, zlib.crc32(raw[4 * (a + x) : 4 * (a + y)])) for k, (x, y) in enumerate(zip(cuts, cuts[1:]))]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], ["doc_id", "piece", "start", "length", "ids_crc32"])
        tk.release()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def best_configurations(prices: np.ndarray, sizes: np.ndarray, capacity: int, near: float = 1.0, most: int = 48) -> tuple[float, list[dict[int, int]]]:
    """The greatest value of a configuration (unbounded knapsack by dynamic programming over the
    capacity) and configurations worth at least ``near`` of it, each the best one with some size.

    A configuration says how often it takes each index of ``sizes`` (ascending)."""
    best = np.zeros(capacity + 1)
    took = np.full(capacity + 1, -1)
    fits = np.searchsorted(sizes, np.arange(capacity + 1), "right").tolist()
    for c in range(int(sizes[0]), capacity + 1):
        n = fits[c]
        value = prices[:n] + best[c - sizes[:n]]
        k = int(value.argmax())
        if value[k] > best[c - 1]:
            best[c], took[c] = value[k], k
        else:
            best[c] = best[c - 1]
    worth = prices + best[capacity - sizes]
    found = {}
    for k in np.argsort(-worth, kind="stable")[:most]:
        if found and worth[k] < near * worth.max():
            break
        config, c = {int(k): 1}, capacity - int(sizes[k])
        while c > 0:
            if took[c] < 0:
                c -= 1
            else:
                config[int(took[c])] = config.get(int(took[c]), 0) + 1
                c -= int(sizes[took[c]])
        found[tuple(sorted(config.items()))] = config
    return float(worth.max()), list(found.values())


@dataclass
class Plan:
    """Configurations (class index -> times) with how many sequences use each; ``bound`` is the
    least number of sequences that the program's prices prove for the rounded lengths."""

    sizes: np.ndarray
    used: list[tuple[dict[int, int], int]]
    bound: float

    @property
    def sequences(self) -> int:
        return sum(n for _, n in self.used)


def solve(counts: dict[int, int], capacity: int, p: Packing) -> Plan:
    """Cover ``counts`` (size -> pieces, sizes up to ``capacity``) with few configurations."""
    sizes = np.array(sorted(counts), dtype=np.int64)
    need = np.array([counts[s] for s in sizes], dtype=float)
    if not len(sizes):
        return Plan(sizes, [], 0.0)
    price = sizes / capacity
    covered = np.zeros(len(sizes))
    known: list[tuple[np.ndarray, np.ndarray]] = []  # configurations so far: classes and times
    mass: list[float] = []
    flat, owner = np.zeros((2, 0)), np.zeros(0, np.int64)
    bound, value = float(need @ price), np.inf
    for _ in range(p.rounds):
        open_ = np.flatnonzero(price > 0)
        if not len(open_):
            break
        # Prices only fall, so the last best value bounds the next one from above.
        worth = np.bincount(owner, price[flat[0].astype(np.int64)] * flat[1], minlength=len(known)) if known else np.zeros(1)
        k = int(worth.argmax())
        if not known or worth[k] < p.near * value:
            value, configs = best_configurations(price[open_], sizes[open_], capacity, p.near)
            bound = max(bound, float(need @ price) / value)
            k = len(known)
            for config in configs:
                known.append((open_[list(config)], np.array(list(config.values()), dtype=float)))
                mass.append(0.0)
                flat = np.concatenate((flat, np.array(known[-1], dtype=float)), axis=1)
                owner = np.concatenate((owner, np.full(len(config), len(known) - 1)))
        at, times = known[k]
        keep = price[at] > 0
        at, times = at[keep], times[keep]
        amount = float((np.minimum(np.maximum(p.step * need[at], 1.0), need[at] - covered[at]) / times).min())
        mass[k] += amount
        covered[at] += amount * times
        price[at] *= np.exp(-p.rate * amount * times / need[at])
        price[at[covered[at] >= need[at] - 1e-6]] = 0.0
    left = need.astype(np.int64)
    used = []
    for k in sorted(range(len(known)), key=lambda k: -mass[k]):
        config = {int(i): int(t) for i, t in zip(*known[k])}
        n = min([int(mass[k] + 1e-6), *(int(left[i]) // t for i, t in config.items())])
        if n:
            used.append((config, n))
            for i, t in config.items():
                left[i] -= n * t
    return Plan(sizes, used + best_fit(left, sizes, capacity), bound)


def best_fit(left: np.ndarray, sizes: np.ndarray, capacity: int) -> list[tuple[dict[int, int], int]]:
    """Pack the counts ``left``: the largest size first, then the largest that still fits; each
    filling is repeated while its pieces last."""
    left, used = left.copy(), []
    while left.any():
        room, config = capacity, {}
        for i in np.flatnonzero(left)[::-1]:
            n = min(int(left[i]), room // int(sizes[i]))
            if n:
                config[int(i)] = n
                room -= n * int(sizes[i])
        times = min(int(left[i]) // n for i, n in config.items())
        used.append((config, times))
        for i, n in config.items():
            left[i] -= n * times
    return used


def slots(plan: Plan) -> tuple[np.ndarray, ...]:
    """Where the pieces of each class go, as runs of ranks: class size, first rank, sequences of
    the configuration, first sequence id, slot; sorted by (size, first rank)."""
    at = np.zeros(len(plan.sizes), dtype=np.int64)
    rows, base = [], 0
    for config, n in plan.used:
        slot = 0
        for i in sorted(config, key=lambda i: -plan.sizes[i]):
            rows.append((int(plan.sizes[i]), int(at[i]), n, base, slot))
            at[i] += n * config[i]
            slot += config[i]
        base += n
    rows.sort()
    return tuple(np.array(c, dtype=np.int64) for c in zip(*rows)) if rows else tuple(np.zeros(0, np.int64) for _ in range(5))


def place(made: DataFrame, p: Packing = Packing()) -> DataFrame:
    """``made`` (rows with a ``length``, doc_id, piece) with sequence_id and offset."""
    unit = F.ceil(F.col("length") / p.quantum)
    counts = {r.unit: r.n for r in made.groupBy(unit.alias("unit")).agg(F.count("*").alias("n")).collect()}
    plan = solve(counts, p.capacity // p.quantum, p)
    sent = made.sparkSession.sparkContext.broadcast(slots(plan))
    buckets = max(1, sum(counts.values()) // p.bucket_rows)
    keyed = made.withColumn("unit", unit).withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    sized = keyed.groupBy("unit", "bucket").agg(F.count("*").alias("n"))
    before = sized.select("unit", "bucket", (F.sum("n").over(Window.partitionBy("unit").orderBy("bucket")) - F.col("n")).alias("before"))
    in_bucket = Window.partitionBy("unit", "bucket").orderBy("doc_id", "piece", "ids_crc32")
    ranked = keyed.withColumn("r", F.row_number().over(in_bucket) - 1).join(before, ["unit", "bucket"]).withColumn("rank", F.col("r") + F.col("before"))

    def run(batches):
        size, first, n, base, slot = sent.value
        keys = size * (1 << 44) + first
        for batch in batches:
            names = batch.schema.names
            unit, rank = (batch.column(names.index(x)).to_numpy(zero_copy_only=False).astype(np.int64) for x in ("unit", "rank"))
            k = np.searchsorted(keys, unit * (1 << 44) + rank, "right") - 1
            off = rank - first[k]
            cols = [batch.column(names.index(x)) for x in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(base[k] + off % n[k]), pa.array(slot[k] + off // n[k])], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "slot"])

    put = ranked.select("unit", "rank", "doc_id", "piece", "start", "length", "ids_crc32").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, slot long")
    ahead = Window.partitionBy("sequence_id").orderBy("slot")
    return put.withColumn("offset", F.sum("length").over(ahead) - F.col("length")).drop("slot")


def pack(docs: DataFrame, p: Packing = Packing(), vocabulary: str | None = None, memory: int = tokens.MEMORY) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset. ``memory``:
    words that a worker remembers; the result does not depend on it."""
    return place(materialize(pieces(docs, p, vocabulary, memory), "pieces"), p)
