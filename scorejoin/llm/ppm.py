"""Language-model scores by prediction by partial matching over bytes.

The trie of byte contexts up to ``order`` holds how often each byte followed each context. A byte is
predicted by the longest context seen; a byte that never followed it costs an escape (as many
chances as the context has distinct followers, method C) and is predicted by the next shorter
context, without the bytes excluded by the longer one; below order 0 the rest is uniform. A text ends
with byte 0xFF, which UTF-8 never uses and which also fills the contexts of its beginning.

Followers of a context also follow its shorter forms, so what the shorter form must exclude is a sum
that is stored with the context: scoring is table look-ups, vectorised over all bytes of a step, the
common case (longest context known, byte known) in one hash table, in constant memory.

``score_texts`` uses a trie pretrained on the corpus, ``adaptive_score`` one that starts empty and
learns while it reads a single text. A trie of at most ``max_nodes`` deepest nodes is broadcast as a
whole. A larger one stays in stored tables, one of nodes and one of contexts for each order, but for
its shallow orders of at most ``max_nodes`` nodes (orders 0 and 1 always): every gram of the corpus is
scored once by joins on its node and its context, the most frequent grams are broadcast with their
scores, and the others are joined to the documents by shuffle. Both ways give the same scores; no
gram is left out.

The word model beside it (``base_score``) counts all training tokens. The most frequent ones, at
most ``HOT_TOKENS``, are broadcast and summed up in place; the others are joined by shuffle.

Edge cases: a null or empty text is the end alone; a null doc_id is held out; an empty training set
gives uniform bytes; repeated rows count and are scored each; other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit as tk
from .store import materialize

HOT_TOKENS = 300_000
_U = np.uint64
END = 255
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


@dataclass(frozen=True)
class Ppm:
    order: int = 4
    max_nodes: int = 4_000_000


def held_out(doc_id: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 10, is 0; a null id is held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 10 == 0, F.lit(True))


def _mask(n: int) -> np.uint64:
    return _U((1 << 8 * n) - 1)


def gram_keys(data: np.ndarray, offs: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """For every byte and every end: its row, and the byte with its ``order`` bytes before, packed."""
    n = len(offs) - 1
    sizes = np.diff(offs)
    buffer = np.full(len(data) + order * (n + 1), END, dtype=np.uint8)
    buffer[np.arange(len(data)) + order * (np.repeat(np.arange(n), sizes) + 1)] = _LOWER[data]
    rows = np.repeat(np.arange(n), sizes + 1)
    at = np.arange(len(rows)) + order + rows * (order - 1)
    keys = buffer[at].astype(_U)
    for k in range(1, order + 1):
        keys |= buffer[at - k].astype(_U) << _U(8 * k)
    return rows, keys


def _slot(keys: np.ndarray, bits: int) -> np.ndarray:
    return ((keys * _U(0x9E3779B97F4A7C15)) >> _U(64 - bits)).astype(np.int64)


class Known:
    """Packed grams and a value of each, in one hash table."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(2 * len(keys)).bit_length())
        size = 1 << self.bits
        self.table, self.value = np.full(size, ~_U(0), _U), np.zeros(size, np.float32)
        slot = _slot(keys, self.bits)
        while len(keys):
            free = self.table[slot] == ~_U(0)
            self.table[slot[free]] = keys[free]
            done = self.table[slot] == keys
            self.value[slot[done]] = values[done]
            keys, values, slot = keys[~done], values[~done], (slot[~done] + 1) & (size - 1)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The value of each key, and the places of those that are not in the table."""
        out = np.zeros(len(keys))
        at, slot, rest = np.arange(len(keys)), _slot(keys, self.bits), []
        while len(at):
            here = self.table[slot]
            hit = here == keys[at]
            out[at[hit]] = self.value[slot[hit]]
            empty = here == ~_U(0)
            rest.append(at[empty])
            on = ~hit & ~empty
            at, slot = at[on], (slot[on] + 1) & ((1 << self.bits) - 1)
        return out, np.concatenate([np.zeros(0, np.int64), *rest])


class Trie:
    """Context tables of all orders, made from the counts of the longest grams."""

    def __init__(self, grams: np.ndarray, counts: np.ndarray, order: int):
        self.order = order
        self.levels = []
        for k in range(order, -1, -1):
            nodes, at = np.unique(grams & _mask(k + 1), return_inverse=True)
            c = np.bincount(at, counts, minlength=len(nodes))
            contexts, home = np.unique(nodes >> _U(8), return_inverse=True)
            self.levels.append([nodes, c, contexts, np.bincount(home, c, minlength=len(contexts)), np.bincount(home, minlength=len(contexts)).astype(float), np.zeros(len(contexts))])
        for k in range(order, 0, -1):
            longer, shorter = self.level(k), self.level(k - 1)
            parent = shorter[1][np.searchsorted(shorter[0], longer[0] & _mask(k))]
            longer[5] = np.bincount(np.searchsorted(longer[2], longer[0] >> _U(8)), parent, minlength=len(longer[2]))
        nodes, c, contexts, total, types, _ = self.level(order)
        home = np.searchsorted(contexts, nodes >> _U(8))
        self.known = Known(nodes, np.log10(c / (total[home] + types[home])).astype(np.float32) if len(nodes) else np.zeros(0, np.float32))

    def level(self, k: int) -> list[np.ndarray]:
        """Nodes, counts; contexts, their totals, distinct followers, and the counts that these
        followers have one order below."""
        return self.levels[self.order - k]

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The log10 probability of each packed gram's last byte; no gram is left open."""
        out, at = self.known.find(keys)
        if len(at):
            out[at] = self.escaped(keys[at])
        return out, at[:0]

    def escaped(self, keys: np.ndarray, less: np.ndarray | float = 0.0, fewer: np.ndarray | float = 0.0) -> np.ndarray:
        """The same by the tables of all orders; ``less`` and ``fewer`` are the counts and the
        followers that a longer context has excluded."""
        out = np.zeros(len(keys))
        at = np.arange(len(keys))
        less, fewer = np.zeros(len(keys)) + less, np.zeros(len(keys)) + fewer
        for k in range(self.order, -1, -1):
            nodes, c, contexts, total, types, below = self.level(k)
            if not len(nodes):
                continue
            ctx = (keys[at] >> _U(8)) & _mask(k)
            i = np.minimum(np.searchsorted(contexts, ctx), len(contexts) - 1)
            seen = contexts[i] == ctx
            node = keys[at] & _mask(k + 1)
            j = np.minimum(np.searchsorted(nodes, node), len(nodes) - 1)
            hit = nodes[j] == node
            left, kinds = total[i] - less[at], types[i] - fewer[at]
            whole = left + kinds
            out[at[hit]] += np.log10(c[j[hit]] / whole[hit])
            escape = seen & ~hit & (whole > 0)
            out[at[escape]] += np.log10(kinds[escape] / whole[escape])
            less[at], fewer[at] = np.where(seen, below[i], 0.0), np.where(seen, types[i], 0.0)
            at = at[~hit]
            if not len(at):
                return out
        known = len(self.level(0)[0])
        out[at] -= math.log10(256 - known)
        return out


def adaptive_score(text: str | None, order: int = 4) -> float:
    """The log10 probability of a text under a trie that learns from the text alone, as it reads it."""
    data = (text or "").encode().translate(bytes(_LOWER)) + bytes([END])
    past = bytes([END]) * order
    seen: dict[bytes, dict[int, int]] = {}
    out = 0.0
    for s in data:
        excluded: set[int] = set()
        for k in range(order, -1, -1):
            followers = seen.get(past[order - k :])
            if not followers:
                continue
            live = {x: n for x, n in followers.items() if x not in excluded}
            whole = sum(live.values()) + len(live)
            if s in live:
                out += math.log10(live[s] / whole)
                break
            if live:
                out += math.log10(len(live) / whole)
            excluded |= followers.keys()
        else:
            out -= math.log10(256 - len(excluded))
        for k in range(order + 1):
            followers = seen.setdefault(past[order - k :], {})
            followers[s] = followers.get(s, 0) + 1
        past = (past + bytes([s]))[-order:] if order else b""
    return out


def _merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, at = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
    return keys, np.bincount(at, np.concatenate([p[1] for p in parts]), minlength=len(keys)).astype(np.int64)


def _counted(texts: DataFrame, keys_of, name: str) -> DataFrame:
    """(name, n): how often each key of ``keys_of`` occurs; combined in each task before the shuffle."""

    def run(batches):
        parts: list[tuple[np.ndarray, np.ndarray]] = []
        held = 0
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(0))
            for i, j in tk.steps(offs):
                parts.append(np.unique(keys_of(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]), return_counts=True))
                held += len(parts[-1][0])
                if held > 2_000_000 and len(parts) > 1:
                    parts = [_merged(parts)]
                    held = len(parts[0][0])
                    if held > 1_000_000:
                        yield pa.RecordBatch.from_arrays([pa.array(parts[0][0].view(np.int64)), pa.array(parts[0][1])], [name, "n"])
                        parts, held = [], 0
        if parts:
            keys, n = _merged(parts)
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], [name, "n"])

    return texts.mapInArrow(run, f"{name} long, n long").groupBy(name).agg(F.sum("n").alias("n"))


def _least_count(counts: DataFrame, most: int) -> int:
    """The least count from which at most ``most`` rows remain."""
    total, least = 0, 1
    for r in counts.groupBy("n").agg(F.count("*").alias("rows")).orderBy(F.desc("n")).toLocalIterator():
        total += r.rows
        if total > most:
            return r.n + 1
        least = r.n
    return min(least, 1)


def gram_counts(texts: DataFrame, p: Ppm = Ppm()) -> DataFrame:
    """(gram, n) of a table with the one column ``text``, stored."""
    return materialize(_counted(texts, lambda d, o: gram_keys(d, o, p.order)[1], "gram"), "grams")


def _trie(grams: DataFrame, order: int) -> Trie:
    got = grams.toArrow()
    return Trie(got.column("gram").to_numpy().view(_U), got.column("n").to_numpy().astype(float), order)


def _bytes(gram: str, n: int, skip: int = 0) -> Column:
    """The last ``n`` bytes of a packed gram before its last ``skip`` ones."""
    return F.shiftright(F.col(gram), 8 * skip).bitwiseAND(F.lit((1 << 8 * n) - 1))


def gram_scores(grams: DataFrame, asked: DataFrame, p: Ppm = Ppm()) -> DataFrame:
    """(gram, n, value): the log10 probability of the last byte of every gram of ``grams`` (the
    training counts) and of ``asked``, for tries of any size; n is how often the gram occurs."""
    nodes, low = {p.order: grams}, p.order
    while low > 1 and (low == p.order or nodes[low].count() > p.max_nodes):
        low -= 1
        nodes[low] = materialize(nodes[low + 1].groupBy(_bytes("gram", low + 1).alias("gram")).agg(F.sum("n").alias("n")), f"nodes{low}")
    trie = _trie(nodes[low], low)
    contexts = {}
    for k in range(p.order, low, -1):
        shorter = nodes[k - 1].select(F.col("gram").alias("short"), F.col("n").alias("parent"))
        made = nodes[k].withColumn("short", _bytes("gram", k)).join(shorter, "short")
        made = made.groupBy(_bytes("gram", k, 1).alias("ctx")).agg(F.sum("n").alias("total"), F.count("*").alias("types"), F.sum("parent").alias("below"))
        contexts[k] = materialize(made, f"contexts{k}")

    seen = grams.withColumn("ctx", _bytes("gram", p.order, 1)).join(contexts[p.order], "ctx")
    seen = seen.select("gram", "n", F.log10(F.col("n") / (F.col("total") + F.col("types"))).alias("value"))
    new = asked.join(grams.select("gram"), "gram", "left_anti")
    new = new.select("gram", "n", F.lit(0.0).alias("value"), F.lit(0).cast("long").alias("less"), F.lit(0).cast("long").alias("fewer"))
    done = [seen]
    for k in range(p.order, low, -1):
        own = nodes[k].select(F.col("gram").alias("node"), F.col("n").alias("c"))
        new = new.withColumn("ctx", _bytes("gram", k, 1)).join(contexts[k], "ctx", "left")
        new = new.withColumn("node", _bytes("gram", k + 1)).join(own, "node", "left") if k < p.order else new.withColumn("c", F.lit(None).cast("long"))
        kinds = F.col("types") - F.col("fewer")
        whole = F.col("total") - F.col("less") + kinds
        cost = F.when(F.col("c").isNotNull(), F.log10(F.col("c") / whole)).when(whole > 0, F.log10(kinds / whole)).otherwise(0.0)
        zero = F.lit(0).cast("long")
        new = new.select("gram", "n", (F.col("value") + cost).alias("value"), F.coalesce("below", zero).alias("less"), F.coalesce("types", zero).alias("fewer"), F.col("c").isNotNull().alias("hit"))
        new = materialize(new, f"escapes{k}")
        done.append(new.where("hit").select("gram", "n", "value"))
        new = new.where("NOT hit").drop("hit")
    sent = grams.sparkSession.sparkContext.broadcast(trie)

    def run(batches):
        for batch in batches:
            keys, n, value, less, fewer = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            value = value + sent.value.escaped(keys.view(_U), less, fewer)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(value)], ["gram", "n", "value"])

    out = new.mapInArrow(run, "gram long, n long, value double")
    for x in done:
        out = out.union(x)
    return materialize(out, "gram_scores")


def token_counts(texts: DataFrame) -> DataFrame:
    """(h, n): how often each token occurs, by the 64-bit hash of the word; the end has hash 0."""

    def keys(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        w = tk.Words(data, offs)
        return np.concatenate((w.hashes | _U(1), np.zeros(w.rows_n, _U)))

    return _counted(texts, keys, "h")


def _lists(rows: np.ndarray, keys: np.ndarray, n: int) -> tuple[pa.ListArray, pa.ListArray]:
    """For each of ``n`` rows its distinct keys, and how often it has each of them."""
    turn = np.lexsort((keys, rows))
    rows, keys = rows[turn], keys[turn]
    first = np.flatnonzero(np.concatenate((np.ones(min(len(rows), 1), bool), (rows[1:] != rows[:-1]) | (keys[1:] != keys[:-1]))))
    ends = pa.array(np.concatenate(([0], np.cumsum(np.bincount(rows[first], minlength=n)))).astype(np.int32))
    times = np.diff(np.concatenate((first, [len(rows)]))).astype(np.int64)
    return pa.ListArray.from_arrays(ends, pa.array(keys[first].view(np.int64))), pa.ListArray.from_arrays(ends, pa.array(times))


def score(docs: DataFrame, p: Ppm = Ppm()) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document."""
    learn = docs.where(~held_out()).select(F.coalesce("text", F.lit("")).alias("text"))
    grams, table = gram_counts(learn, p), None
    if p.order <= 1 or grams.count() <= p.max_nodes:
        known = _trie(grams, p.order)
    else:
        table = gram_scores(grams, gram_counts(docs.where(held_out()).select(F.coalesce("text", F.lit("")).alias("text")), p), p)
        often = table.where(F.col("n") >= _least_count(table, p.max_nodes)).toArrow()
        known = Known(often.column("gram").to_numpy().view(_U), often.column("value").to_numpy())
    counts = materialize(token_counts(learn), "tokens")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    hot = counts.where(F.col("n") >= _least_count(counts, HOT_TOKENS)).toArrow()
    h, n = hot.column("h").to_numpy().view(_U), hot.column("n").to_numpy()
    order = np.argsort(h)
    sent = docs.sparkSession.sparkContext.broadcast((known, h[order], np.log10(n[order] + 0.1)))

    def run(batches):
        t, hot_h, hot_log = sent.value
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(2))
            for i, j in tk.steps(offs, 1 << 20):
                part, cut = data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
                rows, keys = gram_keys(part, cut, p.order)
                value, rare = t.find(keys)
                bytes_score = np.bincount(rows, value, minlength=j - i)
                rare_lists = _lists(rows[rare], keys[rare], j - i)
                w = tk.Words(part, cut)
                hashes = np.concatenate((w.hashes | _U(1), np.zeros(j - i, _U)))
                of = np.concatenate((w.rows, np.arange(j - i)))
                at = np.minimum(np.searchsorted(hot_h, hashes), max(len(hot_h) - 1, 0))
                known = hot_h[at] == hashes if len(hot_h) else np.zeros(len(hashes), bool)
                base = np.bincount(of[known], hot_log[at[known]], minlength=j - i).astype(float)
                cold, cold_of = hashes[~known], of[~known]
                turn = np.argsort(cold_of, kind="stable")
                ends = np.concatenate(([0], np.cumsum(np.bincount(cold_of, minlength=j - i)))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(cold[turn].view(np.int64)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, j - i).cast(pa.int64()), batch.column(1).slice(i, j - i), pa.array(w.counts + 1), pa.array(np.bincount(of[known], minlength=j - i)), pa.array(base), pa.array(bytes_score), lists, *rare_lists],
                    ["doc_id", "held_out", "n_tokens", "hot", "base", "score", "cold", "rare", "times"],
                )

    made = docs.select("doc_id", held_out().alias("held_out"), "text").mapInArrow(run, "doc_id long, held_out boolean, n_tokens long, hot long, base double, score double, cold array<long>, rare array<long>, times array<long>")
    made = materialize(made.withColumn("row", F.monotonically_increasing_id()), "scored")
    cold = made.select("row", F.explode("cold").alias("h")).join(counts, "h", "left")
    cold = cold.groupBy("row").agg(F.count("n").alias("more"), F.sum(F.log10(F.coalesce("n", F.lit(0)) + 0.1)).alias("rest"))
    out = made.select("row", "doc_id", "held_out", "n_tokens", "hot", "base", "score").join(cold, "row", "left")
    if table is not None:
        rare = made.select("row", F.explode(F.arrays_zip("rare", "times")).alias("g")).select("row", F.col("g.rare").alias("gram"), F.col("g.times").alias("times"))
        rare = rare.join(table.select("gram", "value"), "gram").groupBy("row").agg(F.sum(F.col("times") * F.col("value")).alias("rest_score"))
        out = out.join(rare, "row", "left").withColumn("score", F.col("score") + F.coalesce("rest_score", F.lit(0.0)))
    whole = math.log10(total.n + 0.1 * (total.v + 1))
    base = F.col("base") + F.coalesce("rest", F.lit(0.0)) - F.col("n_tokens") * whole
    return out.select("doc_id", "held_out", "n_tokens", (F.col("hot") + F.coalesce("more", F.lit(0))).alias("n_known"), F.lit(total.n).cast("long").alias("train_tokens"), base.alias("base_score"), "score")
