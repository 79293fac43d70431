"""Exact URL lists in a cascade of Bloom filters.

Level 1 encodes the listed keys. The keys of the corpus (its complete key universe) that level 1
admits without being listed are encoded by level 2, the listed keys that level 2 admits by level 3,
and so on until a level admits no wrong key. A key of the universe is listed exactly if the first
level that rejects it has an even number. Judging needs the levels alone, no join with the list.

Sizes: level 1 is built with a false-positive rate of listed / (sqrt(2) * universe), so the wrong
keys that reach the driver are about as many as the listed ones, whatever the corpus is.

Edge cases: a null url or one without ``://`` has empty host and path and gets the default verdict;
an empty list gives a cascade without levels that admits nothing; repeated rows and keys are harmless;
a null page_id is judged like any other; other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Rules in force and hosts blocked where no rule fits.
RULES = {"com/": "allow", "example.com/en/": "block", "www.example.com/en/": "allow", "net/es/": "block", "net/fr/": "block"}
BLOCKED_HOSTS = ("ads-track.example.net", "ads-track.example.org", "cheap-pills.example.net", "cheap-pills.example.org", "spam-farm.example.net", "spam-farm.example.org")


def host_of(url: str = "url") -> Column:
    """The part after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased."""
    rest = F.when(F.instr(F.col(url), "://") > 0, F.substring_index(F.expr(f"substr({url}, instr({url}, '://') + 3)"), "#", 1)).otherwise("")
    host = F.substring_index(F.substring_index(rest, "?", 1), "/", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: str = "url") -> Column:
    """What follows the host up to ``?``, ``#`` or the end."""
    rest = F.when(F.instr(F.col(url), "://") > 0, F.substring_index(F.expr(f"substr({url}, instr({url}, '://') + 3)"), "#", 1)).otherwise("")
    whole = F.substring_index(rest, "?", 1)
    return F.coalesce(F.when(F.instr(whole, "/") > 0, F.substring(whole, F.instr(whole, "/"), F.length(whole))).otherwise(""), F.lit(""))


def key_hash(key: Column) -> Column:
    return F.xxhash64(key)


@dataclass(frozen=True)
class Level:
    bits: np.ndarray
    size: int
    probes: int
    number: int

    def admits(self, h: np.ndarray) -> np.ndarray:
        """Whether all probe bits of each key hash are set."""
        ok = np.ones(len(h), dtype=bool)
        for p in _places(h, self.size, self.probes, self.number):
            ok &= (self.bits[(p >> np.uint64(3)).astype(np.int64)] >> (p & np.uint64(7)).astype(np.uint8) & 1).astype(bool)
        return ok


def _places(h: np.ndarray, size: int, probes: int, number: int):
    """The bits of each key hash, probe by probe (double hashing, other for each level)."""
    a = (h.view(np.uint64) ^ np.uint64(number * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) * np.uint64(0xBF58476D1CE4E5B9)
    a ^= a >> np.uint64(29)
    b = (a * np.uint64(0x94D049BB133111EB)) | np.uint64(1)
    for i in range(probes):
        yield (a + np.uint64(i) * b) % np.uint64(size)


def build_level(h: np.ndarray, rate: float, number: int) -> Level:
    """A Bloom filter of the key hashes ``h``."""
    rate = min(0.5, max(rate, 1e-9))
    size = max(64, math.ceil(-max(1, len(h)) * math.log(rate) / math.log(2) ** 2))
    probes = max(1, round(-math.log2(rate)))
    bits = np.zeros((size + 7) // 8, np.uint8)
    for p in _places(h, size, probes, number):
        np.bitwise_or.at(bits, (p >> np.uint64(3)).astype(np.int64), np.left_shift(np.uint8(1), (p & np.uint64(7)).astype(np.uint8)))
    return Level(bits, size, probes, number)


class Cascade:
    """Levels in order; ``contains`` is exact for keys of the universe they were built over."""

    def __init__(self, levels: list[Level]):
        self.levels = levels

    def contains(self, h: np.ndarray) -> np.ndarray:
        h = np.ascontiguousarray(h, dtype=np.int64)
        answer = np.zeros(len(h), dtype=bool)
        at = np.arange(len(h))
        for k, level in enumerate(self.levels):
            at = at[level.admits(h[at])]
            answer[at] = k % 2 == 0
        return answer


def _hashes(spark: SparkSession, listed: list[str]) -> np.ndarray:
    """The key hashes of ``listed``, in its order."""
    rows = spark.createDataFrame(list(enumerate(listed)), "i int, k string").select("i", key_hash(F.col("k")).alias("h")).collect()
    return np.array([r.h for r in sorted(rows)], dtype=np.int64)


def build_cascades(lists: dict[str, list[str]], universe: DataFrame, max_levels: int = 64) -> dict[str, Cascade]:
    """For each list the cascade that is exact over ``universe`` (columns key, key_hash; any repeats).

    The corpus is read twice, whatever the number of lists: once for the size of the universe, once to
    find the keys that the first levels admit wrongly. Only the distinct wrong keys come to the driver,
    about as many as are listed (see the module's notes). A key that has the hash of a listed one but is
    another is an error, as no filter of hashes could tell them apart."""
    spark = universe.sparkSession
    filled = {n: sorted(set(keys)) for n, keys in lists.items() if keys}
    if not filled:
        return {n: Cascade([]) for n in lists}
    hashes = {n: _hashes(spark, keys) for n, keys in filled.items()}
    size = universe.agg(F.approx_count_distinct("key_hash")).first()[0]
    firsts = {n: build_level(h, len(h) / (math.sqrt(2) * max(len(h), size)), 1) for n, h in hashes.items()}
    known = {n: dict(zip(h.tolist(), filled[n])) for n, h in hashes.items()}
    sent = spark.sparkContext.broadcast((firsts, known))

    def admitted(batches):
        levels, of_hash = sent.value
        for batch in batches:
            h = batch.column(1).to_numpy()
            for n, level in levels.items():
                at = np.flatnonzero(level.admits(h))
                if not len(at):
                    continue
                met = set(zip(h[at].tolist(), batch.column(0).take(pa.array(at)).to_pylist()))
                wrong = sorted((x, k if x in of_hash[n] else None) for x, k in met if of_hash[n].get(x) != k)
                yield pa.RecordBatch.from_arrays([pa.array([n] * len(wrong), pa.string()), pa.array([x for x, _ in wrong], pa.int64()), pa.array([k for _, k in wrong], pa.string())], ["list", "key_hash", "collides"])

    found = universe.select("key", "key_hash").mapInArrow(admitted, "list string, key_hash long, collides string").distinct()
    outside: dict[str, list[int]] = {n: [] for n in filled}
    for r in found.toLocalIterator():
        if r.collides is not None:
            raise RuntimeError(f"{r.collides!r} has the hash of another key that is listed")
        outside[r.list].append(r.key_hash)
    out = {n: Cascade([]) for n in lists}
    for n, first in firsts.items():
        levels, encode, refuse = [first], np.array(sorted(outside[n]), dtype=np.int64), hashes[n]
        while len(encode):
            if len(levels) >= max_levels:
                raise RuntimeError("the cascade does not end")
            levels.append(build_level(encode, 0.5, len(levels) + 1))
            encode, refuse = refuse[levels[-1].admits(refuse)], encode
        out[n] = Cascade(levels)
    return out


def build_cascade(listed: list[str], universe: DataFrame, max_levels: int = 64) -> Cascade:
    """The cascade of one list."""
    return build_cascades({"": listed}, universe, max_levels)[""]


def candidate_keys(host: Column, path: Column, lengths: list[int]) -> Column:
    """All keys that could be listed for a url, longest first: each host suffix with each path
    prefix of a listed length."""
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))

    def with_prefix(n: int) -> Column:
        return F.transform(suffixes, lambda s: F.when(F.length(path) >= n, F.concat(s, F.substring(path, 1, n))))

    made = [with_prefix(n) for n in lengths]
    keys = F.filter(F.flatten(F.array(*made)), lambda k: k.isNotNull())
    return F.when(host == "", F.array().cast("array<string>")).otherwise(
        F.transform(F.array_sort(F.transform(keys, lambda k: F.struct((-F.length(k)).alias("n"), k.alias("k")))), lambda s: s["k"])
    )


def judge(pages: DataFrame, rules: dict[str, str] | None = None, blocked: tuple[str, ...] = BLOCKED_HOSTS) -> DataFrame:
    """page_id, host, path, rule, verdict for every row. Rules win by length; without one the
    verdict is block if the host is among ``blocked``, else allow."""
    rules = RULES if rules is None else rules
    lengths = sorted({len(r) - r.index("/") for r in rules})
    page = pages.select("page_id", host_of().alias("host"), path_of().alias("path"))
    page = page.withColumn("keys", candidate_keys(F.col("host"), F.col("path"), lengths))
    page = page.withColumn("hashes", F.concat(F.transform("keys", key_hash), F.array(key_hash(F.concat(F.lit("host:"), "host")))))
    each = F.explode(F.arrays_zip(F.concat("keys", F.array(F.concat(F.lit("host:"), "host"))).alias("key"), F.col("hashes").alias("key_hash"))).alias("e")
    universe = page.select(each).select("e.key", "e.key_hash")
    lists = {v: [r for r, x in rules.items() if x == v] for v in ("allow", "block")} | {"hosts": [f"host:{x}" for x in blocked]}
    sent = pages.sparkSession.sparkContext.broadcast(build_cascades(lists, universe))

    def run(batches):
        lists = sent.value
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            ends = np.cumsum(pc.list_value_length(batch.column(4)).to_numpy(zero_copy_only=False))
            starts = np.concatenate(([0], ends[:-1]))
            flat = batch.column(4).flatten().to_numpy()
            # The last key of a row is its whole host, the others are those a rule may have, longest first.
            ok, no = lists["allow"].contains(flat), lists["block"].contains(flat)
            fits = ok | no
            fits[ends - 1] = False
            first = np.minimum.reduceat(np.where(fits, np.arange(len(flat)), len(flat)), starts)
            ruled = first < ends
            at = np.where(ruled, first, ends - 1)
            blocks = np.where(ruled, ~ok[at], lists["hosts"].contains(flat[ends - 1]))
            rule = batch.column(3).flatten().take(pa.array(np.where(ruled, at - np.arange(n), 0), mask=~ruled))
            verdict = pa.array(np.where(blocks, "block", "allow"), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1), batch.column(2), rule, verdict], ["page_id", "host", "path", "rule", "verdict"])

    return page.select("page_id", "host", "path", "keys", "hashes").mapInArrow(run, "page_id long, host string, path string, rule string, verdict string")


_CASES = " UNION ALL ".join(f"SELECT '{r}' AS rule, '{r.split('/', 1)[0]}' AS rh, '/{r.split('/', 1)[1]}' AS rp, '{v}' AS v" for r, v in RULES.items())
ORACLE = f"""
WITH rules AS ({_CASES}),
u AS (SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(regexp_replace(rest, '^[^/?#]*', ''), '^[^?#]*') AS path FROM u),
m AS (SELECT page_id, arg_max(rule, length(rule)) AS rule, arg_max(v, length(rule)) AS v FROM p JOIN rules
    ON (host = rh OR suffix(host, '.' || rh)) AND starts_with(path, rp) GROUP BY page_id)
SELECT page_id, host, path, rule, coalesce(v, CASE WHEN host IN ({", ".join(f"'{x}'" for x in BLOCKED_HOSTS)}) THEN 'block' ELSE 'allow' END) AS verdict
FROM p LEFT JOIN m USING (page_id)
"""
