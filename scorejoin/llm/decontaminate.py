"""Benchmark decontamination by spaced seeds. DataFrame functions only.

A seed is a mask over a window of tokens; the hash of the window takes the marked tokens only, so a
substituted token under a gap does not change it. Seeds of the benchmark and of the corpus are
joined on the hash; each hit fixes an alignment (a diagonal), on which the whole item is laid
against the document and the best stretch is scored: +1 for an equal token, ``penalty`` off for
another. A stretch of ``need`` or more (for short items half their length) is a leak.

Only hits are shuffled, never texts: documents with a hit are found first and read again for the
check. The benchmark side is broadcast if it has at most ``BROADCAST_SEEDS`` seeds, which is
counted; else both sides are shuffled on the hash.

Edge cases: null or empty texts have no tokens and no hits; items shorter than a mask are looked
for with a full mask of their own length; a null doc_id is never reported as leaked; repeated rows
give repeated result rows; other columns pass through ``remove`` unread.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialize, only_ids

#: Rows of (hash, item, position), about 40 bytes each, that may be broadcast.
BROADCAST_SEEDS = 2_000_000
# Seed masks (weight 6) and the punctuation that is dropped.
MASKS = ("1110111", "11100111")
PUNCTUATION = ".,;:!?\"'()[]{}<>|*#`~…“”‘’«»¿¡"


@dataclass(frozen=True)
class Leak:
    masks: tuple[str, ...] = MASKS
    penalty: int = 1
    need: int = 10
    share: float = 0.5


def token_hashes(text: str = "text") -> Column:
    """Hashes of the lower-cased words without punctuation."""
    plain = F.translate(F.lower(F.coalesce(F.col(text), F.lit(""))), PUNCTUATION, "")
    return F.transform(F.filter(F.split(plain, r"[\x20\x09-\x0D]+"), lambda w: w != ""), lambda w: F.xxhash64(w))


def seeds(tokens: str, masks: tuple[str, ...]) -> Column:
    """An array of (key, pos) of all windows under all masks."""

    def of(number: int, mask: str) -> Column:
        marked = [i for i, c in enumerate(mask) if c == "1"]
        last = F.size(tokens) - len(mask)

        def at(i: Column) -> Column:
            return F.struct(F.xxhash64(F.lit(number), *(F.get(F.col(tokens), i + o) for o in marked)).alias("key"), i.alias("pos"))

        return F.when(last >= 0, F.transform(F.sequence(F.lit(0), F.greatest(last, F.lit(0))), at)).otherwise(F.array().cast("array<struct<key:bigint,pos:int>>"))

    return F.concat(*(of(k, m) for k, m in enumerate(masks)))


def find(docs: DataFrame, benchmark: DataFrame, how: Leak = Leak()) -> DataFrame:
    """doc_id, n_items, items (ids of leaked items), best_overlap (net equal tokens), leaked."""
    items = materialize(benchmark.select("item_id", token_hashes().alias("item")), "items")
    span = max(map(len, how.masks))
    short = [r.n for r in items.select(F.size("item").alias("n")).where(f"n > 0 AND n < {span}").distinct().collect()]
    masks = (*how.masks, *("1" * n for n in sorted(short) if "1" * n not in how.masks))
    sown = materialize(items.select("item_id", F.explode(seeds("item", masks)).alias("s")).select("s.key", "item_id", F.col("s.pos").alias("item_pos")), "seeds")
    side = F.broadcast(sown) if sown.limit(BROADCAST_SEEDS + 1).count() <= BROADCAST_SEEDS else sown

    ours = docs.where("doc_id IS NOT NULL").select("doc_id", token_hashes().alias("tokens"))
    spread = ours.select("doc_id", F.explode(seeds("tokens", masks)).alias("s")).select("doc_id", "s.key", "s.pos")
    hits = spread.join(side, "key").select("doc_id", "item_id", (F.col("pos") - F.col("item_pos")).alias("diagonal"))
    hits = materialize(hits.distinct(), "hits")

    near = only_ids(docs.select("doc_id", "text"), materialize(hits.select("doc_id").distinct(), "ids"), "doc_id").select("doc_id", token_hashes().alias("tokens"))
    laid = near.join(hits, "doc_id").join(items, "item_id")
    a, b = F.greatest("diagonal", F.lit(0)), F.greatest(-F.col("diagonal"), F.lit(0))
    length = F.least(F.size("tokens") - a, F.size("item") - b)
    marks = F.zip_with(F.slice("tokens", a + 1, length), F.slice("item", b + 1, length), lambda x, y: F.when(x == y, 1).otherwise(-how.penalty))

    def best(s: Column, x: Column) -> Column:
        run = F.greatest(s["run"] + x, F.lit(0))
        return F.struct(run.alias("run"), F.greatest(s["best"], run).alias("best"))

    zero = F.struct(F.lit(0).alias("run"), F.lit(0).alias("best"))
    need = F.greatest(F.least(F.lit(how.need), F.ceil(F.size("item") * how.share)), F.least(F.size("item"), F.lit(6)))
    checked = laid.select("doc_id", "item_id", F.aggregate(marks, zero, best, lambda s: s["best"]).alias("overlap"), need.alias("need"))
    leaks = checked.where("overlap >= need").groupBy("doc_id", "item_id").agg(F.max("overlap").alias("overlap"))
    per_doc = leaks.groupBy("doc_id").agg(F.count("*").alias("n_items"), F.sort_array(F.collect_list("item_id")).alias("items"), F.max("overlap").cast("long").alias("best_overlap"))
    out = docs.select("doc_id").join(per_doc, "doc_id", "left")
    return out.select("doc_id", F.coalesce("n_items", F.lit(0)).alias("n_items"), F.coalesce("items", F.array().cast("array<bigint>")).alias("items"), F.coalesce("best_overlap", F.lit(0)).alias("best_overlap"), F.col("n_items").isNotNull().alias("leaked"))


def remove(docs: DataFrame, benchmark: DataFrame, how: Leak = Leak()) -> DataFrame:
    """The rows of ``docs`` without a leaked passage; rows with a null doc_id stay."""
    leaked = materialize(find(docs, benchmark, how).where("leaked").select("doc_id").distinct(), "leaked")
    return only_ids(docs, leaked, "doc_id", keep=False)
