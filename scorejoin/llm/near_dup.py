"""Near-duplicate documents by an inverted join over MinHash signature coordinates.

Every document gets a signature of ``coords`` values, one per coordinate: the least of one hash
function over its shingle set. It is posted under its coordinate-value pairs. Two documents whose
similarity reaches the link limit agree in at least ``matches`` coordinates (else with a chance of
1e-7 at the limit, see ``NearDup``), and so share a pair among the ``coords - matches + 1`` rarest
pairs of either one: only this prefix is merged, the long lists are skipped and looked up in the
signatures of the candidates. Collisions are counted, pairs at or above ``matches`` go on, and are
confirmed on the full shingle sets.

Groups of copies: equal sets are one node from the start. In each list all members are first
compared with one member of the list, its pivot (a star); only members that are then still in
different components go on. In short lists they are compared with each other. In long lists they
are joined on what sets them apart from the pivot: let D(x) be the symmetric difference of x and
the pivot. If u and x are linked but u and the pivot are not, D(u) and D(x) share at least
(|D(u)| - c (|u| + |pivot|)) / (1 + c) elements and at least one, c = (100 - percent) / (100 + percent).
So u and x meet in a prefix of their differences, in the order (not in the pivot first, hash), at an
element behind which both still hold what they must share. No link between components is lost, and a
list of m near copies costs about m comparisons, not m * m. Nothing is capped or sampled.

Edge cases: a null or empty text, or one without words, has no shingle and stands alone; rows with
a null doc_id are left out; repeated rows give repeated result rows; other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import textkit as tk
from .graph import components
from .store import materialize, only_ids


@dataclass(frozen=True)
class NearDup:
    """width: words of a shingle; link if 100 * intersection >= percent * union; short_list: most
    members of a list that are compared pair by pair (both ways give all links).

    With 32 coordinates and a similarity of 0.85, fewer than 15 agree with probability 1e-7.
    """

    width: int = 5
    percent: int = 85
    coords: int = 32
    matches: int = 15
    short_list: int = 32

    @property
    def prefix(self) -> int:
        return self.coords - self.matches + 1


def signatures(docs: DataFrame, p: NearDup) -> DataFrame:
    """doc_id, n, digest halves h1 and h2 of the shingle set, signature ``sig``."""
    factor, shift = tk.codes(p.coords, 101) | np.uint64(1), tk.codes(p.coords, 202)

    def run(batches):
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(1))
            for i, j in tk.steps(offs):
                sets = tk.shingle_sets(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], p.width)
                n = np.array([len(s) for s in sets], dtype=np.int64)
                digests = np.array([tk.set_digest(s) for s in sets], dtype=np.int64).reshape(-1, 2)
                full = np.flatnonzero(n)
                sig = np.zeros((len(full), p.coords), dtype=np.uint64)
                if len(full):
                    flat = np.concatenate([sets[r] for r in full])
                    cut = np.concatenate(([0], np.cumsum(n[full])[:-1]))
                    for k in range(p.coords):
                        sig[:, k] = np.minimum.reduceat(flat * factor[k] + shift[k], cut)
                ends = np.concatenate(([0], np.cumsum(np.where(n > 0, p.coords, 0)))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(sig.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i).cast(pa.int64()), pa.array(n), pa.array(digests[:, 0].copy()), pa.array(digests[:, 1].copy()), lists], ["doc_id", "n", "h1", "h2", "sig"])
        tk.release()

    return docs.select("doc_id", "text").where("doc_id IS NOT NULL").mapInArrow(run, "doc_id long, n long, h1 long, h2 long, sig array<long>")


def prefix_postings(reps: DataFrame, p: NearDup) -> DataFrame:
    """(k, v, rep, n, w): each node under those of its pairs that are in its prefix and not alone;
    w counts these pairs.

    Pairs that one node alone has are the rarest and fill the prefix first; they join nothing.
    The order of all pairs is (nodes that have it, coordinate, value), the same for every node.
    """
    posts = reps.select("rep", "n", F.posexplode("sig").alias("k", "v")).repartition("k", "v")
    often = posts.groupBy("k", "v").agg(F.count("*").alias("df")).where("df > 1")
    shared = posts.join(often, ["k", "v"])
    mine = Window.partitionBy("rep")
    ranked = shared.withColumn("rank", F.row_number().over(mine.orderBy("df", "k", "v"))).withColumn("shared", F.count("*").over(mine))
    kept = ranked.where(F.col("rank") <= p.prefix - (p.coords - F.col("shared")))
    return kept.withColumn("w", F.count("*").over(mine)).select("k", "v", "rep", "n", "w")


def _pivot():
    """Of a list's members the one with most pairs in its prefix, then of least id: in a group of near
    copies that is one with few changes of its own, and the same one in most lists."""
    return F.min_by("rep", F.struct(-F.col("w"), F.col("rep"))).alias("pivot")


def _close(a: str, b: str, p: NearDup):
    return F.least(a, b) * 100 >= F.greatest(a, b) * p.percent


def count_collisions(pairs: DataFrame, reps: DataFrame, p: NearDup) -> DataFrame:
    """The pairs (a, b, long) whose signatures agree in enough coordinates and whose sizes allow a
    link, and all pairs of long lists."""
    for x in ("a", "b"):
        pairs = pairs.join(reps.select(F.col("rep").alias(x), F.col("n").alias(f"n_{x}"), F.col("sig").alias(f"sig_{x}")), x)
    same = F.aggregate(F.zip_with("sig_a", "sig_b", lambda s, t: (s == t).cast("int")), F.lit(0), lambda s, t: s + t)
    return pairs.where(F.col("long") | _close("n_a", "n_b", p) & (same >= p.matches)).select("a", "b", "long")


def _difference(s: np.ndarray, pivot: np.ndarray, linked: bool, p: NearDup) -> tuple[int, np.ndarray]:
    """The size of a set's difference from its pivot, and the prefix of it that is joined on."""
    added, gone = np.setdiff1d(s, pivot, assume_unique=True), np.setdiff1d(pivot, s, assume_unique=True)
    gap = len(added) + len(gone)
    c = (100 - p.percent) / (100 + p.percent)
    common = 1 if linked else max(1, math.ceil((gap - c * (len(s) + len(pivot))) / (1 + c) - 1e-9))
    return gap, np.concatenate((added, gone))[: gap - common + 1].view(np.int64)


def confirm(pairs: DataFrame, texts: DataFrame, p: NearDup) -> DataFrame:
    """The pairs (a, b, long) as (u, v, linked, gap, apart): whether they are linked, by the full
    shingle sets of both texts, and for pairs of long lists the size and the prefix of a's difference."""
    for x in ("a", "b"):
        pairs = pairs.join(texts.select(F.col("doc_id").alias(x), F.col("text").alias(f"text_{x}")), x)

    def run(batches):
        for batch in batches:
            at = {n: i for i, n in enumerate(batch.schema.names)}
            sides = []
            for x in ("text_a", "text_b"):
                data, offs = tk.text_bytes(batch.column(at[x]))
                sides.append([s for i, j in tk.steps(offs) for s in tk.shingle_sets(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], p.width)])
            linked, apart = [], []
            for s, t, long in zip(*sides, batch.column(at["long"]).to_pylist()):
                common = len(s) + len(t) - len(np.union1d(s, t))
                linked.append(bool(common) and 100 * common >= p.percent * (len(s) + len(t) - common))
                apart.append(_difference(s, t, linked[-1], p) if long else (0, s[:0].view(np.int64)))
            ends = np.concatenate(([0], np.cumsum([len(x[1]) for x in apart]))).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int64), *(x[1] for x in apart)])))
            yield pa.RecordBatch.from_arrays([batch.column(at["a"]), batch.column(at["b"]), pa.array(linked, pa.bool_()), pa.array([x[0] for x in apart], pa.int64()), lists], ["u", "v", "linked", "gap", "apart"])
        tk.release()

    return pairs.mapInArrow(run, "u long, v long, linked boolean, gap long, apart array<long>")


def _left_in_short_lists(lab: DataFrame, p: NearDup) -> DataFrame:
    """Pairs of members of a short list in different components, but those with the pivot."""
    mixed = lab.groupBy("k", "v").agg(_pivot(), F.count("*").alias("size"), F.min("label").alias("lo"), F.max("label").alias("hi"))
    x = lab.join(mixed.where(f"lo <> hi AND size <= {p.short_list}").select("k", "v", "pivot"), ["k", "v"]).where("rep <> pivot").alias("x")
    y = lab.alias("y")
    on = (F.col("x.k") == F.col("y.k")) & (F.col("x.v") == F.col("y.v")) & (F.col("x.label") != F.col("y.label")) & (F.col("x.rep") > F.col("y.rep"))
    return x.join(y, on & (F.col("x.pivot") != F.col("y.rep")) & _close("x.n", "y.n", p)).select(F.col("x.rep").alias("a"), F.col("y.rep").alias("b"))


def _left_in_long_lists(checked: DataFrame, label: DataFrame, reps: DataFrame, p: NearDup) -> DataFrame:
    """Pairs of members of a long list in different components that meet in their differences."""
    far = checked.where("size(apart) > 0").join(reps.select(F.col("rep").alias("u"), "n"), "u").join(label.select(F.col("id").alias("u"), "label"), "u", "left")
    families = far.groupBy("v").agg(F.count("*").alias("size"))
    hubs = far.select("u", "v").join(families, "v").groupBy("u").agg(F.max_by("v", F.struct("size", -F.col("v"))).alias("hub"))
    posts = far.join(hubs, "u").select("u", "v", "hub", "n", "gap", "linked", F.coalesce("label", "u").alias("label"), F.posexplode("apart").alias("at", "e"))
    posts = materialize(posts.withColumn("place", F.col("at") + 1), "apart")
    x, y = posts.where("NOT linked").alias("x"), posts.alias("y")
    c = (100 - p.percent) / (100 + p.percent)
    on = (F.col("x.v") == F.col("y.v")) & (F.col("x.e") == F.col("y.e")) & (F.col("x.label") != F.col("y.label")) & (F.col("y.linked") | (F.col("x.u") > F.col("y.u")))
    # At their first common element the rest of both differences must still hold what they must share.
    must = (F.col("x.gap") + F.col("y.gap") - c * (F.col("x.n") + F.col("y.n"))) / 2
    can = 1 + F.least(F.col("x.gap") - F.col("x.place"), F.col("y.gap") - F.col("y.place"))
    # Two members of one largest family are joined there alone.
    once = (F.col("x.hub") != F.col("y.hub")) | (F.col("x.v") == F.col("x.hub"))
    met = x.join(y, on & once & (can >= must - 1e-6) & _close("x.n", "y.n", p))
    return met.select(F.greatest("x.u", "y.u").alias("a"), F.least("x.u", "y.u").alias("b"))


def find(docs: DataFrame, p: NearDup = NearDup()) -> DataFrame:
    """doc_id, n_shingles, component_id (least doc_id reachable over links), kept."""
    signed = materialize(signatures(docs, p), "signatures")
    some = signed.where("n > 0")
    reps = materialize(some.groupBy("h1", "h2").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.min_by("sig", "doc_id").alias("sig")), "nodes")
    posts = materialize(prefix_postings(reps, p), "postings")
    lists = posts.groupBy("k", "v").agg(_pivot(), F.count("*").alias("size")).where("size > 1")
    texts = materialize(only_ids(docs.select("doc_id", "text"), materialize(posts.select(F.col("rep").alias("doc_id")).distinct(), "ids"), "doc_id"), "texts")

    star = posts.join(lists, ["k", "v"]).where("rep <> pivot").groupBy(F.col("rep").alias("a"), F.col("pivot").alias("b")).agg(F.max(F.col("size") > p.short_list).alias("long"))
    checked = materialize(confirm(count_collisions(star, reps, p), texts, p), "checked")
    label = components(checked.where("linked").select("u", "v"))

    lab = materialize(posts.join(label.select(F.col("id").alias("rep"), "label"), "rep", "left").withColumn("label", F.coalesce("label", "rep")), "labelled")
    rest = _left_in_short_lists(lab, p).union(_left_in_long_lists(checked, label, reps, p)).distinct().withColumn("long", F.lit(False))
    more = materialize(confirm(count_collisions(rest, reps, p), texts, p).where("linked").select("u", "v"), "links")
    if not more.isEmpty():
        label = components(more.union(label.select(F.col("id").alias("u"), F.col("label").alias("v"))))

    final = reps.select("h1", "h2", "rep").join(label.select(F.col("id").alias("rep"), "label"), "rep", "left").select("h1", "h2", F.coalesce("label", "rep").alias("label"))
    named = some.select("doc_id", "n", "h1", "h2").join(final, ["h1", "h2"]).select("doc_id", F.col("n").alias("n_shingles"), F.col("label").alias("component_id"))
    alone = signed.where("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return named.union(alone).withColumn("kept", F.col("doc_id") == F.col("component_id"))


def deduplicate(docs: DataFrame, p: NearDup = NearDup()) -> DataFrame:
    """The rows of ``docs`` but those that are a copy of one with a smaller id; of several rows with one
    doc_id, one stays. Rows with a null doc_id stay."""
    dropped = materialize(find(docs, p).where("NOT kept").select("doc_id"), "dropped")
    left = only_ids(docs, dropped, "doc_id", keep=False)
    again = materialize(docs.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"), "repeated")
    if again.isEmpty():
        return left
    # Only rows of repeated ids are shuffled.
    return only_ids(left, again, "doc_id", keep=False).unionByName(only_ids(left, again, "doc_id").dropDuplicates(["doc_id"]))


ORACLE = r"""
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, hash(s) AS s FROM (SELECT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[p:p+4], ' ') END AS s
    FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS p FROM t WHERE len(w) > 0))),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
c AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM g x JOIN g y USING (s) WHERE x.doc_id <> y.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM c JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 85 * (na.n + nb.n - c)),
reach AS (SELECT doc_id AS a, doc_id AS b FROM t UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a),
r AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM r LEFT JOIN n USING (doc_id)
"""
