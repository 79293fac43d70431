import collections
import random
import re

import corpus_pipeline
import numpy as np
import pytest
from pyspark.sql import functions as F

from scorejoin.llm import decontaminate, license_scan, near_dup, packing, pii, ppm, quality_model, quality_rules, textkit, token_store, url_filter

SF = "/root/testdata/sf0.001"
#: Names that operators use inside, and names of their results.
CLASH = ("n", "k", "v", "rep", "label", "rank", "row", "part", "unit", "bucket", "key", "pos", "tokens", "items", "hash", "score", "kept", "spans", "_spans", "spans_", "grade", "cols", "sig", "id", "h", "held_out", "base", "length", "start", "host", "path", "leaked")
LONG = " ".join(f"word{i % 977}" for i in range(4_000))
TEXTS = [None, "", " \n\t ", "one", "mail a@b.example.com now", "word " * 3000, "x" * 2_000, LONG, LONG, "é😀 ß\nñ", "same text of five words and more", "same text of five words and more"]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in all columns, empty and very long texts, repeated rows, and columns of clashing names."""
    rows = [(None if i == 3 else i, t, None, None, None) for i, t in enumerate(TEXTS)] + [(10, TEXTS[10], None, None, None)] * 2
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return df.select("*", *(F.lit(f"my {c}").alias(c) for c in CLASH)).cache()


def untouched(df, n):
    assert df.count() == n
    for r in df.collect():
        assert all(r[c] == f"my {c}" for c in CLASH)


def test_operators_take_odd_rows_and_clashing_names(spark, odd):
    n = odd.count()
    assert near_dup.find(odd).count() == n - 1  # a null doc_id has no row
    model = quality_model.train(odd, quality_model.grades(spark.read.parquet(f"{SF}/labels.parquet")))
    assert quality_model.score(odd, model).count() == n
    untouched(quality_model.keep(odd, quality_model.Model(model.weights, np.full(2, -40.0))), n)
    assert ppm.score(odd).count() == n
    got = token_store.read(token_store.write(odd)).collect()
    assert len(got) == n and sum(r.n_tokens for r in got) == max(r.start + r.n_tokens for r in got)
    assert pii.find(odd).count() == n
    assert license_scan.find(odd).count() == n
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").withColumn("n", F.lit("my n")).withColumn("key", F.lit("my key"))
    assert decontaminate.find(odd, bench).count() == n
    untouched(decontaminate.remove(odd, bench), n)
    packed = packing.pack(odd).collect()
    assert collections.Counter((r.doc_id, r.piece) for r in packed)[10, 0] == 3
    assert quality_rules.judge(odd).count() == n


def test_masking_keeps_columns_of_any_name(odd):
    masked = pii.mask(odd)
    assert masked.columns == odd.columns
    untouched(masked, odd.count())
    assert masked.where("doc_id = 4").first().text == "mail [email] now"
    assert masked.where("doc_id = 0").first().text is None


def test_one_row_of_a_repeated_document_stays(odd):
    left = near_dup.deduplicate(odd)
    assert left.columns == odd.columns
    # 7 and 8, 10 and 11 are equal; 10 is there three times; the null id stays.
    assert sorted(r.doc_id for r in left.collect() if r.doc_id is not None) == [0, 1, 2, 4, 5, 6, 7, 9, 10]
    assert left.where("doc_id IS NULL").count() == 1


def test_pages_with_odd_rows(spark):
    urls = [None, "", "no scheme", "http://", "https://WWW.Example.COM/en/a?q#f", "http://a.net/es/" + "x" * 5_000, "http://" + "a." * 500 + "com/x", "ftp://x#y", "http://b.net?x/fr/"]
    rows = [(i, u) for i, u in enumerate(urls)] + [(4, urls[4])] * 2 + [(None, "http://b.net/fr/")]
    df = spark.createDataFrame(rows, "page_id long, url string").select("*", F.lit(1).alias("host"), F.lit(2).alias("keys"), F.lit(3).alias("hashes"))
    got = url_filter.judge(df).collect()
    assert len(got) == len(rows) and url_filter.judge(df.limit(0)).count() == 0
    by = collections.defaultdict(list)
    for r in got:
        by[r.page_id].append((r.rule, r.verdict))
    assert by[4] == [("www.example.com/en/", "allow")] * 3 and by[None] == [("net/fr/", "block")]
    assert by[5] == [("net/es/", "block")] and by[6] == [("com/", "allow")] and by[0] == by[1] == by[2] == by[8] == [(None, "allow")]


def test_pipeline_takes_odd_rows(spark, odd, tmp_path):
    where = f"file://{tmp_path}"
    odd.select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{where}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{SF}/{name}.parquet").write.parquet(f"{where}/{name}.parquet")
    rows = corpus_pipeline.run(spark, where).collect()
    ids = [r.doc_id for r in rows if r.piece == 0]
    assert len(ids) == len(set(ids)) and set(ids) <= {None, *range(12)} and 8 not in ids and 11 not in ids


WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")
MARK = re.compile(rb"[^0-9A-Za-z\x80-\xff\x20\x09-\x0d]+")


def test_quality_scores_equal_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    g = quality_model.Grading()
    model = quality_model.train(docs, quality_model.grades(spark.read.parquet(f"{SF}/labels.parquet")))
    assert np.count_nonzero(model.weights) > 100

    def feature(span: bytes, salt: int) -> int:
        data = np.frombuffer(span, np.uint8)
        h = int(textkit.span_hashes(data, np.array([0]), np.array([len(data)]), lower=True)[0]) ^ salt
        return h >> (64 - g.bits)

    texts = {r.doc_id: (r.text or "").encode() for r in docs.limit(60).collect()}
    for r in quality_model.score(docs.where(F.col("doc_id").isin(list(texts))), model).collect():
        t = texts[r.doc_id]
        found = {feature(w.group(), 0) for w in WORD.finditer(t)} | {feature(w.group(), 0x632BE59BD9B4E019) for w in MARK.finditer(t)}
        score = sum(float(model.weights[f]) for f in found)
        tails = 1 / (1 + np.exp(model.thresholds - score))
        chances = np.diff(np.concatenate(([0.0], 1 - tails, [1.0])))
        assert r.score == pytest.approx(score, abs=1e-4) and r.expected_grade == pytest.approx(tails.sum(), abs=1e-4)
        assert (r.p_low, r.p_top) == pytest.approx((chances[0], chances[2]), abs=1e-4)
        assert r.kept == (r.p_top >= g.least_top) and r.grade == int(np.argmax(chances))


def test_fit_follows_the_slope_of_the_likelihood():
    r = np.random.default_rng(2)
    grade = r.integers(0, 3, 300)
    x = np.stack([grade + r.normal(0, 1, 300) > k for k in (0.5, 1.0, 1.5)], axis=1)
    rows, cols = np.nonzero(x)
    g = quality_model.Grading(bits=4, seen=1, rounds=1500, ridge=0.01, rate=0.02)
    m = quality_model.fit(rows, cols, grade, g)
    mass = 1 / np.sqrt(np.bincount(grade) / 300)[grade]
    mass /= mass.sum()

    def loss(w, theta):
        cuts = np.concatenate(([-np.inf], theta, [np.inf]))
        low = 1 / (1 + np.exp(-(cuts[grade] - x @ w)))
        high = 1 / (1 + np.exp(-(cuts[grade + 1] - x @ w)))
        return -(mass * np.log(high - low)).sum() + g.ridge / 2 * (w * w).sum()

    w, theta = m.weights[:3].astype(float), m.thresholds
    least = loss(w, theta)
    for d in range(3):
        for step in (-0.05, 0.05):
            move = np.eye(3)[d] * step
            assert loss(w + move, theta) > least - 1e-7
    for d in range(2):
        for step in (-0.05, 0.05):
            assert loss(w, theta + np.eye(2)[d] * step) > least - 1e-7


def plain_tokens(t):
    drop = str.maketrans("", "", decontaminate.PUNCTUATION)
    return [w for w in re.split(r"[\x20\x09-\x0D]+", (t or "").lower().translate(drop)) if w]


def brute_leaks(docs, items, how=decontaminate.Leak()):
    """(doc, item) -> greatest net overlap on a diagonal with a seed in common."""
    span = max(map(len, how.masks))
    out = {}
    for d, t in docs.items():
        for i, x in items.items():
            masks = {*how.masks, *(("1" * len(x),) if 0 < len(x) < span else ())}
            own = {*masks, *("1" * len(y) for y in items.values() if 0 < len(y) < span)}
            best = None
            for diagonal in range(-len(x) + 1, len(t)):
                a, b = max(diagonal, 0), max(-diagonal, 0)
                n = min(len(t) - a, len(x) - b)
                same = [t[a + k] == x[b + k] for k in range(n)]
                if not any(all(same[k + o] for o, c in enumerate(m) if c == "1") for m in own for k in range(n - len(m) + 1)):
                    continue
                run = top = 0
                for s in same:
                    run = max(run + (1 if s else -how.penalty), 0)
                    top = max(top, run)
                best = max(best or 0, top)
            need = max(min(how.need, -(-len(x) // 2)), min(len(x), 6))
            if best is not None and best >= need:
                out[d, i] = best
    return out


def test_leaks_equal_brute_force(spark):
    draw = random.Random(11)
    words = [f"w{i}" for i in range(40)]
    items = {i: draw.choices(words, k=n) for i, n in enumerate([3, 5, 6, 7, 8, 9, 12, 15, 20, 40, 40])}
    docs = {0: [], 1: draw.choices(words, k=5)}
    for d in range(2, 60):
        t = draw.choices(words, k=draw.randint(0, 60))
        piece = items[draw.randrange(len(items))]
        for _ in range(draw.randint(0, 2)):
            lo = draw.randrange(len(piece))
            copy = [draw.choice(words) if draw.random() < 0.12 else w for w in piece[lo : lo + draw.randint(4, 40)]]
            at = draw.randint(0, len(t))
            t = t[:at] + copy + t[at:]
        docs[d] = t
    df = spark.createDataFrame([(d, " ".join(w.upper() if k % 3 else w + "," for k, w in enumerate(t))) for d, t in docs.items()], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in items.items()], "item_id long, text string")
    want = brute_leaks(docs, items)
    got = {r.doc_id: (r.items, r.best_overlap, r.leaked) for r in decontaminate.find(df, bench).collect()}
    assert len(want) > 10
    for d in docs:
        mine = {i: n for (e, i), n in want.items() if e == d}
        assert got[d] == (sorted(mine), max(mine.values(), default=0), bool(mine)), d
    assert [plain_tokens(r.text) for r in df.orderBy("doc_id").collect()] == [docs[d] for d in sorted(docs)]


def common(a, b):
    """Length of the longest common subsequence."""
    row = [0] * (len(b) + 1)
    for x in a:
        diagonal = 0
        for j, y in enumerate(b, 1):
            diagonal, row[j] = row[j], diagonal + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_coverage_lies_between_anchors_and_the_longest_common_subsequence():
    draw = random.Random(3)
    template = [f"t{i % 60}" for i in range(90)]
    for share in (0.0, 0.05, 0.1, 0.3, 0.6):
        for _ in range(10):
            copy = [f"x{draw.randrange(50)}" if draw.random() < share else w for w in template]
            stray = [draw.choice(template + ["s"]) if draw.random() < 0.1 else f"y{k}" for k in range(150)]
            text = stray[:70] + copy + stray[70:]
            got = license_scan.coverage(template, text)
            best = common(text, template) / len(template)
            here = common(copy, template) / len(template)
            assert got <= best + 1e-9
            if here >= 0.85:
                assert got >= 0.8
            if best < 0.8:
                assert got < 0.8
