import collections
import hashlib
import math
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from scorejoin.llm import decontaminate, license_scan, near_dup, packing, pii, ppm, quality_model, quality_rules, textkit, token_store, tokens, url_filter
from scorejoin.llm.graph import components

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [None, "", " \n\t ", "one", "one two three four", "word " * 5000, "x" * 50_000, "é😀 ß\nñ", "a b c d e f g", "a b c d e f g", "A B C D E F G"]


def low(t):
    return t.translate({i: i + 32 for i in range(65, 91)})


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").cache()


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, None, None, None) for i, t in enumerate(ODD)] + [(3, "one", "en", "s", 3)], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def shingles(t, width=5):
    w = WORD.findall(low(t or ""))
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()


def brute_components(texts, percent=85):
    sets = {i: shingles(t) for i, t in texts.items()}
    label = {i: i for i in sets}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            a, b = sets[i], sets[j]
            if a and b and min(len(a), len(b)) * 100 >= percent * max(len(a), len(b)):
                c = len(a & b)
                if 100 * c >= percent * (len(a) + len(b) - c):
                    x, y = find(i), find(j)
                    label[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}, {i: len(s) for i, s in sets.items()}


def test_word_hashes_follow_words():
    texts = ["Ab c\nAB c", "", "é é", "ab  c"]
    data, offs = textkit.text_bytes(pa.array(texts))
    w = textkit.Words(data, offs)
    assert w.counts.tolist() == [4, 0, 2, 2]
    assert w.hashes[0] == w.hashes[2] == w.hashes[6] and w.hashes[1] == w.hashes[3] == w.hashes[7] and w.hashes[4] == w.hashes[5]
    assert len({*w.hashes.tolist()}) == 3


def family(seed, n, words, edits):
    """Texts with few or many changed words of one base, and plain ones."""
    r = np.random.default_rng(seed)
    base = [f"w{i}" for i in range(words)]
    out = []
    for i in range(n):
        w = list(base)
        for _ in range(r.integers(0, edits)):
            w[r.integers(0, words)] = f"e{r.integers(0, 40)}"
        out.append(" ".join(w[: words - r.integers(0, 12)]))
    return out


@pytest.mark.parametrize("short_list", [2, 32])
def test_near_duplicates_equal_brute_force(spark, docs, short_list):
    texts = {r.doc_id: r.text for r in docs.collect()} | {10_000 + i: t for i, t in enumerate(family(1, 120, 150, 9) + family(2, 40, 60, 3) + ODD)}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want, sizes = brute_components(texts)
    got = {r.doc_id: r for r in near_dup.find(df, near_dup.NearDup(short_list=short_list)).collect()}
    assert {i: r.component_id for i, r in got.items()} == want
    assert {i: r.n_shingles for i, r in got.items()} == sizes
    assert all(r.kept == (r.doc_id == r.component_id) for r in got.values())


def test_near_duplicates_edge_cases(spark, odd, empty):
    assert near_dup.find(empty).count() == 0
    assert near_dup.find(odd).count() == len(ODD) + 1
    kept = near_dup.deduplicate(odd.withColumn("extra", F.lit(1)))
    assert kept.columns == [*odd.columns, "extra"] and kept.where("doc_id IN (9, 10)").count() == 0 and kept.where("doc_id = 8").count() == 1


def test_components(spark):
    chain = spark.createDataFrame([(i + 1, i) for i in range(10, 30)] + [(100, 101), (5, 5)], "u long, v long")
    got = {r.id: r.label for r in components(chain).collect()}
    assert got == {i: 10 for i in range(10, 31)} | {100: 100, 101: 100}


def test_cascade_is_exact(spark):
    keys = [f"k{i}" for i in range(3000)]
    universe = spark.createDataFrame([(k,) for k in keys], "key string").withColumn("key_hash", url_filter.key_hash(F.col("key")))
    lists = {"even": keys[:200:2], "none": [], "absent": ["zz"], "many": keys[100:2500]}
    made = url_filter.build_cascades(lists, universe)
    h = np.array([r.key_hash for r in universe.collect()], dtype=np.int64)
    for name, listed in lists.items():
        assert made[name].contains(h).tolist() == [k in set(listed) for k in keys], name
    assert len(made["many"].levels) > 1 and not url_filter.build_cascade([], universe).contains(h).any()


def test_two_keys_of_one_hash_are_an_error(spark):
    universe = spark.createDataFrame([("a",), ("b",)], "key string").withColumn("key_hash", url_filter.key_hash(F.lit("a")))
    with pytest.raises(Exception, match="hash of another key"):
        url_filter.build_cascade(["a"], universe)


def test_url_rules(spark):
    urls = ["https://WWW.example.com/en/1?x#y", "http://example.com/fr/", "http://a.b.example.com/en/", "x://net/es/1", "x://a.net/fr", "none", None, "http://spam-farm.example.org/de/", "http://com", "http://com/", "x://q?a/b://c"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(df).collect()}
    assert got[0] == ("www.example.com", "/en/1", "www.example.com/en/", "allow")
    assert got[1][2:] == ("com/", "allow") and got[2][2:] == ("example.com/en/", "block") and got[3][2:] == ("net/es/", "block")
    assert got[4][2:] == (None, "allow") and got[5] == got[6] == ("", "", None, "allow") and got[7][2:] == (None, "block")
    assert got[8] == ("com", "", None, "allow") and got[9][2:] == ("com/", "allow") and got[10][:2] == ("q", "")
    assert url_filter.judge(df.limit(0)).count() == 0


def test_quality_model_learns_grades(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    rated = quality_model.grades(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"))
    train, held = rated.where("doc_id % 4 <> 0"), rated.where("doc_id % 4 = 0")
    model = quality_model.train(docs, train)
    assert (np.diff(model.thresholds) > 0).all()
    s = quality_model.score(docs, model).join(held.withColumnRenamed("grade", "true_grade"), "doc_id").toPandas()
    clean, toxic = s[s.true_grade == 2], s[s.true_grade == 0]
    assert clean.kept.mean() > 0.95 and toxic.kept.mean() < 0.25
    assert clean.expected_grade.mean() > 1.5 > toxic.expected_grade.mean()


def test_quality_model_edge_cases(spark, odd, empty):
    none = spark.createDataFrame([], "doc_id long, grade int")
    model = quality_model.train(odd, none)
    assert quality_model.keep(odd, model).count() == odd.count() and quality_model.score(empty, model).count() == 0
    with_null = spark.createDataFrame([(1, None, 0), (None, 1, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality_model.grades(with_null).count() == 1


def test_thresholds_are_those_of_greatest_likelihood():
    grade = np.array([0] * 20 + [1] * 30 + [2] * 50)
    g = quality_model.Grading(rounds=800, ridge=0.0, seen=1_000)
    m = quality_model.fit(np.zeros(0, np.int64), np.zeros(0, np.int64), grade, g)
    share = np.bincount(grade) / 100
    mass = 1 / np.sqrt(share)
    p = share * mass / (share * mass).sum()
    assert 1 / (1 + np.exp(-m.thresholds)) == pytest.approx(np.cumsum(p)[:2], abs=0.02)


def brute_ppm(train, text, order):
    seen = {}
    for t in train:
        past = b"\xff" * order
        for s in low(t).encode() + b"\xff":
            for k in range(order + 1):
                f = seen.setdefault(past[order - k :], collections.Counter())
                f[s] += 1
            past = (past + bytes([s]))[-order:]
    out, past = 0.0, b"\xff" * order
    for s in low(text).encode() + b"\xff":
        gone = set()
        for k in range(order, -1, -1):
            live = {x: n for x, n in seen.get(past[order - k :], {}).items() if x not in gone}
            whole = sum(live.values()) + len(live)
            if s in live:
                out += math.log10(live[s] / whole)
                break
            if live:
                out += math.log10(len(live) / whole)
            gone |= seen.get(past[order - k :], {}).keys()
        else:
            out -= math.log10(256 - len(gone))
        past = (past + bytes([s]))[-order:]
    return out


def test_ppm_scores_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(ppm, "HOT_TOKENS", 20)
    texts = {i: t for i, t in enumerate(family(3, 30, 40, 20) + [None, "", "Zz äö 😀", "w1 W2 unseen"])}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    learn = [t or "" for i, t in texts.items() if zlib.crc32(str(i).encode()) % 10]
    counts = collections.Counter()
    for t in learn:
        counts.update([*WORD.findall(low(t)), "END "])
    whole = math.log10(sum(counts.values()) + 0.1 * (len(counts) + 1))
    for r in ppm.score(df).collect():
        t = texts[r.doc_id] or ""
        w = [*WORD.findall(low(t)), "END "]
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(w), sum(x in counts for x in w), sum(counts.values()), zlib.crc32(str(r.doc_id).encode()) % 10 == 0)
        assert r.base_score == pytest.approx(sum(math.log10(counts[x] + 0.1) - whole for x in w))
        assert r.score == pytest.approx(brute_ppm(learn, t, 4), rel=1e-5)


@pytest.mark.parametrize("most", [0, 100, 500])
def test_ppm_scores_do_not_depend_on_the_size_of_the_trie(spark, most):
    texts = {i: t for i, t in enumerate(family(3, 30, 40, 20) + [None, "", "Zz \u00e4\u00f6 \U0001f600", "w1 W2 unseen", "xx" * 40, "w1 w2 qq w3 eew1"] * 8)}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    learn = [t or "" for i, t in texts.items() if zlib.crc32(str(i).encode()) % 10 and i % 3]
    df = df.where("crc32(cast(doc_id AS string)) % 10 = 0 OR doc_id % 3 <> 0")
    held = 0
    for r in ppm.score(df, ppm.Ppm(max_nodes=most)).collect():
        held += r.held_out
        assert r.score == pytest.approx(brute_ppm(learn, texts[r.doc_id] or "", 4), rel=1e-5)
    assert held > 3


def test_ppm_edge_cases(spark, odd, empty):
    assert ppm.score(empty).count() == 0 and ppm.score(odd).count() == odd.count()
    no_id = spark.createDataFrame([(None, "a b")], "doc_id long, text string")
    r = ppm.score(no_id).first()
    assert r.held_out and r.train_tokens == 0 and r.score == pytest.approx(-4 * math.log10(256))
    assert ppm.adaptive_score("ab" * 50) > ppm.adaptive_score("".join(chr(97 + i * 7 % 26) for i in range(100))) and ppm.adaptive_score(None) == pytest.approx(-math.log10(256))


@pytest.mark.parametrize("coding", [token_store.Coding(), token_store.Coding(block_ids=64, refresh=8, slots=64), token_store.Coding(block_ids=1, refresh=1, slots=16), token_store.Coding(block_ids=100, refresh=30, slots=32, window=7)])
def test_segments_round_trip(coding):
    r = np.random.default_rng(0)
    ids = [r.integers(0, 50257, n).astype(np.uint32) for n in (1, 5, 300)] + [np.zeros(500, np.uint32), np.tile(np.arange(7, dtype=np.uint32), 40), (r.zipf(1.3, 700) % 50257).astype(np.uint32)]
    record = token_store.encode_segment([None, *range(5)], ids, coding)
    got_ids, got = token_store.decode_segment(record)
    assert got_ids == [None, *range(5)] and all((a == b).all() and len(a) == len(b) for a, b in zip(ids, got))
    bad = bytearray(record)
    bad[len(bad) // 2] ^= 1
    with pytest.raises(ValueError):
        token_store.decode_segment(bytes(bad))


def test_repeated_contexts_are_cheap():
    ids = [np.tile(np.array([5, 9, 11, 700], np.uint32), 1000)]
    assert len(token_store.encode_segment([1], ids)) < 1200


def test_lanes_are_coded_one_after_the_other_in_the_same_words_as_ever():
    symbols = (np.arange(6 * 500).reshape(6, 500) ** 2 % 97 % np.arange(3, 40)[np.arange(500) % 37]).astype(np.uint16)
    lengths, sizes, coding = np.array([500] * 5 + [200]), np.full(6, 40), token_store.Coding(refresh=100, slots=64, window=30)
    words, used = token_store.encode_lanes(symbols, lengths, sizes, coding)
    # Counts and checksum of the first form of the coder, which kept one padded row of words a lane.
    assert used.tolist() == [99, 99, 101, 99, 100, 50] and words.shape == (548,) and zlib.crc32(words.astype("<u4").tobytes()) == 0x931CEF1
    rows, ends = np.zeros((6, 103), np.uint32), np.cumsum(used)
    for row, end, n in zip(rows, ends, used):
        row[:n] = words[end - n : end]
    back = token_store.decode_lanes(rows, lengths, sizes, coding)
    assert all((x[:n] == y[:n]).all() for x, y, n in zip(back, symbols, lengths))


def test_token_store_reads_back_what_it_wrote(spark, docs, odd, empty):
    both = docs.select("doc_id", "text").union(odd.select(F.col("doc_id") + 100_000, "text"))
    rows = sorted(both.collect(), key=lambda r: r.doc_id)
    ids = tokens.Encoder()([r.text for r in rows])
    got = sorted(token_store.read(token_store.write(both, token_store.Coding(segment_ids=20_000))).collect(), key=lambda r: (r.doc_id, r.start))
    assert [(r.doc_id, r.n_tokens, r.ids_crc32) for r in got] == [(r.doc_id, len(x), zlib.crc32(x.astype("<u4").tobytes())) for r, x in zip(rows, ids)]
    assert [r.start for r in got] == np.concatenate(([0], np.cumsum([len(x) for x in ids])[:-1])).tolist()
    assert token_store.read(token_store.write(empty)).count() == 0


def test_base_pii_equals_plain_patterns(spark, docs):
    def luhn(d):
        return sum(v - 9 if (v := int(c) * (2 if i % 2 else 1)) > 9 else v for i, c in enumerate(reversed(d))) % 10 == 0

    def brute(t):
        found = []
        for rank, (kind, pattern) in enumerate(pii.BASE.items()):
            for m in re.finditer(pattern, t or ""):
                x, d = m.group(0), re.sub("[^0-9]", "", m.group(0))
                if {"email": lambda: True, "ip": lambda: all(int(q) <= 255 for q in x.split(".")), "card": lambda: 12 <= len(d) <= 19 and luhn(d), "phone": lambda: 9 <= len(d) <= 15}[kind]():
                    found.append((m.start(), rank, f"{kind}:{m.start()}:{m.end()}", kind))
        found.sort()
        return (*(sum(f[3] == k for f in found) for k in pii.BASE), hashlib.sha256(",".join(f[2] for f in found).encode()).hexdigest())

    hard = ["a@b.c_d@e.f x@y", "1.2.3.4.5.6.7.8 001.002.003.0004 256.1.1.1", "4337166598464399-", "+1 (988) 555-2485 +1+2 (3)", "é😀 a.b@c-d.e 😀 10.0.0.1", "1 2 3 4 " * 5000, "9" * 60_000, "." * 500 + "@b.c", None, ""]
    both = docs.select("doc_id", "text").union(spark.createDataFrame([(10_000 + i, t) for i, t in enumerate(hard)], "doc_id long, text string"))
    for r in both.join(pii.find(both), "doc_id").collect():
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) == brute(r.text)


def test_scored_pii_and_masking(spark, empty):
    texts = ["IBAN DE89 3704 0044 0532 0130 00 ok", "IBAN DE88 3704 0044 0532 0130 00 no", "my ssn 123-45-6789", "part 123-45-6789", 'token = "1beb58b8af68854f0e01b4ad40cdbb6ae7f578ae"', "hash 1beb58b8af68854f0e01b4ad40cdbb6ae7f578ae", "call 555-123-4567", "mail a@b.co now", None]
    df = spark.createDataFrame([(i, t, i) for i, t in enumerate(texts)], "doc_id long, text string, _extra int")
    got = {r.doc_id: r.spans for r in pii.find(df).collect()}
    assert [bool(got[i]) for i in range(9)] == [True, False, True, False, True, False, True, True, False]
    masked = {r.doc_id: r.text for r in pii.mask(df).collect()}
    assert masked[0] == "IBAN [iban] ok" and masked[1] == texts[1] and masked[7] == "mail [email] now" and masked[8] is None
    assert pii.mask(df).columns == df.columns and pii.find(empty).count() == 0


def test_context_reaches_over_earlier_matches(spark):
    texts = ["ssn 123-45-6789, 234-56-7891", "ssn 123-45-6789" + " " * 30 + "234-56-7891", "123-45-6789, 234-56-7891"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id: r.text for r in pii.mask(df).collect()} == {0: "ssn [national_id], [national_id]", 1: "ssn [national_id]" + " " * 30 + "234-56-7891", 2: texts[2]}


def test_patience_alignment():
    assert license_scan.aligned(list("abcdefg"), list("xabqcdfgy")) == 6
    assert license_scan.aligned([], list("a")) == 0 and license_scan.aligned(list("aab"), list("aab")) == 3


def test_licenses(spark, empty):
    t = license_scan.TEMPLATES
    texts = ["noise " * 50 + t["MIT-text"].replace("free of charge", "without any charge") + " noise" * 50, "x\n" + t["Apache-2.0"] + "\ny " + t["Apache-2.0"], "license", None, t["GPL-3.0"].upper()]
    got = {r.doc_id: (r.license, r.licenses) for r in license_scan.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got[0][0] == "MIT-text" and got[1][0] == "Apache-2.0" and got[2] == got[3] == (None, []) and got[4][0] == "GPL-3.0"
    assert license_scan.find(empty).count() == 0


def test_license_without_its_rarest_word(spark):
    texts = ["They released it " + "some prose " * 12 + "Distributed under the MIT License. " + "more prose " * 30]
    r = license_scan.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).first()
    assert (r.license, r.coverage, r.licenses) == ("MIT", 0.8, ["MIT"])


def test_coverage_equals_aligning_every_window():
    r = np.random.default_rng(5)
    reached = 0
    for n in range(300):
        template = r.integers(0, 12, r.integers(3, 14)).tolist()
        copy = [x for x in template if r.random() > 0.15]
        text = r.integers(0, 60, 40).tolist() + copy + r.integers(0, 60, r.integers(0, 60)).tolist()
        width = len(template) + 2 * (len(template) // 2 + 8)
        every = max(license_scan.aligned(template, text[max(0, e - width) : e]) for e in range(1, len(text) + width)) / len(template)
        assert license_scan.coverage(template, text, 0.8) == (every if every >= 0.8 else 0.0)
        reached += every >= 0.8
    assert 50 < reached < 300


def test_leaks(spark, docs, odd, empty):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    item = bench.where("item_id = 1").first().text
    words = item.split()
    swapped = " ".join("zzz" if i % 6 == 4 else w for i, w in enumerate(words))
    own = spark.createDataFrame([(50_000, "intro text " + item.upper() + " outro"), (50_001, "some " + swapped + " more"), (50_002, " ".join(sorted(words))), (None, item)], "doc_id long, text string")
    both = docs.select("doc_id", "text").union(own)
    got = {r.doc_id: r for r in decontaminate.find(both, bench).collect()}
    assert got[50_000].leaked and got[50_001].leaked and 1 in got[50_000].items and not got[50_002].leaked and not got[None].leaked
    norm = lambda x: " ".join(x.lower().split())
    items = [norm(r.text) for r in bench.collect()]
    whole = {r.doc_id for r in docs.collect() if any(i in norm(r.text) for i in items)}
    assert whole and whole <= {i for i, r in got.items() if r.leaked}
    assert len({i for i, r in got.items() if r.leaked} - whole - {50_000, 50_001}) <= 1
    assert decontaminate.find(odd, bench).where("leaked").count() == 0
    assert decontaminate.find(empty, bench).count() == 0 and decontaminate.find(docs, bench.limit(0)).where("leaked").count() == 0
    assert decontaminate.remove(both, bench).where("doc_id = 50000").count() == 0


def test_packing(spark, docs, odd, empty):
    both = docs.select("doc_id", "text").union(odd.select(F.col("doc_id") + 100_000, "text")).withColumn("sequence_id", F.lit(1))
    rows = packing.pack(both).collect()
    by = collections.defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for v in by.values():
        at = 0
        for offset, length in sorted(v):
            assert offset == at
            at += length
        assert at <= 2048
    total = sum(r.length for r in rows)
    assert len(by) <= 1.02 * -(-total // 2048) + 3
    encode = tokens.Encoder()
    pieces = collections.defaultdict(list)
    for r in rows:
        pieces[r.doc_id].append(r)
    for d in docs.collect():
        ids = encode([d.text])[0].astype("<u4")
        own = sorted(pieces[d.doc_id], key=lambda r: r.piece)
        assert [r.piece for r in own] == list(range(len(own))) and sum(r.length for r in own) == len(ids)
        assert all(r.length == 2048 for r in own[1:]) or len(ids) <= 2048
        assert all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in own)
    assert packing.pack(empty).count() == 0


def test_configuration_program():
    p = packing.Packing()
    plan = packing.solve({6: 4, 4: 4, 3: 6, 2: 3}, 10, p)
    left = collections.Counter()
    for config, n in plan.used:
        assert sum(int(plan.sizes[i]) * t for i, t in config.items()) <= 10
        for i, t in config.items():
            left[int(plan.sizes[i])] += n * t
    assert left == {6: 4, 4: 4, 3: 6, 2: 3} and plan.bound <= plan.sequences <= 7
    value, (best, *_) = packing.best_configurations(np.array([0.3, 0.5, 0.9]), np.array([2, 3, 5]), 10)
    assert value == pytest.approx(1.8) and best == {2: 2}


def test_line_rules(odd, empty):
    assert quality_rules.line_fault("Home | About | Contact | Help") == "navigation"
    assert quality_rules.line_fault("BUY!! NOW!! CHEAP!! OFFER!!") == "punctuation"
    assert quality_rules.line_fault("Please accept cookies to continue.") == "boilerplate"
    assert quality_rules.line_fault("This is a plain sentence of some words.") is None and quality_rules.line_fault("") is None
    got = {r.doc_id: r for r in quality_rules.judge(odd.where("lang IS NULL"), with_text=True).collect()}
    assert got[0].n_words == 0 and got[0].base_failed and not got[0].kept and got[5].n_repeat_words == 5000
    assert got[7].word_chars == 4 and quality_rules.judge(empty).count() == 0
