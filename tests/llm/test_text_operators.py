"""Language id, token counts, decontamination, quality, LM scores, fingerprints."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from matchcast.llm import decontaminate as D
from matchcast.llm import fingerprint as P
from matchcast.llm import kernel as K
from matchcast.llm import language_id as LI
from matchcast.llm import lm_score as LM
from matchcast.llm import quality as Q
from matchcast.llm import queries as R
from matchcast.llm import token_counts as TC

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score int, keep string, n long"


def odd(spark):
    """Null ids and texts, empty, blank and very long texts, ties, repeated rows, columns with clashing names."""
    long = "lorem ipsum dolor " * 30_000
    rows = [(1, None), (2, ""), (3, " \n\t "), (None, "some words here"), (4, long), (5, "twice the same"), (5, "twice the same"), (6, "!!! ??? …"), (7, "ünïcödé wörds ÀÉ")]
    return spark.createDataFrame([(i, t, "en", "s", None, 1, "x", 2) for i, t in rows], SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def docs_of(spark, sf):
    return R.table(spark, sf, "documents")


def test_tokens_stop_at_rows():
    parts = [b"ab", b"", b"cd e!", b""]
    buf, offs = np.frombuffer(b"".join(parts), np.uint8), np.cumsum([0, *map(len, parts)])
    start, end, row = K.tokens(buf, offs, marks=True)
    assert [(bytes(buf[a:b]), int(r)) for a, b, r in zip(start, end, row)] == [(b"ab", 0), (b"cd", 2), (b"e", 2), (b"!", 2)]
    assert K.token_hash(buf, start[:1], end[:1])[0] == K.token_hash(np.frombuffer(b"xxab", np.uint8), np.array([2]), np.array([4]))[0]


def test_language_held_out(spark, sf):
    docs = docs_of(spark, sf)
    model = LI.fit(docs, sample_rows=120, epochs=8)
    out = LI.detect(docs, model)
    assert out.count() == docs.count()
    right = out.where("accepted").agg(F.avg((F.col("lang") == F.col("predicted")).cast("double"))).first()[0]
    assert right > 0.95 and out.where("accepted").count() > 0.9 * docs.count()


def test_language_odd_rows(spark, sf):
    model = LI.fit(docs_of(spark, sf), sample_rows=60)
    got = LI.detect(odd(spark), model).collect()
    assert len(got) == 9
    assert all(r.predicted == "und" and not r.accepted for r in got if r.doc_id in (1, 2, 3))
    assert len({(r.predicted, r.confidence) for r in got if r.doc_id == 5}) == 1
    none = LI.fit(empty(spark))
    assert [r.predicted for r in LI.detect(odd(spark), none).collect()] == ["und"] * 9
    assert LI.detect(empty(spark), model).count() == 0


def test_token_counts_equal_the_encoder(spark, sf):
    encoding = TC.load_encoding(R.VOCABULARY)
    docs = docs_of(spark, sf)
    want = {r.doc_id: len(encoding.encode_ordinary(r.text)) for r in docs.collect()}
    assert {r.doc_id: r.n_tokens for r in TC.token_counts(docs, R.VOCABULARY, head_size=500).collect()} == want


def test_token_counts_odd_rows(spark):
    encoding = TC.load_encoding(R.VOCABULARY)
    got = {r.doc_id: r.n_tokens for r in TC.token_counts(odd(spark), R.VOCABULARY, head_size=2).collect()}
    want = Counter()
    for r in odd(spark).collect():
        want[r.doc_id] += len(encoding.encode_ordinary(r.text or ""))
    assert got == dict(want)
    assert TC.token_counts(empty(spark), R.VOCABULARY).count() == 0


def naive_leaks(docs, items):
    strings = D.test_strings(items, 13, 5)
    table = bytes(b if D.KEPT[b] else 32 for b in range(256))
    out = Counter()
    for i, t in docs:
        text = b" " + b" ".join((t or "").lower().encode().translate(table).split()) + b" "
        for s, item in strings:
            out[i, item] += s in text
    return {k: v for k, v in out.items() if v}


def test_leaks_by_brute_force(spark, sf):
    docs, bench = docs_of(spark, sf), R.table(spark, sf, "benchmark")
    items = [(r.item_id, r.text) for r in bench.collect()]
    rows = [(r.doc_id, r.text) for r in docs.collect()] + [(10_000 + i, "x " * 3000 + t.upper().replace(" ", " ... ") + " y") for i, t in items]
    made = spark.createDataFrame(rows, "doc_id long, text string")
    want = naive_leaks(rows, items)
    for limit in (64 << 20, 20_000):
        assert {(r.doc_id, r.item_id): r.hits for r in D.leaks(made, bench, max_table_bytes=limit).collect()} == want
    bad = {i for i, _ in want}
    assert {r.doc_id for r in D.clean(made, bench).collect()} == {i for i, _ in rows} - bad
    assert len(want) >= len(items)


def test_leaks_odd_rows(spark):
    bench = spark.createDataFrame([(1, "some words here and five"), (2, None), (3, "too short"), (4, "")], "item_id long, text string")
    assert D.leaks(odd(spark), bench).count() == 0
    kept = D.clean(odd(spark), bench)
    assert kept.count() == 9 and kept.columns == odd(spark).columns
    assert D.clean(empty(spark), bench).count() == 0 and D.leaks(odd(spark), bench.limit(0)).count() == 0
    hit = spark.createDataFrame([(None, "SOME words, here: and\nFive!"), (8, "some words here and fiver")], "doc_id long, text string")
    assert [(r.doc_id, r.hits) for r in D.leaks(hit, bench).collect()] == [(None, 1)]


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = docs_of(spark, sf), R.table(spark, sf, "labels")
    model = Q.fit(docs, labels, sample_rows=250, holdout=0.1)
    rest = Q.classify(docs, model).join(labels, "doc_id")
    good = rest.where("quality = 1 and toxic = 0").agg(F.avg(F.col("keep").cast("int"))).first()[0]
    bad = rest.where("quality = 0").agg(F.avg(F.col("keep").cast("int"))).first()[0]
    assert good > 0.97 and bad < 0.5


def test_quality_odd_rows(spark, sf):
    labels = spark.createDataFrame([(5, 1, 0), (5, 0, 0), (99, 1, None), (None, 1, 0), (4, None, 0)], "doc_id long, quality int, toxic int")
    model = Q.fit(odd(spark), labels)
    got = Q.classify(odd(spark), model).collect()
    assert len(got) == 9 and all(r.score == round(model.bias, 6) for r in got if r.doc_id in (1, 2, 3))
    kept = Q.keep_good(odd(spark), model)
    assert kept.columns == odd(spark).columns
    nothing = Q.fit(empty(spark), labels)
    assert Q.keep_good(odd(spark), nothing).count() == 9 and Q.keep_good(empty(spark), nothing).count() == 0


def test_ftrl_matches_a_plain_version():
    rng = np.random.default_rng(0)
    bags, y = [np.unique(rng.integers(0, 30, 6)) for _ in range(60)], rng.integers(0, 2, 60).astype(float)
    w, b = Q.ftrl(bags, y, epochs=2, l1=0.1, seed=4)
    z, n, zb, nb, order = Counter(), Counter(), 0.0, 0.0, np.random.default_rng(4)
    weight = lambda i: 0.0 if abs(z[i]) <= 0.1 else -(z[i] - math.copysign(0.1, z[i])) / ((1 + math.sqrt(n[i])) / 0.5 + 1)
    for _ in range(2):
        for k in order.permutation(60):
            ws, bb = {i: weight(i) for i in bags[k]}, -zb / ((1 + math.sqrt(nb)) / 0.5)
            g = 1 / (1 + math.exp(-(sum(ws.values()) + bb))) - y[k]
            for i in bags[k]:
                z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / 0.5 * ws[i]
                n[i] += g * g
            zb += g - (math.sqrt(nb + g * g) - math.sqrt(nb)) / 0.5 * bb
            nb += g * g
    assert all(w[i] == pytest.approx(weight(i), abs=1e-5) for i in range(30))


def test_lm_counts_never_fall_short(spark, sf):
    docs = docs_of(spark, sf)
    counts = LM.gram_counts(docs)
    items = sum(int(LM.level(np.array([r.n]))[0]) for r in counts.collect())
    bloom = LM.ShardedBloom.build(counts, items, expand=LM.expand_levels, probes=5)
    rows = counts.limit(3000).collect()
    lm = LM.Filter("", 8, np.zeros((2, 256), np.int64), 1, 1, 5)
    got = LM.level_mean(lm.levels(bloom, np.array([r.h for r in rows]).view(np.uint64)))
    least = LM.level_mean(LM.level(np.array([r.n for r in rows])))
    assert (got >= least).all() and (got == least).mean() > 0.97
    absent = K.mix64(np.arange(5000, dtype=np.uint64))
    assert (lm.levels(bloom, absent) == 0).mean() > 0.97


def test_lm_scores_by_brute_force(spark):
    texts = ["a b a b c", "a b! a", "", "z"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    tokens = [t.replace("!", " !").split() for t in texts]
    one, two = Counter(w for t in tokens for w in t), Counter(p for t in tokens for p in zip(t, t[1:]))
    q = lambda c: 0 if c == 0 else (2 ** (c.bit_length() - 1) + 2 ** c.bit_length() - 1) / 2
    total = sum(one.values()) + len(one) + 1
    def score(t, least):
        out = 0.0
        for i, w in enumerate(t):
            low = (q(one[w]) + 1) / total
            if i == 0:
                out += math.log(low)
            else:
                c = two[t[i - 1], w]
                out += math.log(0.7 * min(q(c) if c >= least else 0, q(one[t[i - 1]])) / max(1, q(one[t[i - 1]])) + 0.3 * low)
        return out / len(t)
    # broadcast; bigrams at their shards; unigrams read from files as well
    for limit, least in ((256 << 20, 1), (256 << 20, 2), (400, 1), (0, 1), (0, 2)):
        got = {r.doc_id: r for r in LM.score(docs, max_filter_bytes=limit, bits_per_item=64, min_bigrams=least).collect()}
        assert got[2].n_tokens == 0 and got[2].mean_log_prob is None
        for i in (0, 1, 3):
            assert got[i].n_tokens == len(tokens[i]) and got[i].mean_log_prob == pytest.approx(score(tokens[i], least), abs=2e-6)


def test_lm_odd_rows(spark):
    got = LM.score(odd(spark)).collect()
    assert len(got) == 9 and all(r.n_tokens == 0 for r in got if r.doc_id in (1, 2, 3))
    assert LM.score(empty(spark)).count() == 0


def plain_bins(raw):
    out = []
    for i in range(len(raw) - 63):
        c = Counter(raw[i : i + 64])
        h = -sum(v / 64 * math.log2(v / 64) for v in c.values())
        out.append(h / 6 * 1000)
    return out


def test_entropy_bins_by_brute_force():
    rng = random.Random(1)
    raw = bytes(rng.choice(b"abcdefg ") for _ in range(300)) + b"a" * 80 + bytes(range(100))
    got = P.entropy_bins(np.frombuffer(raw, np.uint8))
    want = plain_bins(raw)
    assert len(got) == len(want) and all(abs(g + 0.5 - min(w, 999.5)) <= 0.51 for g, w in zip(got, want))


def test_selected_features_by_brute_force():
    rng = random.Random(2)
    texts = [bytes(rng.choice(b"abcdefghij kl") for _ in range(n)) for n in (400, 20, 127, 260)]
    buf, offs = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    ranks = P.bin_ranks(np.random.default_rng(0).integers(0, 1000, 1000))
    row, h = P.select_features(buf, offs, ranks)
    for k, t in enumerate(texts):
        bins = P.entropy_bins(np.frombuffer(t, np.uint8))
        points = Counter()
        for i in range(len(bins) - 63):
            low = min(range(i, i + 64), key=lambda j: (ranks[bins[j]], j))
            if ranks[bins[low]] < 1000:
                points[low] += 1
        want = len({t[j : j + 64] for j, p in points.items() if p >= 16})
        assert (row == k).sum() == want


def test_fingerprints_compare(spark, sf):
    docs = docs_of(spark, sf)
    some = docs.where("n_chars > 2000").limit(1).collect()[0]
    extra = spark.createDataFrame([(90_001, some.text + " and a few words more"), (90_002, "unrelated " * 3)], "doc_id long, text string")
    got = {r.doc_id: r for r in P.fingerprints(docs.select("doc_id", "text").unionByName(extra)).collect()}
    assert got[90_001].match_id == some.doc_id and got[90_001].overlap > 80
    assert got[90_002].match_id is None and len(got) == docs.count() + 2
    assert P.similarity(got[some.doc_id].digest, got[some.doc_id].digest) == 100 and P.similarity(b"", b"") == 0


def test_fingerprints_odd_rows(spark):
    got = P.fingerprints(odd(spark)).collect()
    assert len(got) == 9 and all(r.n_features == 0 and r.match_id is None for r in got if r.doc_id in (1, 2, 3, 5))
    assert P.fingerprints(empty(spark)).count() == 0


def test_every_document_gets_its_best_match(spark):
    rng = random.Random(21)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz0123456789") for _ in range(rng.randint(2, 9)))
    passage = lambda n: " ".join(word() for _ in range(n))
    plate, rows = passage(60), {1: passage(200)}
    rows[2] = rows[3] = rows[1]
    for i in range(10, 20):  # long documents with the same boilerplate, excerpts out of their middle, loose copies of them
        body = passage(4000).split()
        rows[i] = plate + " " + " ".join(body)
        rows[i + 10] = " ".join(body[1500:1700])
        rows[i + 20] = " ".join(body[:3000] + passage(500).split())
        rows[i + 30] = plate + " " + passage(150)
    got = {r.doc_id: r for r in P.fingerprints(spark.createDataFrame(list(rows.items()), "doc_id long, text string")).collect()}
    assert [(got[i].match_id, got[i].overlap) for i in (1, 2, 3)] == [(2, 100), (1, 100), (1, 100)]
    best = {i: max(P.similarity(got[i].digest, got[j].digest) for j in got if j != i) for i in got}
    like = [i for i in got if best[i] >= 20]
    assert len(like) >= 30 and all(i in like for i in range(20, 30))
    assert all(got[i].overlap == P.similarity(got[i].digest, got[got[i].match_id].digest) for i in got if got[i].match_id)
    assert sum((got[i].overlap or 0) >= best[i] for i in like) >= 0.9 * len(like)
    assert all(got[i].match_id in (i - 10, i + 10) for i in range(20, 30))


def test_rows_of_one_id_do_not_match(spark):
    rng = random.Random(22)
    a, b = (" ".join(f"{rng.randrange(10**9):x}" for _ in range(300)) for _ in range(2))
    rows = [("v", a), ("v", a + " " + b), ("v", a), (None, a)]
    got = P.fingerprints(spark.createDataFrame(rows, "doc_id string, text string")).collect()
    assert len(got) == 4 and all(r.match_id is None for r in got)
    got = P.fingerprints(spark.createDataFrame([*rows, ("w", b)], "doc_id string, text string")).collect()
    assert sorted((r.doc_id, r.match_id) for r in got if r.match_id) == [("v", "w"), ("w", "v")]


def test_lm_tells_bigrams_seen_once_from_unseen_ones(spark, sf):
    reference = spark.createDataFrame([(1, "one two three four five")], "doc_id long, text string")
    docs = spark.createDataFrame([(1, "one two"), (2, "one four")], "doc_id long, text string")
    got = {r.doc_id: r.mean_log_prob for r in LM.score(docs, reference=reference).collect()}
    assert got[1] > got[2]
    docs = docs_of(spark, sf)
    want = {r.doc_id: r.mean_log_prob for r in LM.score(docs, min_bigrams=1).collect()}
    assert {r.doc_id: r.mean_log_prob for r in R.op4_lm_scores(spark, sf).collect()} == want
    assert {r.doc_id: r.mean_log_prob for r in LM.score(docs, min_bigrams=2).collect()} != want


def test_lm_is_one_model_at_every_size(spark, sf):
    rows = lambda df: sorted(map(tuple, df.collect()), key=repr)
    repeated = spark.createDataFrame([(1, "T t u"), (1, "T t u"), (2, "u t"), (3, None), (3, None)], "doc_id long, text string")
    for docs in (odd(spark), empty(spark), repeated, docs_of(spark, sf)):
        whole = rows(LM.score(docs, bits_per_item=3))  # few bits: many false positives
        for limit in (0, 60_000):  # unigrams read from files, unigrams broadcast
            assert rows(LM.score(docs, bits_per_item=3, max_filter_bytes=limit, group_bytes=1 << 14)) == whole
        assert len(whole) == docs.count()


def test_items_in_several_rows_and_short_items(spark):
    """An item counts its distinct strings once, in however many passes; strings of less than a block are found as well."""
    words = [f"w{i}" for i in range(60)]
    bench = spark.createDataFrame([(1, " ".join(words[:30])), (1, " ".join(words[:30])), (1, " ".join(words[20:60])), (2, "ab"), (2, "é x"), (3, "zz yy")], "item_id long, text string")
    docs = spark.createDataFrame([(1, " ".join(words)), (1, " ".join(words)), (2, "the AB, ab é-x"), (3, "zzyy zz  yy")], "doc_id long, text string")
    want = [(1, 1, 46), (1, 1, 46), (2, 2, 2), (3, 3, 1)]
    for limit in (64 << 20, 300, 1):
        assert sorted(tuple(r) for r in D.leaks(docs, bench, min_words=1, max_table_bytes=limit).collect()) == want
    assert D.clean(docs, bench, min_words=1).count() == 0


def test_language_logits_by_brute_force(spark, sf):
    """Mean of the n-grams' table rows plus the bias, n-gram by n-gram."""
    model = LI.fit(docs_of(spark, sf), sample_rows=60)
    texts = ["ein kurzer Text", "the cat!! sat", "é", ""]
    parts = [t.lower().encode() for t in texts]
    buf, offs = np.frombuffer(b"".join(parts), np.uint8), np.cumsum([0, *map(len, parts)])
    got = model.logits(buf, offs)
    for k, raw in enumerate(parts):
        folded = bytes(b if LI.LETTER[b] else 32 for b in raw)
        rows = []
        for n in LI.ORDERS:
            for i in range(len(folded) - n + 1):
                h = 0
                for j, b in enumerate(folded[i : i + n]):
                    h = (h + pow(0x9E3779B1, j, 1 << 32) * (int(K.RANDOM_BYTE[b]) >> 32)) % (1 << 32)
                rows.append(model.table[(((h ^ (h >> 15)) * 0x85EBCA6B) % (1 << 32)) >> (32 - LI.BUCKET_BITS)])
        want = model.bias + (np.mean(np.array(rows, float), 0) if rows else 0)
        assert got[k] == pytest.approx(want, abs=1e-5)


def test_quality_scores_by_brute_force(spark, sf):
    """Sum of the weights of a row's distinct hashed words and pairs of words."""
    rng = np.random.default_rng(3)
    model = Q.QualityModel(rng.normal(size=1 << Q.BUCKET_BITS).astype(np.float32), 0.25, 0.0)
    texts = ["one two one two three!", "", None, "solo", "Ünï cödé"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.score for r in Q.classify(docs, model).collect()}
    for k, t in enumerate(texts):
        words = (t or "").replace("!", " !").split()
        hs = [int(K.token_hash(np.frombuffer(w.encode(), np.uint8), np.array([0]), np.array([len(w.encode())]))[0]) for w in words]
        pairs = [int(K.mix64(np.array([(a * 3 + b) % (1 << 64)], np.uint64))[0]) for a, b in zip(hs, hs[1:])]
        want = 0.25 + sum(float(model.weights[b]) for b in {h >> (64 - Q.BUCKET_BITS) for h in hs + pairs})
        assert got[k] == pytest.approx(want, abs=2e-6)
