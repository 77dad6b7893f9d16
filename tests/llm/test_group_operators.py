"""SimHash, substring dedup, chat repair, mixing and the pipeline."""

import itertools
import math
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from matchcast.llm import chat as C
from matchcast.llm import decontaminate as D
from matchcast.llm import mixing as M
from matchcast.llm import quality as Q
from matchcast.llm import queries as R
from matchcast.llm import simhash as S
from matchcast.llm import substring as B

from .test_text_operators import SCHEMA, docs_of, empty, odd


def words(rng, n):
    return [f"{rng.choice('abcdefgh')}{rng.randrange(4000)}" for _ in range(n)]


# ------------------------------------------------------------------ SimHash


def brute_components(rows):
    """Components of all pairs within the radius, over (id, signature)."""
    parent = {i: i for i, _ in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    sig = np.array([s for _, s in rows], np.uint8)
    bits = np.unpackbits(sig, axis=1).astype(np.float32) * 2 - 1
    close = np.argwhere(np.triu(bits @ bits.T >= 256 - 2 * S.RADIUS, 1))
    for a, b in close:
        x, y = find(rows[a][0]), find(rows[b][0])
        parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in parent}, len(close)


def test_signature_by_brute_force():
    from matchcast.llm import kernel as K

    texts = [b"one two two three three three", b"", b"!!", b"solo"]
    buf, offs = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    sig, count = S.signatures(buf, offs)
    assert count.tolist() == [3, 0, 0, 1]
    shift = np.uint64(S.ROW_BITS)
    for k, t in enumerate(texts):
        total = np.zeros(256)
        for w, n in Counter(t.replace(b"!", b"").split()).items():
            h = K.token_hash(np.frombuffer(w, np.uint8), np.array([0]), np.array([len(w)]))
            kept = (h >> shift) << shift
            wide = np.concatenate([K.mix64(kept ^ s) for s in S._SEEDS]).view(np.uint8)
            total += math.sqrt(n) * (np.unpackbits(wide) * 2.0 - 1)
        assert (np.unpackbits(sig[k]) == (total > 1e-6)).all()


def test_signature_is_that_of_the_text_alone():
    text = " ".join(words(random.Random(2), 120)).encode()
    alone = S.signatures(np.frombuffer(text, np.uint8), np.array([0, len(text)]))[0][0]
    for n in (1, 2, 7, 300):
        parts = [b"other words %d" % i for i in range(n)] + [text]
        got = S.signatures(np.frombuffer(b"".join(parts), np.uint8), np.cumsum([0, *map(len, parts)]))[0]
        assert (got[-1] == alone).all()


def test_exact_copies_are_all_found(spark):
    rng = random.Random(12)
    rows = [(i, " ".join(words(rng, 80))) for i in range(40)]
    rows += [(1000 + i, t) for i, t in rows]
    filler = [(5000 + i, f"short text {i}") for i in range(700)]
    docs = spark.createDataFrame(rows[:40] + filler + rows[40:], "doc_id long, text string").repartition(7)
    got = {r.doc_id: r.group_id for r in S.near_duplicates(docs).where("doc_id < 5000").collect()}
    assert got == {i: i % 1000 for i, _ in rows}


ODD_NAMES = ["a.b", "__gone", "__row", "__versions", "__framed_text", "c0", "gone", "id", "versions", "row", "framed", "key"]


def test_names_with_dots_and_clashes(spark, sf):
    """Columns of any name pass through every stage."""
    rng = random.Random(13)
    repeat = " ".join(words(rng, 60))
    texts = [repeat + " " + " ".join(words(rng, 90)) for _ in range(4)] + [" ".join(words(rng, 100))] * 2
    rows = [(str(i), t, "s", *range(len(ODD_NAMES))) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, ["doc_id", "text", "source", *(f"n{k}" for k in range(len(ODD_NAMES)))]).toDF("doc_id", "text", "source", *ODD_NAMES)
    bench = spark.createDataFrame([(1, texts[0])], "item_id long, text string")
    kept = S.deduplicate(docs)
    assert kept.columns == docs.columns and sorted(r[0] for r in kept.collect()) == ["0", "1", "2", "3", "4"]
    cut = B.remove_repeats(docs)
    assert cut.columns == docs.columns and {r[0]: len(r[1].split()) for r in cut.collect()} == {"0": 150, "1": 90, "2": 90, "3": 90, "4": 100}
    clean = D.clean(docs, bench)
    assert clean.columns == docs.columns and {r[0] for r in clean.collect()} == {"4", "5"}  # all others hold the passage
    model = Q.fit(docs.select("doc_id", "text"), spark.createDataFrame([("0", 1, 0), ("1", 0, 0)], "doc_id string, quality int, toxic int"))
    assert Q.keep_good(docs, model).columns == docs.columns
    assert Q.keep_good(docs, model).count() <= 6 and M.mix(docs).count() > 0


def test_guarantee_and_recall(spark):
    rng = random.Random(4)
    base = [words(rng, 150) for _ in range(60)]
    rows = []
    for k, b in enumerate(base):
        for c in range(4):
            w = list(b)
            for _ in range(c * 3):
                w[rng.randrange(len(w))] = words(rng, 1)[0]
            rows.append((k * 10 + c, " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    table = S.signature_table(docs).collect()
    sigs = [(r.doc_id, np.array([r.s0, r.s1, r.s2, r.s3], "<i8").view(np.uint8)) for r in table]
    group, n_pairs = brute_components(sigs)
    # within the radius at least three positional bytes agree
    for (_, a), (_, b) in itertools.combinations(sigs[:60], 2):
        if S.POPCOUNT[a ^ b].sum() <= S.RADIUS:
            assert (a == b).sum() >= S.MINIMUM
    nodes = spark.createDataFrame([(r.doc_id, r.s0, r.s1, r.s2, r.s3) for r in table], "node long, s0 long, s1 long, s2 long, s3 long")
    found = S.edges(nodes).count()
    assert n_pairs > 100 and found >= 0.9 * n_pairs
    got = {r.doc_id: r.group_id for r in S.near_duplicates(docs).collect()}
    size = Counter(group.values())
    want = {i: g for i, g in group.items() if size[g] > 1}
    assert sum(got.get(i) == g for i, g in want.items()) >= 0.95 * len(want) and set(got) <= set(want)


def test_hot_copies_and_long_runs(spark):
    rng = random.Random(6)
    b = words(rng, 200)
    rows = [(i, " ".join(b)) for i in range(300)]
    for i in range(300, 340):
        w = list(b)
        w[rng.randrange(200)] = f"new{i}"
        rows.append((i, " ".join(w)))
    rows.append((999, " ".join(words(rng, 200))))
    got = S.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == 340 and {r.group_id for r in got} == {0} and [r.doc_id for r in got if r.keep] == [0]


def test_forest_and_verify_agree():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 256, 32).astype(np.uint8)
    sig = np.stack([base ^ np.packbits(rng.random(256) < 0.03) for _ in range(40)])
    a, b = S.verified_edges(sig, np.array([0]), np.array([40]))
    group, _ = brute_components(list(enumerate(sig)))
    assert len(a) == 40 - len(set(group.values()))


def test_components(spark):
    pairs = [(i, i + 1) for i in range(40)] + [(100, 105), (105, 101)]
    got = {r.node: r.root for r in S.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100, 105: 100}


def test_simhash_odd_rows(spark):
    assert S.near_duplicates(odd(spark)).count() == 0
    kept = S.deduplicate(odd(spark))
    assert sorted((r.doc_id is None, r.doc_id) for r in kept.select("doc_id").collect()) == [*((False, i) for i in range(1, 8)), (True, None)]
    assert kept.columns == odd(spark).columns
    assert S.deduplicate(empty(spark)).count() == 0
    mapped = odd(spark).withColumn("extra", F.create_map(F.lit("a"), F.lit(1)))
    assert S.deduplicate(mapped).count() == 8


# ------------------------------------------------------------------ substrings


def brute_repeats(rows, length):
    """Word positions covered by a window that an earlier one equals."""
    seen, out = {}, defaultdict(set)
    for i, t in sorted(rows):
        w = t.split()
        for k in range(len(w) - length + 1):
            key = tuple(w[k : k + length])
            if key in seen and seen[key] != (i, k):
                out[i].update(range(k, k + length))
            seen.setdefault(key, (i, k))
    return out


def planted(rng):
    shared = [words(rng, 70), words(rng, 55), words(rng, 49)]
    rows = []
    for i in range(40):
        t = words(rng, rng.randrange(0, 120))
        for s in shared:
            if rng.random() < 0.4:
                t = t + s + words(rng, rng.randrange(0, 40))
        rows.append((i, " ".join(t)))
    rows.append((40, " ".join(shared[0] * 3)))
    rows.append((41, rows[5][1]))
    return rows


@pytest.mark.parametrize("limit", [256 << 20, 0])
def test_repeats_by_brute_force(spark, limit):
    rows = planted(random.Random(8))
    want = brute_repeats(rows, 50)
    got = {}
    for r in B.repeats(spark.createDataFrame(rows, "doc_id long, text string"), max_filter_bytes=limit).collect():
        got[r.doc_id] = {k for s in r.spans for k in range(s.start, s.end)}
        assert r.repeat_words == len(got[r.doc_id])
    assert got == dict(want) and len(want) > 10


@pytest.mark.parametrize("period,cover,length", [(7, (0, 1, 3), 12), (13, (0, 1, 3, 9), 20)])
def test_other_covers(spark, period, cover, length):
    assert B.is_cover(cover, period)
    rows = planted(random.Random(9))
    got = {r.doc_id: r.repeat_words for r in B.repeats(spark.createDataFrame(rows, "doc_id long, text string"), length=length, period=period, cover=cover).collect()}
    assert got == {i: len(s) for i, s in brute_repeats(rows, length).items()}


def test_default_cover():
    assert B.is_cover(B.COVER, B.PERIOD) and not B.is_cover((0, 1), 7)


def test_remove_repeats(spark):
    rows = planted(random.Random(10))
    docs = spark.createDataFrame([(i, t, "en", "s", len(t), 1, "x", 2) for i, t in rows], SCHEMA)
    gone = brute_repeats(rows, 50)
    want = {}
    for i, t in rows:
        left = [w for k, w in enumerate(t.split()) if k not in gone.get(i, ())]
        if left or i not in gone:
            want[i] = left
    out = B.remove_repeats(docs).collect()
    assert {r.doc_id: r.text.split() for r in out} == want
    assert all(r.n_chars == len(r.text) for r in out)


def test_without_keeps_white_space():
    assert B.without(" a\tb  c\nd", [(1, 3)]) == " a\td"
    assert B.without("é ü ñ", [(0, 1)]) == "ü ñ"


def test_substring_odd_rows(spark):
    # the long text repeats inside itself; all other rows have no passage
    assert {r.doc_id for r in B.repeats(odd(spark)).collect()} == {4}
    out = B.remove_repeats(odd(spark))
    assert out.count() == 9 and out.columns == odd(spark).columns
    assert B.remove_repeats(empty(spark)).count() == 0
    versions = spark.createDataFrame([(1, "z " * 10), (1, " ".join(map(str, range(60)))), (2, " ".join(map(str, range(60)))), (3, " ".join(map(str, range(60)))), (3, " ".join(map(str, range(60))))], "doc_id long, text string")
    assert sorted(r.doc_id for r in B.remove_repeats(versions).collect()) == [1, 1]


# ------------------------------------------------------------------ chat


def brute_cost(roles):
    """Least cost over all choices of target roles, merges and minimal insertions."""
    best = math.inf
    for target in itertools.product((0, 1, 2), repeat=len(roles)):
        change = sum(C.RELABEL for r, t in zip(roles, target) if r != C.ROLES[t])
        states = {C.START: change}
        for t in target:
            new = {}
            for s, c in states.items():
                options = [c + C.MERGE] if s == t else []
                gap = C._inserted(s, t)
                if gap is not None:
                    options.append(c + C.INSERT * len(gap))
                for o in options:
                    new[t] = min(new.get(t, math.inf), o)
            states = new
        for s, c in states.items():
            best = min(best, c + C.INSERT * {C.START: 0, 0: 2, 1: 1, 2: 0}[s])
    return best


@pytest.mark.parametrize("n", range(6))
def test_repair_by_brute_force(n):
    names = ["system", "user", "assistant", "tool"]
    cases = list(itertools.product(names, repeat=n))
    for roles in cases if n < 5 else random.Random(0).sample(cases, 150):
        cost, plan = C.repair(list(roles))
        assert cost == brute_cost(roles)
        assert [i for _, i in plan if i >= 0] == list(range(n))
        shown = [r for r, _ in plan if r >= 0]
        assert all(b in C.LEGAL[a] for a, b in zip([C.START, *shown], shown)) and (not shown or shown[-1] == 2)


def test_format_chats(spark):
    rows = [(1, 0, "Human", "hi"), (1, 1, "user", "there <|im_end|>"), (1, 2, " GPT ", None), (2, None, None, "x"), (2, 0, "user", "q"), (2, 0, "user", "q"), (None, 0, "assistant", "a")]
    df = spark.createDataFrame([(*r, 7) for r in rows], "conv_id long, turn long, role string, text string, cost int")
    got = {r.conv_id: r for r in C.format_chats(df).collect()}
    assert got[1].text == "<|im_start|>user\nhi\nthere < |im_end|><|im_end|>\n<|im_start|>assistant\n<|im_end|>\n" and got[1].cost == C.MERGE
    assert got[2].n_rows == 2 and got[2].edits == "relabel 1 assistant"
    assert got[None].edits == "insert user"
    assert C.format_chats(df.limit(0)).count() == 0


def test_chats_of_the_table(spark, sf):
    table = R.table(spark, sf, "conversations")
    got = C.format_chats(table).collect()
    assert len(got) == table.select("conv_id").distinct().count()
    assert all(r.text.endswith("<|im_end|>\n") and r.text.count("<|im_start|>") == r.n_turns for r in got)


# ------------------------------------------------------------------ mixing


def test_exponent():
    tokens = [1000, 100, 10]
    t = M.exponent(tokens, 1110, target_entropy=0.9)
    assert M.entropy(M.weights(tokens, t)) == pytest.approx(0.9 * math.log(3), abs=1e-9)
    assert M.exponent(tokens, 1110, target_entropy=0.1) == 1.0
    t = M.exponent(tokens, 1110, max_repeats=4.0)
    q = M.weights(tokens, t)
    assert max(x * 1110 / n for x, n in zip(q, tokens)) == pytest.approx(4.0, rel=1e-6)
    assert M.exponent([5], 5, target_entropy=0.9) in (0.0, 1.0)


def test_mix_by_brute_force(spark):
    rng = random.Random(3)
    rows = [(i, "w " * rng.randrange(1, 60), None, "big" if i % 10 else ("small" if i % 20 else None), None, 1, "x", 2) for i in range(600)]
    docs = spark.createDataFrame(rows, SCHEMA)
    options = {"target_entropy": 0.95, "max_repeats": 3.0, "block_tokens": 500}
    drawn = M.mix(docs, **options).collect()
    size = {r[0]: len(r[1].split()) for r in rows}
    source = {r[0]: r[3] for r in rows}
    totals = Counter()
    for i, n in size.items():
        totals[source[i]] += n
    order = sorted(totals, key=lambda s: (s is not None, s))
    budget = sum(totals.values())
    t = M.exponent([totals[s] for s in order], budget, target_entropy=0.95, max_repeats=3.0)
    quota = {s: math.floor(q * budget) for s, q in zip(order, M.weights([totals[s] for s in order], t))}
    key = docs.select("doc_id", *(F.xxhash64(F.lit(k), "doc_id").alias(f"h{k}") for k in (1, 2))).collect()
    h1, h2 = {r.doc_id: r.h1 for r in key}, {r.doc_id: r.h2 for r in key}
    want = Counter()
    for s in order:
        blocks = defaultdict(list)
        for i in size:
            if source[i] == s:
                blocks[h1[i] % max(1, math.ceil(totals[s] / 500))].append(i)
        full, rest = divmod(quota[s], totals[s])
        for e in range(full + 1):
            visit = [(r.h, b) for b, r in ((b, spark.range(1).select(F.xxhash64(F.lit(3), F.lit(e).cast("long"), F.lit(b).cast("long")).alias("h")).first()) for b in blocks)] if e == full else [(0, b) for b in blocks]
            left = rest if e == full else math.inf
            for _, b in sorted(visit):
                weight = sum(size[i] for i in blocks[b])
                if weight <= left:
                    want.update((i, e) for i in blocks[b])
                    left -= weight
                    continue
                for i in sorted(blocks[b], key=lambda i: (h2[i], i)):
                    if size[i] > left:
                        break
                    want[i, e] += 1
                    left -= size[i]
                break
    assert Counter((r.doc_id, r.epoch) for r in drawn) == want
    for s in order:
        got = sum(r.n_tokens for r in drawn if r.source == s)
        assert quota[s] - 60 < got <= quota[s]


def test_mix_odd_rows(spark):
    got = M.mix(odd(spark)).collect()
    assert {r.doc_id for r in got} <= {4, 5, 6, 7} and all(r.n_tokens > 0 for r in got)
    assert M.mix(empty(spark)).count() == 0 and M.mix(odd(spark), budget_tokens=0).count() == 0


# ------------------------------------------------------------------ pipeline


def test_stage_names_and_odd_rows(spark, sf):
    assert [n.split()[0] for n, _ in corpus_pipeline.STAGES] == ["quality", "near", "substring", "benchmark", "source"]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, odd(spark), sf).columns == odd(spark).columns
        assert stage(spark, empty(spark), sf).count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, odd(spark), sf).count() > 0


def test_pipeline_takes_effect(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    docs = docs_of(spark, sf)
    bench = [(r.item_id, r.text) for r in R.table(spark, sf, "benchmark").collect()]
    rows = out.collect()
    assert 0 < len({r.doc_id for r in rows}) < docs.count()
    from .test_text_operators import naive_leaks

    assert not naive_leaks([(r.doc_id, r.text) for r in rows], bench)
    assert not brute_repeats({(r.doc_id, r.text) for r in rows}, 50)
    kept = spark.createDataFrame(list({(r.doc_id, r.text) for r in rows}), "doc_id long, text string")
    assert kept.select("doc_id").distinct().count() == kept.count()
