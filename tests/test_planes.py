import itertools
import random

import pytest
from pyspark.sql import functions as F

from matchcast.functions import bloom
from matchcast.operators.grams import Histogram
from matchcast.synopsis import allocate as A
from matchcast.synopsis import bitplanes as B


def grams(spark, n=400, seed=0):
    rng = random.Random(seed)
    return spark.createDataFrame([(1, f"w{i}", int(rng.paretovariate(0.8))) for i in range(n)], "n int, gram string, cnt long")


def entries(spark, n=400, absent=200):
    return spark.createDataFrame([("d", f"w{i}") for i in range(0, n, 2)] + [("d", f"no{i}") for i in range(absent)], "dict_id string, entry string")


def test_rates():
    assert bloom.rate_best(10, 1) == pytest.approx(0.6185**10, rel=1e-3)
    assert bloom.rate_best(1, 10) == pytest.approx(0.953, abs=1e-3)
    assert bloom.rate(1, 10, 1) == pytest.approx(0.99995, abs=1e-5)


def test_no_false_negatives_and_upper_estimates(spark):
    g = grams(spark)
    planes = B.BitPlanes.build(g, 120)
    got = {r.gram: r.est for r in planes.est_ngrams(g.select("gram")).collect()}
    assert all(got[r.gram] >= r.cnt for r in g.collect())


@pytest.mark.parametrize("family", ["xx", "md5"])
def test_exact_with_much_space(spark, family):
    g = grams(spark)
    planes = B.BitPlanes.build(g, 60_000, family=family)
    got = {r.gram: r.est for r in planes.est_ngrams(g.select("gram")).collect()}
    assert all(got[r.gram] == r.cnt for r in g.collect())
    want = g.join(entries(spark).select(F.col("entry").alias("gram")), "gram").agg(F.sum("cnt")).first()[0]
    assert planes.est_dictionary(entries(spark)).first().est == pytest.approx(want, rel=0.02)


@pytest.mark.parametrize("count,digits", [(1023, 10), (2047, 11)])
def test_all_ones_counts(spark, count, digits):
    g = spark.createDataFrame([(1, "x", count)], "n int, gram string, cnt long")
    assert Histogram.of(g).planes == digits
    assert B.BitPlanes.build(g, 64).est_ngrams(g.select("gram")).first().est == count


def test_compensation_is_unbiased_over_hashes():
    # simulated: absent probes report a hit with rate p, present ones always
    rng, n, present, p = random.Random(3), 300, 100, 0.4
    got = []
    for _ in range(300):
        misses = sum(rng.random() >= p for _ in range(n - present))
        got.append(n - misses / (1 - p))
    assert sum(got) / len(got) == pytest.approx(present, abs=3 * 12 / 300**0.5)


def test_allocation():
    n = [500, 200, 40, 3]
    for objective in ("corrected", "printed"):
        trace = []
        m = A.climb(n, 8 * 400, objective, trace)
        assert sum(m) == 8 * 400 and trace == sorted(trace, reverse=True)
        assert A.total_variance(n, m, objective) <= A.total_variance(n, A.even(n, 8 * 400), objective)
        assert all(b > 0 for b in m)


def test_allocation_is_optimal_on_small_cases():
    n, units = [30, 12, 4], 24
    best = min(A.total_variance(n, [8 * a, 8 * b, 8 * (units - a - b)], "corrected") for a, b in itertools.product(range(1, units), repeat=2) if a + b < units)
    assert A.total_variance(n, A.climb(n, 8 * units), "corrected") == pytest.approx(best, rel=1e-9)


def test_trimming():
    hist = Histogram([1, 2, 5, 100], [1000, 300, 50, 4])
    assert A.choose_k(hist, 8 * 100_000).kept == hist.distinct
    trace = []
    small = A.choose_k(hist, 8 * 60, trace=trace)
    assert small.kept < hist.distinct and small.lost_mass >= small.false_mass
    by_k = sorted(trace, key=lambda t: t.kept)
    assert [t.lost_mass for t in by_k] == sorted((t.lost_mass for t in by_k), reverse=True)
    cut = A.cut_at(hist, 60)
    assert (cut.threshold, cut.extra, cut.lost_mass) == (2, 6, 1000 + 2 * 294)


def test_error_model():
    rates = [0.0] * 23 + [1e-5]
    mean, var = B.error_model(0, rates)
    assert mean == pytest.approx(83.886, abs=1e-3) and var == pytest.approx(7.0368e8, rel=1e-4)
    assert B.error_model(1 << 23, rates) == (0, 0)


def test_variants_run(spark):
    g, e = grams(spark), entries(spark)
    got = {v: B.variant_estimate(g, e, 400, v).first().est for v in B.VARIANTS}
    assert set(got) == set(B.VARIANTS) and all(x is not None for x in got.values())
    tagged = B.SingleBloom.build(g, 60_000, "tagged_bits").est_dictionary(e).first().est
    want = g.join(e.select(F.col("entry").alias("gram")), "gram").agg(F.sum("cnt")).first()[0]
    assert tagged == pytest.approx(want, rel=0.05)


def test_save_and_load(spark, tmp_path):
    g, e = grams(spark), entries(spark)
    planes = B.trimmed(g, 2000)
    planes.save(str(tmp_path / "p"))
    assert B.BitPlanes.load(spark, str(tmp_path / "p")).est_dictionary(e).first().est == planes.est_dictionary(e).first().est


def test_entries_longer_than_the_table_are_counted(spark):
    from matchcast.operators import extract, grams as G, truth

    docs = spark.createDataFrame([(1, "a b c d e x a b c d e"), (2, "a b c d"), (3, "b c d e f")], "doc_id long, text string")
    e = spark.createDataFrame([("long", "a b c d e"), ("long", "c d e f g"), ("short", "c d")], "dict_id string, entry string")
    g = G.gram_counts(docs)
    want = {"long": 2, "short": 4}
    assert {r.dict_id: r.actual for r in truth.dict_truth(g, e, docs).collect()} == want
    with pytest.raises(ValueError):
        truth.dict_truth(g, e)
    assert {r.dict_id: r.total for r in truth.dict_selectivity(docs, e).collect()} == want
    assert [(r.doc_id, r.tok_start, r.tok_end) for r in extract.extract_dict(docs, e).where("extractor = 'long'").orderBy("tok_start").collect()] == [(1, 0, 5), (1, 6, 11)]
    assert [r.doc_id for r in extract.documents_with(docs, e.where("dict_id = 'long'")).collect()] == [1]
    # the least contained 3-gram: "a b c" 3, "b c d" 4, "c d e" 3, and none of "e f g"
    planes = B.BitPlanes.build(g, 20_000)
    assert {r.gram: r.est for r in planes.est_ngrams(extract.dictionary_keys(e)).collect()} == {"a b c d e": 3.0, "c d e f g": 0.0, "c d": 4.0}
    for syn in (planes, B.SingleBloom.build(g, 20_000, "tagged_bits")):
        assert {r.dict_id: round(r.est) for r in syn.est_dictionary(e).collect()} == {"long": 3, "short": 4}


@pytest.mark.parametrize("name", ["planes_est_misses", "planes_est_scaled_hits", "planes_est_none"])
def test_pinned_planes_answer_long_phrases_as_their_sql(spark, sf, tmp_path_factory, name):
    """Benchmark items whose first two words are four tokens and more: the planes hold no such gram."""
    import os

    import duckdb

    from matchcast import queries as Q

    here = tmp_path_factory.mktemp("long_phrases")
    con = duckdb.connect()
    for table in ("nation", "region", "customer", "part", "documents"):
        os.symlink(f"{sf}/{table}.parquet", here / f"{table}.parquet")
    con.execute(f"COPY (SELECT item_id, 'pre-' || substr(md5(text), 1, 4) || ' (mid' || item_id || ') ' || text AS text FROM '{sf}/benchmark.parquet') TO '{here}/benchmark.parquet' (FORMAT parquet)")
    for table in ("nation", "region", "customer", "part", "documents", "benchmark"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{here}/{table}.parquet'")
    want = dict(con.execute(Q.ORACLES[name]).fetchall())
    got = {r.dict_id: r.est for r in Q.QUERIES[name](spark, str(here)).collect()}
    assert got == pytest.approx(want, abs=2e-3)


def test_plans_of_one_division_share_their_filters():
    hist = Histogram([1, 2, 3, 9], [5000, 700, 90, 4])
    batch = B.plans(hist, 3000)
    kinds, filters = B.filters_of(batch)
    by = {p.name: k for p, k in zip(batch, kinds)}
    assert by["naive"] == by["track_false"] and by["redistributed"] == by["full"]
    assert len(filters) == len(set(by["one_filter"]) | set(by["naive"]) | set(by["full"]) | set(by["trimmed"])) < sum(map(len, kinds))


def test_the_number_of_planes_is_found_once_for_all_counts(monkeypatch):
    asked = []
    planes = Histogram.planes.fget
    monkeypatch.setattr(Histogram, "planes", property(lambda h: asked.append(1) or planes(h)))
    assert Histogram([1, 2, 3, 9], [5, 4, 3, 2]).by_plane() == [10, 7, 0, 2]
    assert len(asked) == 1


def test_a_move_renews_the_costs_of_its_two_planes_only(monkeypatch):
    n, asked, moves = [10 ** (7 - i // 3) for i in range(20)], [], []
    A.climb(n, 800_000, trace=moves)
    variance = A.variance
    monkeypatch.setattr(A, "variance", lambda *a: asked.append(1) or variance(*a))
    A.climb(n, 800_000)
    steps = 20  # of block sizes at most, each begins with the costs of all planes
    assert len(asked) <= 6 * len(moves) + 3 * len(n) * steps
