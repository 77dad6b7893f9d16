"""Engine against DuckDB and brute force on the small tables."""

import itertools
import os
import re

import duckdb
import pytest
from pyspark.sql import functions as F

from matchcast import experiments as X
from matchcast import queries as Q
from matchcast import workloads
from matchcast.estimate import GramCounts, estimate_regexes
from matchcast.operators import grams as G
from matchcast.plans import planner
from matchcast.synopsis.heavy import HeavyNgrams
from matchcast.synopsis.sample import DocSample


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.sql(f"create view {f.split('.')[0]} as select * from '{sf}/{f}'")
    return c


def canon(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    cell = lambda v: f"{v:.9g}" if isinstance(v, float) else str(v)
    return sorted(tuple(cell(r[i]) for i in order) for r in rows)


@pytest.mark.parametrize("name", ["gram_profile", "dict_truth", "heavy_left_backoff", "heavy_zero", "planes_report", "planes_est_misses", "planes_est_none", "piece_min_bound", "regex_truth_bounded", "follow_chosen", "query1_defer", "sample_build", "ops_rollup", "shape_single_position"])
def test_against_sql(spark, con, sf, name):
    df = Q.QUERIES[name](spark, sf)
    rel = con.sql(Q.ORACLES[name])
    assert sorted(df.columns) == sorted(rel.columns)
    assert canon(df.collect(), df.columns) == canon(rel.fetchall(), rel.columns)


def test_every_query_has_a_unique_home():
    assert set(Q.ORACLES) <= set(Q.QUERIES)


def test_token_total(spark, sf):
    assert G.gram_rows(Q.docs(spark, sf), 1).count() == 96_982


def test_gram_counts_by_brute_force(spark):
    docs = spark.createDataFrame([(1, "a b a b"), (2, None), (3, "a")], "doc_id long, text string")
    got = {(r.n, r.gram): r.cnt for r in G.gram_counts(docs).collect()}
    assert got == {(1, "a"): 3, (1, "b"): 2, (2, "a b"): 2, (2, "b a"): 1, (3, "a b a"): 1, (3, "b a b"): 1}


def test_bound_holds(spark, sf):
    """The least piece is never below the exact token-bounded count."""
    work = workloads.regex_workload("G1 G2 G3")
    grams = X.surface(spark, sf)
    est = {r.regex_id: r.est for r in estimate_regexes(GramCounts(grams), spark, work).collect()}
    tokens = [" ".join(re.findall(r"[^\W]+|[^\w\s]", r.text or "")) for r in Q.docs(spark, sf).select("text").collect()]
    for r, p in work:
        if r in ("r25", "r14", "r24"):
            spaced = re.sub(r"(\\\.|[=\"])", r" \1 ", p.replace(" ", "")) if r == "r25" else p
            assert est[r] >= sum(len(re.findall(rf"(?<!\S)(?:{spaced})(?!\S)", t)) for t in tokens)


def test_whole_budget_sample_is_exact(spark, sf):
    docs = Q.docs(spark, sf)
    sample = DocSample.build(docs, 10**9)
    assert sample.scale == 1 and sample.docs.count() == docs.count()


def test_heavy_budget_and_save(spark, sf, tmp_path):
    heavy = HeavyNgrams.build(X.spaced(spark, sf), budget_bytes=5000)
    assert heavy.size_bytes() <= 5000
    heavy.save(str(tmp_path / "h"))
    again = HeavyNgrams.load(spark, str(tmp_path / "h"))
    assert again.excluded_mean == heavy.excluded_mean and again.entries.count() == heavy.size_entries()


def test_planner_arithmetic():
    assert planner.place(1_000_000, 10_000) == planner.Placement("defer", 0.01)
    assert planner.place(1_000_000, 10_000_000) == planner.Placement("push", 10.0)
    a, b = planner.Predicate("a", F.lit(True), 0.9, 1.0), planner.Predicate("b", F.lit(True), 0.1, 2.0)
    assert [p.name for p in planner.order([a, b])] == ["b", "a"]
    assert planner.expected_cost([b, a], 100) < planner.expected_cost([a, b], 1000)


def test_deferred_predicate_stays_above_the_scan(spark, sf):
    plans = {}
    for where in ("push", "defer"):
        df = Q._query1(spark, sf, where)
        plans[where] = df._jdf.queryExecution().optimizedPlan().toString()
    def on_join(plan):
        return any("Join Inner" in line and "er" in line and "CASE" in line for line in plan.splitlines())
    assert on_join(plans["defer"]) and not on_join(plans["push"])


def test_registered_experiments_take_whole_curves(spark, sf):
    import inspect

    default = lambda f, name: inspect.signature(f).parameters[name].default
    assert default(X.dictionary_errors, "budgets") == X.BUDGETS == default(X.missing_estimators, "budgets")
    assert default(X.bloom_variants, "budgets") == (*X.BUDGETS, 5_000_000)
    assert default(X.regex_errors, "shares")[0] == 1 / 14 and default(X.regex_errors, "shares")[-1] == 1 / 2
    got = X.missing_estimators(spark, sf, budgets=(20_000,)).collect()
    assert {r.workload for r in got} == {"dictionaries", "grams"} and len(got) == 2 * len(X.MISSING)


def test_batches_equal_single_estimates(spark, sf):
    """All filters and all budgets in one pass give what one synopsis at a time gives."""
    from matchcast.synopsis import bitplanes as B
    from matchcast.synopsis.heavy import MISSING, est_budgets

    grams = X.spaced(spark, sf).where("n < 3 and cnt > 1")
    hist = G.Histogram.of(grams)
    entries = workloads.dictionaries(grams, 6, 40).unionByName(spark.createDataFrame([("long", "a b c d e"), ("long", "the of")], "dict_id string, entry string"))
    batch = B.plans(hist, 20_000)
    got = {(r.dict_id, batch[r.plan].name): r.est for r in B.estimate_many(grams, entries, batch).collect()}
    for v in B.VARIANTS:
        for r in B.variant_estimate(grams, entries, 20_000, v, hist).collect():
            assert got[r.dict_id, v] == pytest.approx(r.est, rel=1e-9, abs=1e-6)
    short = entries.where("dict_id <> 'long'")
    many = {(r.dict_id, r.budget, r.synopsis): r.est for r in est_budgets(grams, short, [2_000, 20_000]).collect()}
    for b in (2_000, 20_000):
        heavy = HeavyNgrams.build(grams, budget_bytes=b)
        for m in MISSING:
            for r in heavy.est_dictionary(short, m).collect():
                assert many[r.dict_id, b, m] == pytest.approx(r.est, rel=1e-9)


def test_literals():
    from matchcast.regexir.parse import literal

    assert [literal(p) for p in (r"token = \"[0-9a-f]{40}\"", r"\w+tion", r"(MIT|Apache) License", r"License(, Version)?", r"[0-9:.]+", r".+@.+", r"a.b", "(?!x)y")] == ['token = "', "tion", " License", "License", "", "@", "a", ""]


def test_a_batch_of_a_stream_counts_its_own_grams_only(spark, tmp_path):
    from matchcast.operators.grams import gram_counts
    from matchcast.streaming.grams import GramTable

    docs = [spark.createDataFrame([(1, "a b a")], "doc_id long, text string"), spark.createDataFrame([(2, "a c")], "doc_id long, text string")]
    table = GramTable(spark, str(tmp_path))
    assert table.current(-1) is None
    for k, batch in enumerate([*docs, docs[1]]):
        table.merge(batch, min(k, 1))  # the second one runs twice, as after a failure
    own = spark.read.parquet(table.path(1))
    assert sorted(map(tuple, own.collect())) == sorted(map(tuple, gram_counts(docs[1]).collect()))
    assert sorted(map(tuple, table.current(1).collect())) == sorted(map(tuple, gram_counts(docs[0].unionByName(docs[1])).collect()))


def test_regex_curves_take_one_pass(spark, sf, monkeypatch):
    """Texts are searched once and no synopsis is built for each budget; the errors are those of one synopsis at a time."""
    from matchcast import metrics
    from matchcast.operators import truth
    from matchcast.synopsis.shapes import RollUps, ShapeSummary

    calls = []
    for owner, name in ((truth, "regex_counts"), (truth, "regex_sums"), (RollUps, "search"), (RollUps, "cut")):
        whole = getattr(owner, name)
        note = lambda *a, whole=whole, name=name, **k: calls.append(name) or whole(*a, **k)
        monkeypatch.setattr(owner, name, note)
    shares = (1 / 14, 1 / 2)
    got = {(r.synopsis, r.budget): r for r in X.regex_errors(spark, sf, shares).collect()}
    assert sorted(calls) == ["regex_counts", "regex_sums", "regex_sums", "search"]
    monkeypatch.undo()

    work, grams, docs = workloads.regex_workload("G1 G2 G3"), X.surface(spark, sf), Q.docs(spark, sf)
    actual, u = X._bounded_truth(spark, sf, work), grams.count()
    for b in (int(u * s) for s in shares):
        made = {"shapes": estimate_regexes(ShapeSummary.build(grams, b), spark, work), "heavy": estimate_regexes(HeavyNgrams.build(grams, budget_entries=b), spark, work)}
        made["sample_2"] = DocSample.build(docs, 3 * b, 2).est_regexes(work)
        for name, est in made.items():
            want = metrics.average_error(metrics.error_rate(est, actual, "regex_id")).first().asDict()
            assert {k: got[name, b][k] for k in want} == pytest.approx(want, rel=1e-9), (name, b)


def test_cuts_without_moving_rows(spark):
    from matchcast.operators.prefix import first_in_order, heaviest, heaviest_of, prefix_levels

    words = ["".join(x) for x in itertools.product("aé\U0001f600.", repeat=4)] + ["a" * k for k in range(1, 40)] + ["", "b"]
    grams = spark.createDataFrame([(w, 3 if len(w) % 5 == 0 else 1, len(w) % 3) for w in dict.fromkeys(words)], "gram string, cnt int, w int")
    budgets = [0, 1, 9, 60, 61, 62, 150, 290, 10_000]
    want = [sorted(r.gram for r in heaviest(grams, b, F.lit(1)).collect()) for b in budgets]
    for few in (1, 20, 50_000):
        assert [sorted(r.gram for r in grams.where(c).collect()) for c in heaviest_of(grams, budgets, few=few)] == want
    levels = prefix_levels(grams, ["gram"], F.col("w"), budgets).collect()
    for k, b in enumerate(budgets[1:], 1):
        assert sorted(r.gram for r in levels if r.level is not None and r.level <= k) == sorted(r.gram for r in first_in_order(grams, ["gram"], F.col("w"), b).collect())
