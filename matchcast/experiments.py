"""The experiments: each returns a small table of errors by synopsis and budget."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics, workloads
from .estimate import GramCounts, bound, estimate_regexes, piece_table
from .functions.bloom import rate_best
from .operators import grams as G
from .operators import truth
from .operators.extract import dictionary_keys
from .operators.prefix import heaviest_of
from .regexir import grade
from .sources import store, tables
from .synopsis import allocate, bitplanes
from .synopsis.heavy import MISSING, HeavyNgrams, SampledNgrams, bag_of_words, est_budgets, residual_ngrams
from .synopsis.sample import DocSample
from .synopsis.shapes import ShapeSummary


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _report(spark: SparkSession, frames) -> DataFrame:
    """Summaries of a row or few, each run as a job of its own: one plan over all of them would only grow the planner's work."""
    rows, schema = [], None
    for frame in frames:
        rows += frame.collect()
        schema = schema or frame.schema
    return spark.createDataFrame(rows, schema)


def spaced(spark: SparkSession, sf_dir: str) -> DataFrame:
    return G.gram_table(spark, sf_dir, tables.corpus(spark, sf_dir))


def surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    return G.gram_table(spark, sf_dir, tables.corpus(spark, sf_dir), key="surface")


def dictionary_workload(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The 137 dictionaries and their exact answers, made once a session."""
    grams = spaced(spark, sf_dir)
    entries = store.once(spark, ("w2", sf_dir), lambda: dictionary_keys(workloads.dictionaries(grams)))  # at most 1.1 million rows at any corpus size
    actual = store.once(spark, ("w2 truth", sf_dir), lambda: truth.dict_truth(grams, entries, tables.corpus(spark, sf_dir)))
    return entries, actual


def _scored(estimate: DataFrame, actual: DataFrame, key: str = "dict_id", **tags) -> DataFrame:
    errors = metrics.error_rate(estimate, actual, key)
    return metrics.average_error(errors.withColumns({k: F.lit(v) for k, v in tags.items()}), *tags)


#: Budgets in bytes of the published curves, and shares of all grams as entries.
BUDGETS = (10_000, 20_000, 50_000, 100_000, 200_000, 500_000, 1_000_000)
SHARES = tuple(k / 14 for k in range(1, 8))


def _errors(spark: SparkSession, estimates: DataFrame, actual: DataFrame, *tags: str, key: str = "dict_id") -> DataFrame:
    """Average errors by tag, in one job. Every operator counts under every tag, with an estimate of 0 where it has none."""
    every = actual.crossJoin(F.broadcast(estimates.select(*tags).distinct()))
    met = every.join(estimates, [key, *tags], "left").withColumn("est", F.coalesce("est", F.lit(0.0)))
    error = F.when(F.col("actual") > 0, F.abs(F.col("est") - F.col("actual")) / F.col("actual"))
    return metrics.average_error(met.withColumn("error", error), *tags)


def _plane_estimates(grams: DataFrame, entries: DataFrame, hist: G.Histogram, budgets, variants) -> DataFrame:
    """``dict_id, synopsis, budget, est`` of Bloom variants over budgets, from one build of all of them."""
    spark = grams.sparkSession
    batch = [(b, p) for b in budgets for p in bitplanes.plans(hist, b, variants)]
    names = spark.createDataFrame([(k, p.name, int(b)) for k, (b, p) in enumerate(batch)], "plan int, synopsis string, budget long")
    return bitplanes.estimate_many(grams, entries, [p for _, p in batch]).join(F.broadcast(names), "plan").select("dict_id", "synopsis", "budget", "est")


def dictionary_errors(spark: SparkSession, sf_dir: str, budgets=BUDGETS) -> DataFrame:
    """Heavy n-grams, bit planes and trimmed bit planes over budgets."""
    grams, hist = spaced(spark, sf_dir), G.Histogram.of(spaced(spark, sf_dir))
    entries, actual = dictionary_workload(spark, sf_dir)
    heavy = est_budgets(grams, entries, list(budgets), ("left_backoff",)).select("dict_id", F.lit("heavy").alias("synopsis"), "budget", "est")
    return _errors(spark, store.cut(heavy.unionByName(_plane_estimates(grams, entries, hist, budgets, ("full", "trimmed")))), actual, "synopsis", "budget")


def mass_errors(spark: SparkSession, sf_dir: str, budgets=BUDGETS) -> DataFrame:
    """The same with dictionaries whose entries are drawn by their number of occurrences instead of evenly among distinct grams."""
    grams, hist = spaced(spark, sf_dir), G.Histogram.of(spaced(spark, sf_dir))
    entries = store.once(spark, ("w2 mass", sf_dir), lambda: dictionary_keys(workloads.dictionaries(grams, by_mass=True)))
    actual = store.once(spark, ("w2 mass truth", sf_dir), lambda: truth.dict_truth(grams, entries, tables.corpus(spark, sf_dir)))
    heavy = est_budgets(grams, entries, list(budgets), ("left_backoff",)).select("dict_id", F.lit("heavy").alias("synopsis"), "budget", "est")
    return _errors(spark, store.cut(heavy.unionByName(_plane_estimates(grams, entries, hist, budgets, ("full", "trimmed")))), actual, "synopsis", "budget")


def bloom_variants(spark: SparkSession, sf_dir: str, budgets=(*BUDGETS, 5_000_000)) -> DataFrame:
    """The six Bloom variants over budgets."""
    grams, hist = spaced(spark, sf_dir), G.Histogram.of(spaced(spark, sf_dir))
    entries, actual = dictionary_workload(spark, sf_dir)
    return _errors(spark, store.cut(_plane_estimates(grams, entries, hist, budgets, bitplanes.VARIANTS)), actual, "synopsis", "budget")


def missing_estimators(spark: SparkSession, sf_dir: str, budgets=BUDGETS) -> DataFrame:
    """The four answers for grams that are not stored, on the dictionaries and on single grams."""
    grams = spaced(spark, sf_dir)
    single = store.cut(workloads.ranked_grams(grams, 100).select(F.format_string("g%03d", "r").alias("dict_id"), F.col("gram").alias("entry"), "gram"))
    entries, actual = dictionary_workload(spark, sf_dir)
    both = entries.select("dict_id", "entry", "gram").unionByName(single)
    truths = actual.withColumn("workload", F.lit("dictionaries")).unionByName(truth.dict_truth(grams, single).withColumn("workload", F.lit("grams")))
    est = store.cut(est_budgets(grams, both, list(budgets), MISSING))
    error = F.when(F.col("actual") > 0, F.abs(F.col("est") - F.col("actual")) / F.col("actual"))
    return metrics.average_error(truths.join(est, "dict_id").withColumn("error", error), "workload", "synopsis", "budget")


def _bounded_truth(spark: SparkSession, sf_dir: str, work: list[tuple[str, str]]) -> DataFrame:
    """Exact counts: of grams for regexes that a gram can hold, of characters for longer ones."""
    docs = tables.corpus(spark, sf_dir)
    short = [(r, p) for r, p in work if grade(p) in ("G1", "G2")]
    long = [(r, p) for r, p in work if grade(p) in ("G3", "G4")]
    parts = []
    if short:
        parts.append(truth.regex_bounded(surface(spark, sf_dir), short))
    if long:
        parts.append(truth.regex_chars(docs, long).select("regex_id", F.col("total").alias("actual")))
    return _union(parts)


def decomposition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Error by grade with exact piece counts."""
    work = workloads.regex_workload()
    estimate = estimate_regexes(GramCounts(surface(spark, sf_dir)), spark, work)
    names = spark.createDataFrame([(r, grade(p)) for r, p in work], "regex_id string, grade string")
    errors = metrics.error_rate(estimate, _bounded_truth(spark, sf_dir, work), "regex_id").join(F.broadcast(names), "regex_id")
    return metrics.average_error(errors, "grade")


def regex_errors(spark: SparkSession, sf_dir: str, shares=SHARES) -> DataFrame:
    """Shapes, heavy n-grams and two document samples over entry budgets, on the regexes of grades G1 to G3.

    The budgets of a synopsis hold one another, so its curve takes one pass: over the texts for both samples, over the grams for the
    heavy ones and the truth, over the entries of all summaries for shapes.
    """
    work = workloads.regex_workload("G1 G2 G3")
    grams, pieces = surface(spark, sf_dir), piece_table(work)
    counted = DocSample.count_matches(tables.corpus(spark, sf_dir), work)
    u = grams.count()
    budgets = sorted(int(u * share) for share in shares)
    parts, short = [(str(i), p[3]) for i, p in enumerate(pieces)], [(r, p) for r, p in work if grade(p) in ("G1", "G2")]
    held = {f"b{k}": F.when(inside, F.col("cnt")) for k, inside in enumerate(heaviest_of(grams, budgets))}
    whole = {r.regex_id: r for r in truth.regex_sums(grams, short + parts, actual=F.col("cnt"), **held).collect()}
    total = counted.agg(*[F.coalesce(F.sum(f"k{k}").cast("long"), F.lit(0)).alias(r) for k, (r, _) in enumerate(work)]).first()
    actual = spark.createDataFrame([(r, whole[r].actual if r in dict(short) else total[r]) for r, _ in work], "regex_id string, actual long")
    merged = {r.regex_id: r for r in ShapeSummary.estimate_many(grams, budgets, parts).collect()}
    tags = f"synopsis string, place int, budget {'int' if u < 1 << 31 else 'long'}"
    answers = [(i, name, k, b, float(found[i][f"b{k}"])) for name, found in (("shapes", merged), ("heavy", whole)) for i, _ in parts for k, b in enumerate(budgets)]
    est = bound(spark, spark.createDataFrame(answers, f"regex_id string, {tags}, est double"), pieces, "synopsis", "place", "budget")
    drawn = [(f"sample_{seed}", k, b, r, e) for seed in (1, 2) for k, (b, rows) in enumerate(zip(budgets, DocSample.estimate_many(counted, [3 * b for b in budgets], work, seed))) for r, e in rows]
    est = est.unionByName(spark.createDataFrame(drawn, f"{tags}, regex_id string, est double"))
    return _errors(spark, store.cut(est), actual, "synopsis", "place", "budget", key="regex_id").drop("place")


def synthetic_errors(spark: SparkSession, sf_dir: str, share: float = 1 / 14) -> DataFrame:
    """Literal grams and shapes as regexes, at the smallest budget."""
    grams = surface(spark, sf_dir)
    b = int(grams.count() * share)
    out = []
    synopses = (("shapes", ShapeSummary.build(grams, b)), ("heavy", HeavyNgrams.build(grams, budget_entries=b)))
    for name, work in (("grams", workloads.synthetic_grams(grams)), ("shape_regexes", workloads.synthetic_shapes(grams))):
        actual = store.cut(truth.regex_bounded(grams, work))
        out += [_scored(syn.est_regexes(work), actual, "regex_id", workload=name, synopsis=s, budget=b) for s, syn in synopses]
    return _report(spark, out)


def bit_errors(spark: SparkSession, sf_dir: str, budget: int = 100_000) -> DataFrame:
    """Modelled mean and variance of the error of absent probes, plane by plane, beside what probes of absent grams show."""
    grams = spaced(spark, sf_dir)
    planes = bitplanes.BitPlanes.build(grams, budget)
    absent = grams.select(F.concat("gram", F.lit(workloads.ABSENT)).alias("gram"))
    seen = planes.hits(absent).groupBy("plane").agg(F.avg(F.col("hit").cast("double")).alias("p_seen"), F.count("*").alias("probes"))
    model = planes.report().join(seen, "plane")
    w = F.pow(F.lit(2.0), F.col("plane"))
    return model.select("plane", "probes", "p_fill", "p_formula", "p_seen", (w * F.col("p_fill")).alias("mean_error"), (w * w * F.col("p_fill") * (1 - F.col("p_fill"))).alias("variance"), (w * F.col("p_seen")).alias("mean_seen"))


def ngram_variants(spark: SparkSession, sf_dir: str, entries_budget: int = 5000) -> DataFrame:
    """Bag of words, sampled and residual n-grams beside heavy n-grams."""
    grams = spaced(spark, sf_dir)
    entries, actual = dictionary_workload(spark, sf_dir)
    made = {"heavy": HeavyNgrams.build(grams, budget_entries=entries_budget), "bag_of_words": bag_of_words(grams, budget_entries=entries_budget), "sampled": SampledNgrams.build(grams, entries_budget), "residual": residual_ngrams(grams, entries_budget)}
    return _report(spark, [_scored(s.est_dictionary(entries), actual, synopsis=name, budget=entries_budget) for name, s in made.items()])


def sensitivity(spark: SparkSession, sf_dir: str, budget: int = 50_000) -> DataFrame:
    """How the trimming bound, the allocation objective and the false-positive correction move the error."""
    grams, hist = spaced(spark, sf_dir), G.Histogram.of(spaced(spark, sf_dir))
    entries, actual = dictionary_workload(spark, sf_dir)
    out = [_scored(bitplanes.trimmed(grams, budget, c, hist=hist).est_dictionary(entries), actual, parameter="c", value=str(c)) for c in (0.25, 0.5, 0.75, 0.9)]
    for objective in ("corrected", "printed", "bernoulli"):
        out.append(_scored(bitplanes.BitPlanes.build(grams, budget, objective=objective, hist=hist).est_dictionary(entries), actual, parameter="objective", value=objective))
    full = bitplanes.BitPlanes.build(grams, budget, hist=hist)
    for correction in ("none", "misses", "scaled_hits"):
        out.append(_scored(full.est_dictionary(entries, correction), actual, parameter="correction", value=correction))
    return _report(spark, out)


def shape_weight(spark: SparkSession, sf_dir: str, weights=(0.0, 0.0001, 0.001, 0.01, 0.1)) -> DataFrame:
    """How d moves the size and the error of shapes when no budget stops the merging."""
    work = workloads.regex_workload("G1 G2")
    grams = surface(spark, sf_dir)
    actual = store.cut(truth.regex_bounded(grams, work))
    out = []
    for d in weights:
        syn = ShapeSummary.build(grams, None, d=d, on_over_budget="keep")
        out.append(_scored(syn.est_regexes(work), actual, "regex_id", d=d, entries=syn.size_entries()))
    return _report(spark, out)


def trim_trace(spark: SparkSession, sf_dir: str, budget: int = 50_000, c: float = 0.5) -> DataFrame:
    """``kept, threshold, lost_mass, false_mass`` of every step of the trimming search."""
    hist = G.Histogram.of(spaced(spark, sf_dir))
    steps: list[allocate.Trim] = []
    allocate.choose_k(hist, budget * 8, c, trace=steps)
    return spark.createDataFrame([(k, t.kept, t.threshold, float(t.lost_mass), float(t.false_mass)) for k, t in enumerate(steps)], "step int, kept long, threshold long, lost_mass double, false_mass double")


def allocation_table(spark: SparkSession, sf_dir: str, budget: int = 50_000) -> DataFrame:
    """``objective, plane, n_in, bits, p``: how each objective divides the space."""
    n = G.Histogram.of(spaced(spark, sf_dir)).by_plane()
    rows = []
    for objective in ("even", "corrected", "printed", "bernoulli"):
        m = allocate.even(n, budget * 8) if objective == "even" else allocate.climb(n, budget * 8, objective)
        rows += [(objective, i, k, b, float(rate_best(b, k)) if b else 1.0) for i, (k, b) in enumerate(zip(n, m))]
    return spark.createDataFrame(rows, "objective string, plane int, n_in long, bits long, p double")
