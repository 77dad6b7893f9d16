"""Order of predicates, place of a predicate below or above a join, and which of two adjacent extractors runs first."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import text as X
from ..sources import store


@dataclass(frozen=True)
class Predicate:
    """A test, the share of rows that it is expected to keep, and its cost for one row."""

    name: str
    test: Column
    selectivity: float
    cost: float = 1.0

    @property
    def rank(self) -> float:
        return (1 - min(1.0, self.selectivity)) / self.cost


def order(predicates: list[Predicate]) -> list[Predicate]:
    """Most rows dropped for each unit of cost first; ties by name."""
    return sorted(predicates, key=lambda p: (-p.rank, p.name))


def estimated(sample: DataFrame, tests: dict[str, tuple[Column, float]]) -> list[Predicate]:
    """Predicates whose selectivities are measured on a sample of the rows, all in one job; one half where the sample is empty."""
    seen = sample.agg(F.count("*").alias("n"), *[F.count_if(test).alias(f"k{k}") for k, (test, _) in enumerate(tests.values())]).first()
    return [Predicate(name, test, seen[f"k{k}"] / seen.n if seen.n else 0.5, cost) for k, (name, (test, cost)) in enumerate(tests.items())]


def apply_ordered(df: DataFrame, predicates: list[Predicate]) -> DataFrame:
    """One conjunction in that order; generated code evaluates it from the left and stops early."""
    out = F.lit(True)
    for p in order(predicates):
        out = out & p.test
    return df.where(out)


def expected_cost(predicates: list[Predicate], rows: float) -> float:
    """Cost of a conjunction evaluated in the given order."""
    total = 0.0
    for p in predicates:
        total += rows * p.cost
        rows *= p.selectivity
    return total


@dataclass(frozen=True)
class Placement:
    where: str
    #: Evaluations above the join for each evaluation below it.
    ratio: float


def place(base_rows: float, join_rows: float) -> Placement:
    """Below the join the predicate runs on the base rows, above it on the join's rows."""
    ratio = join_rows / base_rows if base_rows else float("inf")
    return Placement("push" if ratio > 1 else "defer", ratio)


def join_with(left: DataFrame, right: DataFrame, on: Column, right_key: Column, left_key: Column, test: Column, where: str) -> DataFrame:
    """Inner join with a predicate on the right side, evaluated below or above it.

    Catalyst pushes every one-sided predicate down. To defer it, the test is made to
    depend on both sides, which leaves it in the join's condition, after the key equality.
    """
    if where == "push":
        return left.join(right.where(test), on)
    return left.join(right, on & F.when(left_key.isNotNull() & right_key.isNotNull(), test).otherwise(F.lit(False)))


#: Entries up to which a dictionary is tested inside the rows, as a set in the plan.
INLINE_ENTRIES = 1000


def follow(docs: DataFrame, entries: DataFrame, pattern: str, dict_rows: float, regex_rows: float) -> DataFrame:
    """Dictionary match directly followed by a token that matches ``pattern``: ``doc_id, tok_start, l_surface, r_surface``.

    The extractor with fewer expected spans runs first; the other is only tested beside its spans. A dictionary
    of up to ``INLINE_ENTRIES`` entries is tested inside the rows: one scan, no shuffle. A larger one is joined.
    """
    from ..operators.extract import dictionary_keys, order_of

    whole = f"^(?:{pattern})$"
    keys = dictionary_keys(entries).select("gram").distinct()
    few = [r.gram for r in keys.limit(INLINE_ENTRIES + 1).collect()]
    tokens = docs.select("doc_id", X.tokenize("text").alias("t"))

    def placed(n):
        return F.transform(X.ngram_array(F.col("t"), n), lambda g, i: F.struct(i.alias("at"), g.alias("l"), F.get("t", i + n).alias("r")))

    def both(words):
        known, ahead = (lambda s: s["l"].isin(words)), (lambda s: s["r"].rlike(whole))
        first, second = (known, ahead) if dict_rows <= regex_rows else (ahead, known)
        return lambda s: F.coalesce(first(s) & second(s), F.lit(False))

    if len(few) <= INLINE_ENTRIES:
        lists = []
        for n in sorted({g.count(" ") + 1 for g in few}):
            lists.append(F.filter(placed(n), both([g for g in few if g.count(" ") + 1 == n])))
        if not lists:
            lists = [F.array().cast("array<struct<at:int,l:string,r:string>>")]
        hits = tokens.select("doc_id", F.explode(F.concat(*lists)).alias("s"))
        return hits.select("doc_id", F.col("s.at").alias("tok_start"), F.col("s.l").alias("l_surface"), F.col("s.r").alias("r_surface"))
    orders = [r.n for r in keys.select(order_of("gram").alias("n")).distinct().orderBy("n").collect()]
    spots = [F.filter(placed(n), lambda s: s["r"].rlike(whole)) if regex_rows < dict_rows else placed(n) for n in orders]
    near = tokens.select("doc_id", F.explode(F.concat(*spots)).alias("s")).select("doc_id", F.col("s.at").alias("tok_start"), F.col("s.l").alias("gram"), F.col("s.r").alias("r_surface"))
    met = near.join(store.if_small(keys), "gram").where(F.col("r_surface").rlike(whole))
    return met.select("doc_id", "tok_start", F.col("gram").alias("l_surface"), "r_surface")
