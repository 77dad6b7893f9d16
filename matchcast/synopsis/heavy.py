"""Heavy n-grams kept verbatim, with four ways to answer for the rest."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import text as X
from ..operators.extract import dictionary_keys
from ..operators.prefix import heaviest
from ..sources import store

#: One separator byte and a four-byte count besides the text.
ENTRY_OVERHEAD = 5
MISSING = ("zero", "add_one", "excluded_mean", "left_backoff")


def entry_bytes(gram: Column) -> Column:
    return F.octet_length(gram) + ENTRY_OVERHEAD


@dataclass
class HeavyNgrams:
    """``entries``: ``n, gram, cnt``. The rest are scalars of the header."""

    entries: DataFrame
    mass: int
    distinct: int
    excluded_mass: int
    excluded_distinct: int
    mass_by_order: dict[int, int]

    @classmethod
    def build(cls, grams: DataFrame, *, budget_bytes: int | None = None, budget_entries: int | None = None, n_max: int = 3) -> "HeavyNgrams":
        """The longest prefix in order of count, ties by text, that fits. The cut is read from the histogram of counts."""
        grams = grams.where(F.col("n") <= n_max)
        budget, weight = (budget_entries, F.lit(1)) if budget_entries is not None else (budget_bytes, entry_bytes(F.col("gram")))
        top = store.cut(heaviest(grams, budget, weight).select("n", "gram", "cnt"))
        orders = grams.groupBy("n").agg(F.sum("cnt").alias("mass"), F.count("*").alias("distinct")).collect()
        kept = top.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("mass"), F.count("*").alias("distinct")).first()
        mass, distinct = sum(r.mass for r in orders), sum(r["distinct"] for r in orders)
        return cls(top, mass, distinct, mass - kept.mass, distinct - kept["distinct"], {r.n: r.mass for r in orders})

    @property
    def excluded_mean(self) -> float:
        return self.excluded_mass / self.excluded_distinct if self.excluded_distinct else 0.0

    def size_bytes(self) -> int:
        return self.entries.agg(F.coalesce(F.sum(entry_bytes(F.col("gram"))), F.lit(0))).first()[0]

    def size_entries(self) -> int:
        return self.distinct - self.excluded_distinct

    def est_ngrams(self, keys: DataFrame, missing: str = "left_backoff", mass: str = "all") -> DataFrame:
        """``keys`` (with a column ``gram``) and ``est``. The synopsis is broadcast while it has few entries."""
        stored = store.if_small(self.entries.select(F.col("gram").alias("s_gram"), "cnt"), self.size_entries())
        hit = keys.join(stored, F.col("gram") == F.col("s_gram"), "left").drop("s_gram")
        if missing == "zero":
            return hit.withColumn("est", F.coalesce(F.col("cnt"), F.lit(0)).cast("double")).drop("cnt")
        if missing == "add_one":
            return hit.withColumn("est", F.coalesce(F.col("cnt") + 1, F.lit(1)).cast("double")).drop("cnt")
        if missing == "excluded_mean":
            return hit.withColumn("est", F.coalesce(F.col("cnt").cast("double"), F.lit(self.excluded_mean))).drop("cnt")
        if missing != "left_backoff":
            raise ValueError(missing)
        return self._left_backoff(hit, mass)

    def _left_backoff(self, hit: DataFrame, mass: str) -> DataFrame:
        """Longest stored proper prefix times the remainder, over the total mass."""
        tokens = F.split("gram", " ")
        lost = hit.where("cnt is null").select("gram").distinct().where(F.size(tokens) > 1)
        split = lost.select("gram", F.size(tokens).alias("len"), F.explode(F.sequence(F.lit(1), F.size(tokens) - 1)).alias("j"), tokens.alias("t"))
        parts = split.select("gram", "len", "j", F.array_join(F.slice("t", 1, F.col("j")), " ").alias("head"), F.array_join(F.slice("t", F.col("j") + 1, F.col("len")), " ").alias("tail"))
        stored = self.entries.select(F.col("gram").alias("s_gram"), F.col("cnt").alias("s_cnt"))
        found = parts.join(store.if_small(stored, self.size_entries()), F.col("head") == F.col("s_gram")).drop("s_gram")
        longest = found.groupBy("gram").agg(F.max_by(F.struct("tail", "s_cnt", "len"), "j").alias("p"))
        tail = stored.select(F.col("s_gram").alias("tail"), F.col("s_cnt").alias("tail_cnt"))
        guess = longest.select("gram", "p.tail", "p.s_cnt", "p.len").join(store.if_small(tail, self.size_entries()), "tail", "left")
        total = F.lit(float(self.mass))
        if mass == "per_order":
            total = F.lit(0.0)
            for n, m in self.mass_by_order.items():
                total = F.when(F.col("len") == n, F.lit(float(m))).otherwise(total)
        backed = guess.select(F.col("gram").alias("b_gram"), (F.col("s_cnt") * F.coalesce(F.col("tail_cnt").cast("double"), F.lit(self.excluded_mean)) / total).alias("backed"))
        joined = hit.join(backed, F.col("gram") == F.col("b_gram"), "left")
        return joined.withColumn("est", F.coalesce(F.col("cnt").cast("double"), F.col("backed"), F.lit(self.excluded_mean))).drop("cnt", "b_gram", "backed")

    def est_dictionary(self, entries: DataFrame, missing: str = "left_backoff", mass: str = "all") -> DataFrame:
        """``dict_id, est``: the sum over distinct entries; all dictionaries of a workload in one job."""
        keys = dictionary_keys(entries).select("dict_id", "gram")
        return self.est_ngrams(keys, missing, mass).groupBy("dict_id").agg(F.sum("est").alias("est"))

    def est_regexes(self, patterns: list[tuple[str, str]]) -> DataFrame:
        """``regex_id, est``: counts of stored grams that match whole."""
        from ..operators.truth import regex_bounded

        return regex_bounded(self.entries, patterns).select("regex_id", F.col("actual").cast("double").alias("est"))

    def save(self, path: str) -> None:
        header = {"kind": "heavy", "mass": self.mass, "distinct": self.distinct, "excluded_mass": self.excluded_mass, "excluded_distinct": self.excluded_distinct, "mass_by_order": {str(k): v for k, v in self.mass_by_order.items()}}
        store.save(path, header, entries=self.entries)

    @classmethod
    def load(cls, spark, path: str) -> "HeavyNgrams":
        h, frames = store.load_saved(spark, path)
        return cls(frames["entries"], h["mass"], h["distinct"], h["excluded_mass"], h["excluded_distinct"], {int(k): v for k, v in h["mass_by_order"].items()})


def est_budgets(grams: DataFrame, entries: DataFrame, budgets: list[int], methods=MISSING) -> DataFrame:
    """``dict_id, budget, synopsis, est``: all byte budgets and answers for missing grams in one job.

    The largest synopsis holds the others: a gram is in that of a budget if the bytes up to it, in order, are no more.
    """
    rows = store.cut(heaviest(grams, max(budgets), entry_bytes(F.col("gram"))).select("gram", "cnt"))
    running = Window.orderBy(F.desc("cnt"), "gram").rowsBetween(Window.unboundedPreceding, 0)  # over the rows of one byte budget
    stored = store.cut(rows.withColumn("used", F.sum(entry_bytes(F.col("gram"))).over(running)))
    total = grams.agg(F.sum("cnt").alias("m"), F.count("*").alias("d")).first()
    inside = stored.agg(*[x for b in budgets for x in (F.sum(F.when(F.col("used") <= b, F.col("cnt")).otherwise(0)).alias(f"m{b}"), F.count_if(F.col("used") <= b).alias(f"d{b}"))]).first()
    mean = {b: (total.m - (inside[f"m{b}"] or 0)) / max(1, total.d - inside[f"d{b}"]) for b in budgets}
    keys = dictionary_keys(entries).select("dict_id", "gram")
    named = store.if_small(stored.select(F.col("gram").alias("key"), F.struct("cnt", "used").alias("hit")))

    def find(frame: DataFrame, column: str, out: str) -> DataFrame:
        return frame.join(named, F.col(column) == F.col("key"), "left").drop("key").withColumnRenamed("hit", out)

    tokens, size = F.split("gram", " "), F.size(F.split("gram", " "))
    own = find(keys.select("gram").distinct(), "gram", "own")
    cuts = own.select("gram", "own", F.explode_outer(F.when(size > 1, F.sequence(F.lit(1), size - 1))).alias("j"))
    cuts = cuts.select("gram", "own", "j", F.array_join(F.slice(tokens, F.lit(1), F.coalesce("j", F.lit(1))), " ").alias("head"), F.when(F.col("j").isNotNull(), F.array_join(F.slice(tokens, F.coalesce("j", F.lit(1)) + 1, size), " ")).alias("tail"))
    cuts = find(find(cuts, "head", "h"), "tail", "t")
    parts = cuts.groupBy("gram").agg(F.first("own").alias("own"), F.sort_array(F.collect_list(F.when(F.col("j").isNotNull(), F.struct((-F.col("j")).alias("last"), "h", "t")))).alias("parts"))
    values = []

    def fits(b):  # a lambda of one argument: a second one would be taken for the index
        return lambda p: F.coalesce(p["h"]["used"] <= b, F.lit(False))

    for b in budgets:
        cnt = F.when(F.col("own.used") <= b, F.col("own.cnt"))
        longest = F.get(F.filter("parts", fits(b)), F.lit(0))
        backed = longest["h"]["cnt"] * F.coalesce(F.when(longest["t"]["used"] <= b, longest["t"]["cnt"].cast("double")), F.lit(mean[b])) / F.lit(float(total.m))
        of = {"zero": F.coalesce(cnt, F.lit(0)).cast("double"), "add_one": F.coalesce(cnt + 1, F.lit(1)).cast("double"), "excluded_mean": F.coalesce(cnt.cast("double"), F.lit(mean[b])), "left_backoff": F.coalesce(cnt.cast("double"), backed, F.lit(mean[b]))}
        values += [F.struct(F.lit(b).cast("long").alias("budget"), F.lit(m).alias("synopsis"), of[m].alias("est")) for m in methods]
    each = keys.join(parts.select("gram", F.array(*values).alias("v")), "gram").select("dict_id", F.explode("v").alias("v"))
    return each.groupBy("dict_id", "v.budget", "v.synopsis").agg(F.sum("v.est").alias("est"))


def bag_of_words(grams: DataFrame, **budget) -> HeavyNgrams:
    """Heavy single words only."""
    return HeavyNgrams.build(grams, n_max=1, **budget)


@dataclass
class SampledNgrams:
    """Heavy grams with a share of the budget, light ones by Poisson sampling with probability min(1, count / tau).

    A sampled gram stands for max(count, tau) occurrences (Horvitz-Thompson), so
    sums over many entries are unbiased, although most light grams are absent.
    """

    heavy: HeavyNgrams
    light: DataFrame
    tau: float

    @classmethod
    def build(cls, grams: DataFrame, budget_entries: int, heavy_share: float = 0.5, seed: int = 1) -> "SampledNgrams":
        heavy = HeavyNgrams.build(grams, budget_entries=int(budget_entries * heavy_share))
        rest = grams.join(store.if_small(heavy.entries.select("gram"), heavy.size_entries()), "gram", "left_anti")
        room = max(1, budget_entries - heavy.size_entries())
        hist = sorted(((r.cnt, r.k) for r in rest.groupBy("cnt").agg(F.count("*").alias("k")).collect()), reverse=True)
        # the least tau at which the expected number of sampled grams fits
        lo, hi = 0.0, float(max(1, sum(c * k for c, k in hist)))
        for _ in range(60):
            tau = (lo + hi) / 2
            fits = sum(k * min(1.0, c / tau) for c, k in hist) <= room if tau else False
            lo, hi = (lo, tau) if fits else (tau, hi)
        u = F.pmod(F.xxhash64(F.lit(seed), "gram"), F.lit(1 << 30)) / float(1 << 30)
        light = rest.where(u < F.least(F.lit(1.0), F.col("cnt") / F.lit(hi))).select("gram", F.greatest(F.col("cnt").cast("double"), F.lit(hi)).alias("weight"))
        return cls(heavy, store.cut(light), hi)

    def est_dictionary(self, entries: DataFrame) -> DataFrame:
        keys = dictionary_keys(entries).select("dict_id", "gram")
        known = self.heavy.entries.select("gram", F.col("cnt").cast("double").alias("weight")).unionByName(self.light)
        return keys.join(store.if_small(known), "gram", "left").groupBy("dict_id").agg(F.sum(F.coalesce("weight", F.lit(0.0))).alias("est"))


def residual_ngrams(grams: DataFrame, budget_entries: int, words_share: float = 0.5) -> HeavyNgrams:
    """Wavelet-like: single words first, then the longer grams that their parts predict worst.

    The prediction is prefix count times last-word count over the total, as in
    left-backoff, so a gram is stored only where backing off would fail.
    """
    mass = grams.agg(F.sum("cnt")).first()[0] or 1
    words = HeavyNgrams.build(grams, budget_entries=int(budget_entries * words_share), n_max=1).entries
    cut_at = F.length("gram") - F.length(F.substring_index("gram", " ", -1)) - 1
    longer = grams.where("n > 1").select("n", "gram", "cnt", F.substring(F.col("gram"), F.lit(1), cut_at).alias("head"), F.substring_index("gram", " ", -1).alias("last"))
    head = grams.select(F.col("gram").alias("head"), F.col("cnt").alias("head_cnt"))
    last = grams.where("n = 1").select(F.col("gram").alias("last"), F.col("cnt").alias("last_cnt"))
    off = longer.join(head, "head").join(last, "last").withColumn("off", F.abs(F.col("cnt") - F.col("head_cnt") * F.col("last_cnt") / F.lit(float(mass))))
    worst = off.orderBy(F.desc("off"), "gram").limit(budget_entries - int(budget_entries * words_share)).select("n", "gram", "cnt")
    kept = store.cut(words.unionByName(worst))
    totals = grams.groupBy("n").agg(F.sum("cnt").alias("m"), F.count("*").alias("d")).collect()
    have = kept.agg(F.sum("cnt").alias("m"), F.count("*").alias("d")).first()
    return HeavyNgrams(kept, mass, sum(r.d for r in totals), mass - have.m, sum(r.d for r in totals) - have.d, {r.n: r.m for r in totals})
