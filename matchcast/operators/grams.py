"""The gram table, from which every synopsis is built, and its statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text as X
from ..sources import store


def gram_rows(docs: DataFrame, n_max: int = 3, key: str = "spaced", orders: list[int] | None = None) -> DataFrame:
    """``n, gram``: one row an occurrence, of the given orders or of all up to ``n_max``. Narrow: tokens, slices and explode in one stage."""
    if key == "spaced":
        made, cut_out = X.tokenize("text"), X.ngram_array
    elif key == "surface":
        made, cut_out = X.marked_tokens("text"), X.surface_array
    else:
        raise ValueError(key)
    tokens = docs.select(made.alias("t"))
    if orders is not None and len(orders) == 1:
        return tokens.select(F.lit(orders[0]).alias("n"), F.explode(cut_out(F.col("t"), orders[0])).alias("gram"))
    lists = [_tagged(cut_out(F.col("t"), n), n) for n in orders or range(1, n_max + 1)]
    return tokens.select(F.explode(F.flatten(F.array(*lists))).alias("g")).select("g.n", "g.gram")


def _tagged(grams: Column, n: int) -> Column:
    return F.transform(grams, lambda g: F.struct(F.lit(n).alias("n"), g.alias("gram")))


def gram_counts(docs: DataFrame, n_max: int = 3, key: str = "spaced", orders: list[int] | None = None) -> DataFrame:
    """``n, gram, cnt``: partial counts by task, one shuffle on (n, gram)."""
    return gram_rows(docs, n_max, key, orders).groupBy("n", "gram").agg(F.count("*").alias("cnt"))


def heavy_gram_counts(docs: DataFrame, least: int, n_max: int = 3, key: str = "spaced") -> DataFrame:
    """Grams seen at least ``least`` times, for corpora whose rare grams are too many to shuffle as text.

    First pass: counts by 64-bit hash, 16 bytes a row. Second pass: only rows
    whose hash passed are counted by text, so a hash collision cannot change a count.
    """
    rows = gram_rows(docs, n_max, key).withColumn("h", F.xxhash64("n", "gram"))
    passed = rows.groupBy("h").agg(F.count("*").alias("c")).where(F.col("c") >= least).select("h")
    kept = rows.join(passed, "h", "left_semi").groupBy("n", "gram").agg(F.count("*").alias("cnt"))
    return kept.where(F.col("cnt") >= least)


def gram_table(spark: SparkSession, sf_dir: str, docs: DataFrame, n_max: int = 3, key: str = "spaced") -> DataFrame:
    """The gram table of a corpus, counted once a session."""
    return store.once(spark, ("grams", sf_dir, n_max, key), lambda: gram_counts(docs, n_max, key))


def gram_profile(grams: DataFrame) -> DataFrame:
    """``cnt, n_grams, bytes``: how many grams have each count. All that the space searches need."""
    return grams.groupBy("cnt").agg(F.count("*").alias("n_grams"), F.sum(F.octet_length("gram")).cast("long").alias("bytes"))


@dataclass
class Histogram:
    """The profile on the driver: distinct counts only, however large the corpus."""

    counts: list[int]
    n_grams: list[int]

    @classmethod
    def of(cls, grams: DataFrame) -> "Histogram":
        rows = sorted((r.cnt, r.n_grams) for r in gram_profile(grams).collect())
        return cls([c for c, _ in rows], [n for _, n in rows])

    @property
    def distinct(self) -> int:
        return sum(self.n_grams)

    @property
    def mass(self) -> int:
        return sum(c * n for c, n in zip(self.counts, self.n_grams))

    @property
    def planes(self) -> int:
        return max(self.counts, default=0).bit_length()

    def by_plane(self, least: int = 0, extra_threshold: int | None = None) -> list[int]:
        """Grams of count ``least`` and more whose count has bit i set, for each i; plus part of one count class."""
        planes = self.planes
        out = [0] * planes
        for c, n in zip(self.counts, self.n_grams):
            take = n if c >= least else 0
            if extra_threshold and c == least - 1:
                take = extra_threshold
            for i in range(planes):
                if take and c >> i & 1:
                    out[i] += take
        return out
