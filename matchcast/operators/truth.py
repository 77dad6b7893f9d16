"""Exact answers: what the estimates are measured against."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..regexir.parse import literal, parses, widths
from . import extract


def dict_truth(grams: DataFrame, entries: DataFrame, docs: DataFrame | None = None) -> DataFrame:
    """``dict_id, actual``: occurrences of all distinct entries, from the gram table; of entries longer than its grams, from ``docs``."""
    keys = extract.dictionary_keys(entries)
    counts = grams.select("gram", "cnt")
    long = keys.where(extract.order_of("gram") > extract.TABLE_ORDER).select(F.lit("").alias("dict_id"), "gram").distinct()
    if long.limit(1).count():
        if docs is None:
            raise ValueError("entries longer than the grams of the table are counted from the documents")
        found = extract.extract_dict(docs, long.withColumn("entry", F.col("gram")))
        counts = counts.unionByName(found.groupBy(F.col("surface").alias("gram")).agg(F.count("*").alias("cnt")))
    hits = keys.join(counts, "gram", "left")
    return hits.groupBy("dict_id").agg(F.sum(F.coalesce("cnt", F.lit(0))).alias("actual"))


def dict_selectivity(docs: DataFrame, entries: DataFrame, n_max: int | None = None) -> DataFrame:
    """``dict_id, total, per_doc, doc_freq`` by running the extractor."""
    m = docs.agg(F.count("*").alias("m"))
    per = extract.extract_dict(docs, entries, n_max=n_max).groupBy("extractor", "doc_id").agg(F.count("*").alias("k"))
    total = per.groupBy("extractor").agg(F.sum("k").alias("total"), F.count("*").alias("doc_freq"))
    return total.crossJoin(F.broadcast(m)).select(F.col("extractor").alias("dict_id"), "total", (F.col("total") / F.col("m")).alias("per_doc"), "doc_freq")


def _with_literal(text, pattern: str, found, otherwise):
    """``found`` where the text holds what every match of the pattern holds: a plain search spares most texts the regex engine."""
    need = literal(pattern)
    return F.when(F.contains(text, F.lit(need)), found).otherwise(otherwise) if need else found


def regex_counts(text, patterns: list[tuple[str, str]]) -> list:
    """Character matches of each pattern in a text, as columns ``k0, k1, ...``."""
    return [_with_literal(text, p, F.regexp_count(text, F.lit(p)), F.lit(0)).alias(f"k{k}") for k, (_, p) in enumerate(patterns)]


def regex_chars(docs: DataFrame, patterns: list[tuple[str, str]]) -> DataFrame:
    """``regex_id, total, doc_freq`` of character matches; one scan for the whole workload."""
    counted = docs.select(*regex_counts(F.coalesce("text", F.lit("")), patterns))
    aggs = []
    for k in range(len(patterns)):
        aggs += [F.sum(f"k{k}").cast("long").alias(f"t{k}"), F.count_if(F.col(f"k{k}") > 0).alias(f"d{k}")]
    wide = counted.agg(*aggs)
    rows = F.array(*[F.struct(F.lit(r).alias("regex_id"), F.coalesce(f"t{k}", F.lit(0)).alias("total"), F.col(f"d{k}").alias("doc_freq")) for k, (r, _) in enumerate(patterns)])
    return wide.select(F.explode(rows).alias("r")).select("r.*")


def regex_bounded(grams: DataFrame, patterns: list[tuple[str, str]]) -> DataFrame:
    """``regex_id, actual``: occurrences of grams that match whole; one pass over the gram table for all patterns."""
    return regex_sums(grams, patterns, actual=F.col("cnt"))


def regex_sums(grams: DataFrame, patterns: list[tuple[str, str]], **sums: Column) -> DataFrame:
    """``regex_id`` and the sums of columns over the grams that match whole, 0 where none does; one pass over the grams.

    A gram is tried against the patterns whose matches can be as long as it is, once against equal ones, and only the matches are summed up.
    """
    texts = list(dict.fromkeys(p for _, p in patterns))
    size, none, gram = F.length("gram"), F.array().cast("array<int>"), F.col("gram")

    def found_by(ks: list[int]) -> list[Column]:
        by_width: dict = {}
        for k in ks:
            by_width.setdefault(widths(texts[k]), []).append(k)
        tried = []
        for (low, high), same in by_width.items():
            hits = [F.when(_with_literal(gram, texts[k], gram.rlike(f"^(?:{texts[k]})$"), F.lit(False)), F.lit(k)) for k in same]
            fits = size >= low
            if high is not None:
                fits = fits & (size <= high + 2)  # $ lets an end of line follow
            tried.append(F.when(fits, F.array_compact(F.array(*hits))).otherwise(none))
        return tried

    # most grams match nothing: where no plain search rules them out, one regex of all the others does
    joined = [k for k, p in enumerate(texts) if not literal(p) and parses(p)]
    tried = found_by([k for k in range(len(texts)) if k not in joined])
    if joined:
        any_of = "|".join(f"(?:{texts[k]})" for k in joined)
        tried.append(F.when(gram.rlike(f"^(?:{any_of})$"), F.flatten(F.array(*found_by(joined)))).otherwise(none))
    names = grams.sparkSession.createDataFrame([(texts.index(p), r) for r, p in patterns], "k int, regex_id string")
    hit = grams.select(*[c.alias(name) for name, c in sums.items()], F.explode(F.flatten(F.array(*tried)) if tried else none).alias("k"))
    found = hit.groupBy("k").agg(*[F.sum(name).cast("long").alias(name) for name in sums])
    return names.join(F.broadcast(found), "k", "left").select("regex_id", *[F.coalesce(name, F.lit(0)).alias(name) for name in sums])
