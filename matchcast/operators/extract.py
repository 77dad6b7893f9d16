"""Dictionary and regex extractors, their spans, and the adjacency join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text as X


def dictionary_keys(entries: DataFrame) -> DataFrame:
    """``dict_id, entry, gram``: entries in the form of gram keys; blank entries drop out. Entries that have a ``gram`` are keyed already."""
    if "gram" in entries.columns:
        return entries.select("dict_id", "entry", "gram")
    return entries.select("dict_id", "entry", X.spaced_key("entry").alias("gram")).where("gram <> ''").dropDuplicates(["dict_id", "gram"])


#: The orders that the gram table holds.
TABLE_ORDER = 3


def order_of(gram):
    """Tokens of a gram key."""
    return F.size(F.split(gram, " "))


def occurrences(docs: DataFrame, n_max: int = TABLE_ORDER, orders: list[int] | None = None) -> DataFrame:
    """``doc_id, n, tok_start, gram``: every n-gram with the index of its first token, of the given orders or of all up to ``n_max``."""
    tokens = docs.select("doc_id", X.tokenize("text").alias("t"))

    def placed(n: int):
        return F.transform(X.ngram_array(F.col("t"), n), lambda g, i: F.struct(F.lit(n).alias("n"), i.alias("tok_start"), g.alias("gram")))

    lists = [placed(n) for n in (range(1, n_max + 1) if orders is None else orders)]
    return tokens.select("doc_id", F.explode(F.flatten(F.array(*lists))).alias("g")).select("doc_id", "g.n", "g.tok_start", "g.gram")


def extract_dict(docs: DataFrame, entries: DataFrame, *, n_max: int | None = None, broadcast_rows: int = 1_000_000) -> DataFrame:
    """Spans ``doc_id, tok_start, tok_end, surface, extractor`` of dictionary matches (token ends exclusive).

    Entries of every length are looked for, or of ``n_max`` tokens at most where it is given.
    The dictionary is broadcast while it has at most ``broadcast_rows`` entries; beyond, the join is shuffled.
    """
    keys = dictionary_keys(entries).select(F.col("dict_id").alias("extractor"), "gram")
    orders = [r.n for r in keys.select(order_of("gram").alias("n")).distinct().orderBy("n").collect() if n_max is None or r.n <= n_max]
    if keys.limit(broadcast_rows + 1).count() <= broadcast_rows:
        keys = F.broadcast(keys)
    hits = occurrences(docs, orders=orders or [1]).join(keys, "gram")
    return hits.select("doc_id", "tok_start", (F.col("tok_start") + F.col("n")).alias("tok_end"), F.col("gram").alias("surface"), "extractor")


def extract_regex(docs: DataFrame, pattern: str, *, bounded: bool = False, n_max: int = 3, name: str | None = None) -> DataFrame:
    """Spans of a regex. ``bounded``: token spans of grams that match whole; else character matches ``doc_id, ordinal, surface``."""
    if bounded:
        hits = occurrences(docs, n_max).where(F.col("gram").rlike(f"^(?:{pattern})$"))
        return hits.select("doc_id", "tok_start", (F.col("tok_start") + F.col("n")).alias("tok_end"), F.col("gram").alias("surface"), F.lit(name or pattern).alias("extractor"))
    found = F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit(pattern), F.lit(0))
    return docs.select("doc_id", F.posexplode(found).alias("ordinal", "surface")).withColumn("extractor", F.lit(name or pattern))


def follows_tok(left: DataFrame, right: DataFrame, low: int = 0, high: int = 0) -> DataFrame:
    """Pairs where ``right`` begins ``low`` to ``high`` tokens after ``left`` ends. The gap is exploded, so the join stays an equi-join."""
    a = left.select("doc_id", F.col("tok_start").alias("l_start"), F.col("tok_end").alias("l_end"), F.col("surface").alias("l_surface"))
    a = a.withColumn("tok_start", F.explode(F.sequence(F.col("l_end") + low, F.col("l_end") + high)))
    b = right.select("doc_id", "tok_start", F.col("tok_end").alias("r_end"), F.col("surface").alias("r_surface"))
    return a.join(b, ["doc_id", "tok_start"]).select("doc_id", "l_start", "l_end", "l_surface", F.col("tok_start").alias("r_start"), "r_end", "r_surface")


def contained(inner: DataFrame, outer: DataFrame) -> DataFrame:
    """Spans of ``inner`` that lie within a span of ``outer`` of the same document."""
    o = outer.select(F.col("doc_id").alias("o_doc"), F.col("tok_start").alias("o_start"), F.col("tok_end").alias("o_end"))
    return inner.join(o, (F.col("doc_id") == F.col("o_doc")) & (F.col("o_start") <= F.col("tok_start")) & (F.col("tok_end") <= F.col("o_end")), "left_semi")


def documents_with(docs: DataFrame, entries: DataFrame, *, n_max: int | None = None) -> DataFrame:
    """The contains predicate as a semi join: documents that hold any entry."""
    return docs.join(extract_dict(docs.select("doc_id", "text"), entries, n_max=n_max).select("doc_id").distinct(), "doc_id", "left_semi")
