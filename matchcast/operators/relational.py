"""The relational companions of extraction: joins, windows, sets and samples on spans and tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def matches_by(spans: DataFrame, docs: DataFrame, *by: str) -> DataFrame:
    """Match counts rolled up over document attributes, with subtotals."""
    return spans.join(docs.select("doc_id", *by), "doc_id").rollup(*by).agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def match_matrix(spans: DataFrame, docs: DataFrame, rows: str, columns: str, values: list[str]) -> DataFrame:
    """Match counts as a matrix; the column values are given, so no pass is spent on finding them."""
    joined = spans.join(docs.select("doc_id", rows, columns), "doc_id")
    return joined.groupBy(rows).pivot(columns, values).agg(F.count(F.lit(1))).na.fill(0)


def unpivot(matrix: DataFrame, key: str, values: list[str], name: str, value: str) -> DataFrame:
    return matrix.unpivot(key, values, name, value)


def top_grams(grams: DataFrame, k: int) -> DataFrame:
    """The k heaviest grams of each order, ties by text."""
    order = Window.partitionBy("n").orderBy(F.desc("cnt"), "gram")
    return grams.withColumn("place", F.row_number().over(order)).where(F.col("place") <= k)


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, id_column: str, value: str) -> DataFrame:
    """For each left row the last right value at or before its time: one union and one window, no range join.

    Of several right rows at one instant the greatest value counts as the last.
    """
    a = left.select(key, ts, F.lit(1).alias("__side"), id_column, F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"))
    b = right.select(key, ts, F.lit(0).alias("__side"), F.lit(None).cast(dict(left.dtypes)[id_column]).alias(id_column), F.col(value).alias("__v"))
    order = Window.partitionBy(key).orderBy(ts, "__side", "__v").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(f"last_{value}", F.last("__v", ignorenulls=True).over(order)).where("__side = 1").select(id_column, key, ts, f"last_{value}")


def moving_counts(events: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """How many rows of the key lie within the seconds before each row, itself among them."""
    order = Window.partitionBy(key).orderBy(F.unix_micros(F.col(ts).cast("timestamp"))).rangeBetween(-seconds * 1_000_000, 0)
    return events.withColumn("n_recent", F.count("*").over(order))


def adjacent_grams(docs: DataFrame) -> DataFrame:
    """Bigrams by a lead over exploded tokens: an independent second way to count them."""
    from ..functions.text import tokenize

    tokens = docs.select("doc_id", F.posexplode(tokenize("text")).alias("pos", "tok"))
    pair = tokens.withColumn("next", F.lead("tok").over(Window.partitionBy("doc_id").orderBy("pos"))).where("next is not null")
    return pair.groupBy(F.concat_ws(" ", "tok", "next").alias("gram")).agg(F.count("*").alias("cnt"))


def dictionary_algebra(a: DataFrame, b: DataFrame) -> DataFrame:
    """``entry, side``: entries of either dictionary, marked common, left or right."""
    common = a.select("entry").intersect(b.select("entry")).withColumn("side", F.lit("common"))
    left = a.select("entry").exceptAll(b.select("entry")).distinct().join(common, "entry", "left_anti").withColumn("side", F.lit("left"))
    right = b.select("entry").subtract(a.select("entry")).withColumn("side", F.lit("right"))
    return common.unionByName(left).unionByName(right)


def hash_sample(df: DataFrame, key: str, share: float, seed: int = 1) -> DataFrame:
    """A repeatable sample by key, equal under any partitioning."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), key), F.lit(1 << 30)) < int(share * (1 << 30)))


def bucketed(df: DataFrame, name: str, buckets: int, key: str) -> DataFrame:
    """A table bucketed and sorted by key, so that later joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return df.sparkSession.table(name)


def sketch_estimates(docs: DataFrame) -> DataFrame:
    """Distinct words by approximate count, and the median text length: built-in sketches as comparators."""
    from ..functions.text import tokenize

    words = docs.select(F.explode(tokenize("text")).alias("w"))
    return words.agg(F.approx_count_distinct("w", 0.01).alias("approx_distinct"), F.percentile_approx(F.length("w"), 0.5).alias("median_length"))
