"""Tables with declared schemas, and corpora and dictionaries made from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "conversations": "conv_id long, turn long, role string, text string",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
}
TABLES = (*SCHEMAS, "embeddings", "orders", "customer", "supplier", "nation", "region")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table; its footer's schema must hold the columns that are declared for it."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = {c.split()[0] for c in SCHEMAS.get(name, "").split(", ") if c} - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return df


def corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``doc_id, text``: all that synopses read of the documents."""
    return load(spark, sf_dir, "documents").select("doc_id", "text")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """Every table as a temporary view, for SQL users."""
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


_ENTITIES = [("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")]


def strip_html(html):
    """Text of a page: comments, scripts, styles and tags become blanks, five entities are resolved."""
    out = html
    for pattern in (r"(?s)<!--.*?-->", r"(?is)<script\b.*?</script>", r"(?is)<style\b.*?</style>", r"(?s)<[^>]*>"):
        out = F.regexp_replace(out, pattern, " ")
    for entity, char in _ENTITIES:
        out = F.replace(out, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def page_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text"))


def dictionary_from_lines(spark: SparkSession, path: str, dict_id: str) -> DataFrame:
    """``dict_id, entry`` from a text file with one entry a line; blank lines are skipped."""
    return spark.read.text(path).select(F.lit(dict_id).alias("dict_id"), F.trim("value").alias("entry")).where("entry <> ''")


def dictionary_from_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("dict_id string, entry string").json(path).where("entry is not null")


def dictionary_from_csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("dict_id string, entry string").option("header", True).csv(path).where("entry is not null")


def good_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents labelled as of good quality."""
    good = load(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return load(spark, sf_dir, "documents").join(good, "doc_id", "left_semi")
