"""Operators to estimate: 137 dictionaries, 32 regexes, sampled grams and shapes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.text import shape2
from .sources import tables
from .synopsis.shapes import shape_regex

N_DICTIONARIES, LARGEST = 137, 90_000
#: A word that occurs nowhere: appended to make absent entries.
ABSENT = "zqxv"

#: (pattern, grade that it is meant to have).
REGEXES = [
    (r"\d{4}", "G1"), (r"\d{1,3}", "G1"), (r"\d{16}", "G1"), (r"[0-9a-f]{40}", "G1"), (r"[A-Z]\w+", "G1"), (r"[A-Z]{2,}", "G1"),
    (r"[A-Z][a-z]{3,7}", "G1"), (r"[a-z]{1,2}", "G1"), (r"\p{Lu}\p{Ll}+", "G1"), (r"th\w*", "G1"), (r"\w+tion", "G1"), (r"(the|of|and)", "G1"),
    (r"(der|die|das)", "G1"), (r"(MIT|Apache) License", "G1"), (r"of the", "G1"), (r"[$%&*#]", "G1"), (r"[0-9:.]+", "G2"), (r"License(, Version)?", "G2"),
    (r"Licensed\s*", "G2"), (r"[$%&*#]{2,3}", "G2"), (r"\d+[.,]?", "G2"), (r"[A-Za-z]+\.?", "G2"), (r"\s*token\s*", "G2"), (r"\d{1,3}(\.\d{1,3}){3}", "G3"),
    (r'token = "[0-9a-f]{40}"', "G3"), (r"Licensed under the \w+ License, Version \d\.\d", "G3"), (r"\w+\.\d+@mail\d\.example\.com", "G3"),
    (r"licensed under the GNU.{1,60}version \d", "G3"), (r".+@.+", "G4"), (r'token.+"', "G4"), (r"License.*\d", "G4"), (r"[\w ]+ with .+\.", "G4"),
]


def regex_workload(grades: str = "G1 G2 G3 G4") -> list[tuple[str, str]]:
    """(id, pattern) of the regexes of the given grades."""
    return [(f"r{k:02d}", p) for k, (p, g) in enumerate(REGEXES, 1) if g in grades.split()]


def ladder(n: int = N_DICTIONARIES, largest: int = LARGEST) -> list[int]:
    """Sizes from 1 to the largest in geometric steps."""
    return [round(largest ** (k / (n - 1))) for k in range(n)]


def ranked_grams(grams: DataFrame, most: int = LARGEST, by_mass: bool = False) -> DataFrame:
    """``gram, n, r``: at most ``most`` grams in md5 order, numbered from 0. The cut is a top-k, the numbering is over the rows left.

    ``by_mass``: a gram of count c comes as early as the first of c draws would, so frequent grams are drawn more often."""
    h = F.md5(F.col("gram").cast("binary"))
    if by_mass:
        uniform = (F.conv(F.substring(h, 1, 13), 16, 10).cast("double") + 1) / float(16**13)
        h = -F.log(uniform) / F.col("cnt")
    top = grams.select("n", "gram", h.alias("h")).orderBy("h", "n").limit(most)
    return top.select("n", "gram", (F.row_number().over(Window.orderBy("h", "n")) - 1).alias("r"))


def dictionaries(grams: DataFrame, count: int = N_DICTIONARIES, largest: int = LARGEST, by_mass: bool = False) -> DataFrame:
    """``dict_id, entry``: dictionary k takes a run of its size from the ranked grams, beginning at its own place.

    Every third one has a quarter, every third a half of its entries made absent, the rest none.
    """
    spark = grams.sparkSession
    ranked = ranked_grams(grams, largest, by_mass)
    total = ranked.agg(F.count("*").alias("total"))
    sizes = spark.createDataFrame([(k, s) for k, s in enumerate(ladder(count, largest))], "k int, size int")
    start = (F.col("k") * 7919) % F.col("total")
    place = F.pmod(F.col("r") - start, F.col("total"))
    absent = ((F.col("k") % 3 == 1) & (place % 4 == 3)) | ((F.col("k") % 3 == 2) & (place % 2 == 1))
    rows = ranked.crossJoin(F.broadcast(sizes)).crossJoin(F.broadcast(total)).where(place < F.least("size", "total"))
    return rows.select(F.format_string("d%03d", "k").alias("dict_id"), F.when(absent, F.concat("gram", F.lit(ABSENT))).otherwise(F.col("gram")).alias("entry"))


def named_dictionaries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``dict_id, entry``: nations, regions, market segments, words of part names, words and phrases of the benchmark, function words."""

    def words(table: str, column: str):
        return tables.load(spark, sf_dir, table).select(F.explode(F.split(column, r"\s+")).alias("entry")).where("entry <> ''").distinct()

    def values(table: str, column: str):
        return tables.load(spark, sf_dir, table).select(F.col(column).alias("entry")).distinct()

    function_words = spark.createDataFrame([(w,) for w in ("the", "of", "and", "to", "in", "is", "der", "die", "und", "le", "la", "de", "el", "que")], "entry string")
    phrase = tables.load(spark, sf_dir, "benchmark").select(F.array_join(F.slice(F.split("text", r"\s+"), 1, 2), " ").alias("entry")).distinct()
    parts = {"nations": values("nation", "n_name"), "regions": values("region", "r_name"), "segments": values("customer", "c_mktsegment"), "part_words": words("part", "p_name"), "benchmark_words": words("benchmark", "text"), "benchmark_phrases": phrase, "function_words": function_words}
    out = None
    for name, df in parts.items():
        one = df.select(F.lit(name).alias("dict_id"), "entry")
        out = one if out is None else out.unionByName(one)
    return out


def synthetic_grams(grams: DataFrame, count: int = 100) -> list[tuple[str, str]]:
    """(id, regex): grams in md5 order as literal regexes."""
    import re

    rows = grams.select("gram", F.md5(F.col("gram").cast("binary")).alias("h")).orderBy("h").limit(count).collect()
    return [(f"g{k:03d}", re.sub(r"([\\.\[\]{}()*+\-?^$|&#~])", r"\\\1", r.gram)) for k, r in enumerate(rows)]


def synthetic_shapes(grams: DataFrame, count: int = 100) -> list[tuple[str, str]]:
    """(id, regex): distinct level-two shapes in md5 order, written as regexes."""
    shapes = grams.select(shape2(F.col("gram")).alias("shape")).distinct()
    rows = shapes.select("shape", F.md5(F.col("shape").cast("binary")).alias("h")).orderBy("h").limit(count).collect()
    return [(f"s{k:03d}", shape_regex(r["shape"])) for k, r in enumerate(rows)]
