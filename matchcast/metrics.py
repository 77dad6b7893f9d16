"""Error and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def error_rate(estimates: DataFrame, truth: DataFrame, key: str = "dict_id") -> DataFrame:
    """``key, est, actual, error``: relative error; null where nothing matches in truth."""
    joined = truth.join(estimates, key, "left")
    error = F.when(F.col("actual") > 0, F.abs(F.coalesce("est", F.lit(0.0)) - F.col("actual")) / F.col("actual"))
    return joined.select(key, F.coalesce("est", F.lit(0.0)).alias("est"), "actual", error.alias("error"))


def average_error(errors: DataFrame, *by: str) -> DataFrame:
    """Mean, median and 90th percentile of the error, with the operators that count and those of undefined error."""
    aggs = [F.avg("error").alias("avg_error"), F.percentile("error", F.lit(0.5)).alias("median_error"), F.percentile("error", F.lit(0.9)).alias("p90_error"), F.count("error").alias("n"), F.count_if(F.col("error").isNull()).alias("undefined")]
    return errors.groupBy(*by).agg(*aggs)
