"""Accuracy measures: the multiplicative error and its summaries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FLOOR = 1.0


def me_value(exact: float, estimate: float, floor: float = FLOOR) -> float:
    """The larger of exact answer and estimate over the smaller, neither below ``floor`` answers."""
    a, b = max(exact, floor), max(estimate, floor)
    return max(a, b) / min(a, b)


def me(exact: Column, estimate: Column, floor: float = FLOOR) -> Column:
    a, b = F.greatest(exact, F.lit(floor)), F.greatest(estimate, F.lit(floor))
    return F.greatest(a, b) / F.least(a, b)


def summary(errors: DataFrame, by: list[str], column: str = "me") -> DataFrame:
    """Number, mean, geometric mean, median, 90th percentile and maximum of the errors."""
    c = F.col(column)
    return errors.groupBy(*by).agg(
        F.count("*").alias("queries"), F.avg(c).alias("mean"), F.exp(F.avg(F.log(c))).alias("geometric_mean"),
        F.percentile(c, F.lit(0.5)).alias("p50"), F.percentile(c, F.lit(0.9)).alias("p90"), F.max(c).alias("max"),
    )


def reduction(errors: DataFrame, by: list[str]) -> DataFrame:
    """By how much the network's error is below that of independence: 1 - network / independence, and the factor between them."""
    means = errors.groupBy(*by).pivot("estimator", ["independence", "network"]).agg(F.avg("me"))
    return means.select(*by, (1 - F.col("network") / F.col("independence")).alias("reduction"), (F.col("independence") / F.col("network")).alias("factor"))
