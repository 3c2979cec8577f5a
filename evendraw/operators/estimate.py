"""Answers from a sample of a join. Extremes are refused: a sample does not bound them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Z = 1.96


def count_where(sample: DataFrame, size: float, condition: Column) -> DataFrame:
    """One row (estimate, half_width): results of the join that meet the condition."""
    p = F.avg(condition.cast("int"))
    n = F.count(F.lit(1))
    return sample.agg((p * size).alias("estimate"), (Z * size * F.sqrt(p * (1 - p) / n)).alias("half_width"))


def total(sample: DataFrame, size: float, value: Column) -> DataFrame:
    return sample.agg((F.avg(value) * size).alias("estimate"), (Z * size * F.stddev(value) / F.sqrt(F.count(value))).alias("half_width"))


def mean(sample: DataFrame, value: Column) -> DataFrame:
    return sample.agg(F.avg(value).alias("estimate"), (Z * F.stddev(value) / F.sqrt(F.count(value))).alias("half_width"), F.var_samp(value).alias("variance"))


def quantiles(sample: DataFrame, value: Column, probs: list[float], accuracy: int = 10_000) -> DataFrame:
    """(p, value, low, high): with the band that holds for all quantiles at once."""
    band = F.sqrt(F.log(F.lit(2 / 0.05)) / (2 * F.count(value)))
    b = sample.agg(band.alias("band")).first()["band"] or 0.0
    out = None
    for p in probs:
        q = sample.agg(*[F.percentile_approx(value, min(1.0, max(0.0, x)), accuracy).alias(n) for n, x in (("value", p), ("low", p - b), ("high", p + b))]).select(F.lit(p).alias("p"), "value", "low", "high")
        out = q if out is None else out.unionByName(q)
    return out


def by_group(sample: DataFrame, size: float, keys: list[str], value: Column | None = None) -> DataFrame:
    """Group sizes (and sums) of the join, with their half widths."""
    n = sample.agg(F.count(F.lit(1)).alias("_n"))
    aggs = [F.count(F.lit(1)).alias("c")] + ([F.sum(value).alias("v")] if value is not None else [])
    g = sample.groupBy(*keys).agg(*aggs).crossJoin(F.broadcast(n))
    p = F.col("c") / F.col("_n")
    out = [(p * size).alias("results"), (Z * size * F.sqrt(p * (1 - p) / F.col("_n"))).alias("half_width")]
    return g.select(*keys, *out, *([(F.col("v") / F.col("_n") * size).alias("total")] if value is not None else []))


def histogram(sample: DataFrame, value: Column, low: float, high: float, bins: int, size: float) -> DataFrame:
    n = sample.agg(F.count(F.lit(1)).alias("_n"))
    b = F.least(F.greatest(F.floor((value - low) / (high - low) * bins), F.lit(0)), F.lit(bins - 1))
    return sample.groupBy(b.alias("bin")).agg(F.count(F.lit(1)).alias("c")).crossJoin(F.broadcast(n)).select("bin", (F.col("c") / F.col("_n") * size).alias("results"))


def extreme(*_, **__):
    raise ValueError("a uniform sample gives no bound for a minimum or maximum")
