"""Costs and accuracy of samplers."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.prefix import running_total
from .collect import SampleResult


def timed(make: Callable[[], SampleResult]) -> tuple[float, SampleResult, int]:
    """(seconds, result, rows): the time until all samples are there."""
    began = time.time()
    out = make()
    n = out.df.count()
    return time.time() - began, out, n


def ks_critical(n: int, alpha: float = 0.01) -> float:
    """The two-sided limit: 1.628 / sqrt(n) for alpha 0.01."""
    return math.sqrt(-math.log(alpha / 2) / 2) / math.sqrt(n)


def ks_statistic(ranks: DataFrame, join_size: int, column: str = "rank", chunks: int = 256) -> DataFrame:
    """One row (n, d): the largest gap between the sample's and the uniform distribution
    over ranks 0..join_size-1. Equal ranks count together; running counts go by ranges
    of ranks, so there is no global sort."""
    size = float(max(1, join_size))
    at = ranks.groupBy(F.col(column).cast("decimal(38,0)").alias("r")).agg(F.count(F.lit(1)).alias("c"))
    chunk = F.least(F.floor(F.col("r").cast("double") / size * chunks), F.lit(chunks - 1))
    run = running_total(at, [], [F.col("r")], "c", "before", chunk_by=chunk)
    n = ranks.agg(F.count(F.lit(1)).cast("double").alias("n"))
    low, high = F.col("r").cast("double") / size, (F.col("r").cast("double") + 1) / size
    gap = F.greatest((F.col("before") + F.col("c")) / F.col("n") - high, low - F.col("before") / F.col("n"))
    return run.crossJoin(F.broadcast(n)).agg(F.max("n").cast("long").alias("n"), F.max(gap).alias("d"))


def ks_passes(ranks: DataFrame, join_size: int, alpha: float = 0.01) -> bool:
    r = ks_statistic(ranks, join_size).first()
    return r["d"] is not None and r["d"] < ks_critical(r["n"], alpha)


def acceptance(result: SampleResult) -> dict[str, float]:
    p = result.acceptance
    half = 1.96 * math.sqrt(max(p * (1 - p), 1e-12) / max(result.walks, 1))
    return {"walks": result.walks, "accepted": result.accepted, "rate": p, "half_width": half}


def rejections(walked: DataFrame, aliases: list[str]) -> DataFrame:
    """(stage, walks) of walks kept when they die: the first alias without a row, or
    "accepted"."""
    stage = F.coalesce(*[F.when(F.col(f"rid_{a}").isNull(), F.lit(a)) for a in aliases], F.lit("accepted"))
    return walked.groupBy(stage.alias("stage")).agg(F.count(F.lit(1)).alias("walks"))


def collisions(sample: DataFrame, identity: list[str], join_size: int) -> DataFrame:
    """One row: pairs of equal draws, and their expectation k(k-1)/(2 size) if draws are
    independent and uniform."""
    c = sample.groupBy(*identity).agg(F.count(F.lit(1)).alias("c"))
    return c.agg(F.sum(F.expr("c * (c - 1) div 2")).alias("pairs"), (F.sum("c") * (F.sum("c") - 1) / 2 / F.lit(float(join_size))).alias("expected"))


def lag_correlation(sample: DataFrame, column: str = "rank") -> DataFrame:
    """One row: the correlation of neighbouring draws' ranks."""
    w = Window.partitionBy("round", F.expr("walk div 100000")).orderBy("walk")
    return sample.withColumn("x", F.col(column).cast("double")).withColumn("y", F.lag("x").over(w)).agg(F.corr("x", "y").alias("lag1"))


def chi_square(observed: DataFrame, expected: DataFrame, keys: list[str], k: int, join_size: int) -> DataFrame:
    """One row (chi2, cells): a sample's counts by group against the join's exact group
    sizes (columns keys, n)."""
    o = observed.groupBy(*keys).agg(F.count(F.lit(1)).alias("o"))
    e = expected.select(*keys, (F.col("n").cast("double") * k / join_size).alias("e"))
    return e.join(o, keys, "left").agg(F.sum(F.pow(F.coalesce("o", F.lit(0)) - F.col("e"), F.lit(2)) / F.col("e")).alias("chi2"), F.count(F.lit(1)).alias("cells"))


def chi_square_limit(cells: int, z: float = 3.09) -> float:
    """About the 0.999 quantile, by the cube-root normal approximation."""
    f = max(1, cells - 1)
    return f * (1 - 2 / (9 * f) + z * math.sqrt(2 / (9 * f))) ** 3


def vc_sample_size(dimension: int, delta: float, eps: float, c: float = 1.0) -> int:
    """Rows that suffice to learn within eps with probability 1 - delta."""
    return math.ceil(c * (dimension + math.log(1 / delta)) / eps)
