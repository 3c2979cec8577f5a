"""Running totals that do not gather a group in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import NumericType

#: Ranges at most; beyond, each holds more rows.
RANGES = 4096


def ranges_of(df: DataFrame, order: Column, chunks: int) -> tuple[DataFrame, Column]:
    """df and a number that never falls as order grows, with about as many rows for each
    of its values: ranges between approximate quantiles."""
    chunks = min(chunks, RANGES)
    ids = df.withColumn("_order", order.cast("double"))
    ends = ids.approxQuantile("_order", [i / chunks for i in range(1, chunks)], 0.25 / chunks)
    splits = [-float("inf"), *sorted(set(ends)), float("inf")]
    if len(splits) < 3:
        return df, F.lit(0)
    from pyspark.ml.feature import Bucketizer

    return Bucketizer(splits=splits, inputCol="_order", outputCol="_range", handleInvalid="keep").transform(ids).drop("_order"), F.col("_range").cast("long")


def running_total(df: DataFrame, keys: list[str], order: list, value: Column | str, name: str, chunks: int = 1, chunk_by: Column | None = None) -> DataFrame:
    """Adds name = the sum of value over the rows of the same keys before this one.

    With chunks > 1 the rows of a key are split by ranges of the first order column, so
    that the order stays the given one: chunk sums, an offset for each chunk, and a
    running sum inside chunks. chunk_by splits otherwise, and rows are ordered by
    (chunk, order); so does a hash where the first column is no number."""
    value = F.col(value) if isinstance(value, str) else value
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0).cast("long")
    if chunks <= 1 and chunk_by is None and keys:
        return df.withColumn(name, F.coalesce(F.sum(value).over(before(Window.partitionBy(*keys).orderBy(*order))), zero))
    if chunk_by is None and chunks <= 1:
        chunk_by = F.lit(0)
    elif chunk_by is None and isinstance(df.select(order[0]).schema[0].dataType, NumericType):
        df, chunk_by = ranges_of(df, order[0], chunks)
    cut = df.withColumn("_chunk", chunk_by if chunk_by is not None else F.pmod(F.xxhash64(*order), F.lit(chunks))).drop("_range")
    sums = cut.groupBy(*keys, "_chunk").agg(F.sum(value).alias("_sum"))
    over = before((Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))).orderBy("_chunk"))
    sums = sums.withColumn("_base", F.coalesce(F.sum("_sum").over(over), zero)).drop("_sum")
    inside = before(Window.partitionBy(*keys, "_chunk").orderBy(*order))
    return cut.withColumn("_in", F.coalesce(F.sum(value).over(inside), zero)).join(sums, [*keys, "_chunk"]).withColumn(name, F.col("_base") + F.col("_in")).drop("_chunk", "_base", "_in")
