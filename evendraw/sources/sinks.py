"""Where samples, weights and indexes go."""

from __future__ import annotations

from pyspark.sql import DataFrame


def save(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None, mode: str = "overwrite") -> None:
    """Files of a kind, in folders by the given columns (rounds of a sample, say)."""
    w = df.write.mode(mode).format(kind)
    (w.partitionBy(*by) if by else w).save(path)


def save_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int) -> None:
    """A table bucketed and sorted by its join keys: walks and weight passes then join
    it without an exchange of its rows. Used for weight tables and indexes, which
    serve many samples."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def show_as(df: DataFrame, name: str) -> None:
    df.createOrReplaceTempView(name)
