"""Whole numbers beyond 64 bits as literals."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def big(x: int, kind: str = "decimal(38,0)") -> Column:
    """A literal of any size up to 38 digits; plain literals end at 64 bits."""
    return F.lit(str(int(x))).cast(kind)
