"""Counter-based random numbers as columns.

A draw is a hash of (seed, round, walk, purpose), so a retried task, another
partitioning or another engine gets the same one. ``md5`` can be recomputed by any
SQL engine; ``xx`` is the fast one."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 52


def draw(mode: str, *parts) -> Column:
    """A uniform integer in [0, 2^52) from the parts."""
    cols = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    if mode == "md5":
        return F.conv(F.substring(F.md5(F.concat_ws("|", *[c.cast("string") for c in cols])), 1, 13), 16, 10).cast("long")
    if mode == "xx":
        return F.shiftrightunsigned(F.xxhash64(*cols), 64 - BITS)
    raise ValueError(f"unknown generator {mode}")


def uniform(mode: str, *parts) -> Column:
    """A double in [0, 1)."""
    return draw(mode, *parts) / F.lit(float(1 << BITS))


def below(mode: str, n: Column, *parts, wide: bool = False) -> Column:
    """A uniform integer in [0, n). wide: n is a decimal that may pass 2^40, and two
    draws are put together; the bias is n / 2^52, or n / 2^104 if wide."""
    if not wide:
        return F.pmod(draw(mode, *parts), n)
    high, low = draw(mode, *parts), draw(mode, *parts, "low")
    both = high.cast("decimal(18,0)") * F.lit(1 << BITS).cast("decimal(17,0)") + low.cast("decimal(18,0)")
    return (both.cast("decimal(38,0)") % n).cast("decimal(38,0)")
