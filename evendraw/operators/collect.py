"""Rounds of walks until enough are accepted."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keep import keep



MAX_WALKS = 400_000_000
#: After so many walks without a result the join is counted exactly, once, in case it is empty.
PROBE_WALKS = 1_000


@dataclass
class SampleResult:
    """df: one row a sample, identified by (round, walk). walks and accepted: over all
    rounds. w0: the weight that walks started from."""

    df: DataFrame
    walks: int = 0
    accepted: int = 0
    w0: int = 0
    extra: dict = field(default_factory=dict)

    @property
    def acceptance(self) -> float:
        return self.accepted / self.walks if self.walks else 0.0

    @property
    def size_estimate(self) -> float:
        """Unbiased for the join's size: every result comes with probability 1/w0."""
        return self.w0 * self.acceptance

    def select(self, *cols) -> DataFrame:
        """A projection keeps repeats: a sample is a bag."""
        return self.df.select(*cols)

    def distinct(self):
        raise ValueError("results that project to equal rows are separate results; a projection with duplicate removal is not uniform")


#: So many results may meet in one task to be put in order.
GATHERED = 100_000
#: Cells of a histogram of walk numbers.
CELLS = 4096


def first_k(df: DataFrame, k: int) -> DataFrame:
    """The first k accepted in order of rounds and walks, not the first to finish,
    as finishing early goes with small degrees."""
    return df.orderBy("round", "walk").limit(k) if k <= GATHERED else up_to(df, k)


def up_to(df: DataFrame, k: int) -> DataFrame:
    """As ``first_k``, without gathering the results: the round that holds the k-th and
    its walk number are found from counts, then the rest is filtered out."""
    before = 0
    for r in df.groupBy("round").agg(F.count(F.lit(1)).alias("n"), F.max("walk").alias("top")).orderBy("round").collect():  # a row a round
        if before + r["n"] <= k:
            before += r["n"]
            continue
        low, high = 0, r["top"] + 1
        while high - low > 1:
            width = -(-(high - low) // CELLS)
            cell = F.floor((F.col("walk") - low) / width).cast("long")
            for c in df.filter((F.col("round") == r["round"]) & (F.col("walk") >= low) & (F.col("walk") < high)).groupBy(cell.alias("cell")).agg(F.count(F.lit(1)).alias("n")).orderBy("cell").collect():  # CELLS rows
                if before + c["n"] > k:
                    low, high = low + c["cell"] * width, min(high, low + (c["cell"] + 1) * width)
                    break
                before += c["n"]
            else:
                low = high
        return df.filter((F.col("round") < r["round"]) | (F.col("round") == r["round"]) & (F.col("walk") < low))
    return df


def collect(k: int, draw_round: Callable[[int, int], DataFrame], w0: int, expected: float | None = None, replace: bool = True, identity: list[str] | None = None, join_size: int | None = None, max_walks: int = MAX_WALKS, is_empty: Callable[[], bool] | None = None) -> SampleResult:
    """draw_round(round, n) -> accepted walks. Sizes rounds by the acceptance seen (or
    expected at first). Without replacement repeats of a result are dropped, and k may
    not pass the join's size. max_walks is the most of one round, and of all walks while
    none is accepted; a join that has given a result is walked until it has given k."""
    if w0 == 0 or k == 0:
        return SampleResult(draw_round(0, 0), 0, 0, w0)
    if not replace and join_size is not None:
        k = min(k, join_size)
    kept, walks, got, accepted, round_no = [], 0, 0, 0, 0
    p = expected or 0.5
    while got < k:
        n = min(max_walks if accepted else max_walks - walks, math.ceil((k - got) / max(p, 1e-9) * 1.1) + 16)
        if n <= 0:
            raise RuntimeError(f"{walks} walks gave {got} of {k} results")
        df = keep(draw_round(round_no, n))
        accepted += df.count()
        kept.append(df)
        walks += n
        every = reduce(DataFrame.unionByName, kept)
        if replace:
            got = accepted
        else:
            every = every.withColumn("_at", F.struct("round", "walk"))
            once = every.groupBy(*identity).agg(F.min("_at").alias("_at"))
            every = every.join(once, [*identity, "_at"], "left_semi").drop("_at")
            got = every.count()
        if not accepted and walks >= PROBE_WALKS and is_empty is not None:
            if is_empty():
                return SampleResult(every, walks, 0, w0)
            is_empty = None  # asked once
        p = max(accepted, 0.5) / walks if replace else max(1e-9, accepted / walks * max(1 - got / join_size, 0.01) if join_size else accepted / walks * 0.5)
        round_no += 1
    return SampleResult(first_k(every, k), walks, accepted, w0)


def per_group(groups: list, make: Callable[[object], DataFrame]) -> DataFrame:
    """A sample for each value of a group key, by making the value a selection: small
    groups get as many as large ones."""
    return reduce(DataFrame.unionByName, [make(g).withColumn("group", F.lit(g)) for g in groups])


def where(result: SampleResult, condition: Column) -> SampleResult:
    """A condition as a late selection: what passes is uniform over the results that
    pass."""
    df = result.df.filter(condition)
    kept, passed = result.df.count(), df.count()
    return SampleResult(df, result.walks, round(result.accepted * passed / kept) if kept else 0, result.w0, result.extra)
