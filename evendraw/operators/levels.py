"""Weights and weighted access: one pass from the leaves to the root.

For each alias the pass joins its rows with the summaries of its children (total
weight T and count d per key), multiplies the children's bounds B into the row's
weight W, and sums W by the key to the parent. With B = T the weights are exact (the
join's size falls out at the root); with any B >= T they are upper bounds.

A guide index makes weighted choice an equi-join: a key's members hold consecutive
intervals of [0, T), the range is cut into as many equal buckets as there are
members, and each member is stored once per bucket that it meets. A draw x looks
up one bucket and keeps the member whose interval holds x: about two candidates,
whatever the key's degree, and a hot key spreads over its buckets."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.numeric import big
from ..functions.keep import keep as hold
from ..functions.prefix import running_total
from ..plans.model import JoinQuery, JoinTree
from . import stats as st

#: A key with more members than this is numbered in chunks.
HOT_MEMBERS = 100_000


@dataclass
class Bounds:
    """B for each edge: a table (keys, B_alias), a constant, or None for T itself.
    A table need only hold the keys it knows; default serves the others."""

    kind: str
    table: dict[str, DataFrame] = field(default_factory=dict)
    const: dict[str, int] = field(default_factory=dict)
    root: int | None = None

    def attach(self, rows: DataFrame, g: str, keys: list[str], wtype: str) -> DataFrame:
        t = F.col(f"T_{g}")
        if g in self.table:
            base = big(self.const[g], wtype) if g in self.const else F.lit(None).cast(wtype)
            return rows.join(self.table[g].select(*keys, F.col(f"B_{g}").cast(wtype).alias("_B")), keys, "left").withColumn(f"B_{g}", F.coalesce("_B", base, t)).drop("_B")
        if g in self.const:
            return rows.withColumn(f"B_{g}", big(self.const[g], wtype))
        return rows.withColumn(f"B_{g}", t)


EXACT = Bounds("exact")


@dataclass
class Levels:
    """The pass's result: rows by alias (rid, attributes, T_g, d_g, B_g of each child g,
    W), summaries by alias (keys, T, d), the total weight at the root and W0."""

    query: JoinQuery
    tree: JoinTree
    wtype: str
    bounds: Bounds
    rows: dict[str, DataFrame]
    summary: dict[str, DataFrame]
    stats: dict[str, dict[str, int]]
    total: int = 0
    w0: int = 0
    guides: dict[str, DataFrame] = field(default_factory=dict)
    tops: dict[str, int] = field(default_factory=dict)

    def top(self, alias: str) -> int:
        """The largest total weight of a key to alias's parent."""
        if alias not in self.tops:
            self.tops[alias] = int(self.summary[alias].agg(F.max(f"T_{alias}")).first()[0] or 0)
        return self.tops[alias]

    def guide(self, alias: str) -> DataFrame:
        """(keys, bucket, lo, hi, rid, attributes, columns of children), kept."""
        if alias not in self.guides:
            self.guides[alias] = hold(guide_index(self, alias))
        return self.guides[alias]

    def release(self) -> None:
        for df in [*self.guides.values(), *self.rows.values()]:
            df.unpersist()


def weigh(query: JoinQuery, tree: JoinTree, bounds: Bounds = EXACT, stats: dict | None = None, keep: bool = False, wtype: str | None = None) -> Levels:
    stats = stats or st.edge_stats(query, tree)
    wtype = wtype or st.weight_type(tree, stats)
    rows, summary = {}, {}
    for a in tree.postorder():
        df = query.narrow(a)
        for g in tree.children(a):
            df = bounds.attach(df.join(summary[g], tree.keys[g]), g, tree.keys[g], wtype)
        w = F.lit(1).cast(wtype)
        for g in tree.children(a):
            w = (w * F.col(f"B_{g}")).cast(wtype)
        df = df.withColumn("W", w)
        rows[a] = hold(df) if keep else df
        if a != tree.root:
            summary[a] = totals(rows[a], tree.keys[a], a, wtype)
    out = Levels(query, tree, wtype, bounds, rows, summary, stats)
    out.total = int(root_weight(out).first()[0] or 0)
    out.w0 = max(out.total, bounds.root or 0)
    return out


def totals(rows: DataFrame, keys: list[str], alias: str, wtype: str) -> DataFrame:
    return rows.groupBy(*keys).agg(F.sum("W").cast(wtype).alias(f"T_{alias}"), F.count(F.lit(1)).alias(f"d_{alias}"))


def root_weight(levels: Levels) -> DataFrame:
    return levels.rows[levels.tree.root].agg(F.coalesce(F.sum("W"), F.lit(0)).alias("weight"))


def join_size(query: JoinQuery, tree: JoinTree, wtype: str = "decimal(38,0)") -> DataFrame:
    """One row: the exact size of an acyclic join, lazily, without computing it."""
    rows: dict[str, DataFrame] = {}
    for a in tree.postorder():
        df = query.narrow(a)
        # rows with equal attributes count alike: fold them before the joins
        df = df.groupBy(*query.attrs[a]).agg(F.count(F.lit(1)).cast(wtype).alias("W"))
        for g in tree.children(a):
            df = df.join(rows[g], tree.keys[g]).withColumn("W", (F.col("W") * F.col(f"T_{g}")).cast(wtype)).drop(f"T_{g}")
        rows[a] = df.groupBy(*tree.keys[a]).agg(F.sum("W").cast(wtype).alias(f"T_{a}")) if a != tree.root else df
    return rows[tree.root].agg(F.coalesce(F.sum("W").cast(wtype), F.lit(0).cast(wtype)).alias("join_size"))


def bucket_of(x: Column, total: Column, d: Column) -> Column:
    """Monotone in x, so a member's buckets are those between its ends' buckets."""
    return F.least(F.floor(x.cast("double") / total.cast("double") * d).cast("long"), d - 1)


def intervals(levels: Levels, alias: str, rows: DataFrame | None = None) -> DataFrame:
    """rows with lo: the weight of the members of the same key before each. rows: all
    members of some keys, if not of all."""
    keys = levels.tree.keys.get(alias, [])
    most = levels.stats[alias]["most"] if keys else levels.stats[alias]["size"]
    chunks = 1 if most <= HOT_MEMBERS else levels.stats[alias]["size"] // HOT_MEMBERS + 1  # of all rows, wherever a hot key's lie
    rid = F.col(f"rid_{alias}")
    out = running_total(levels.rows[alias] if rows is None else rows, keys, [rid], "W", "lo", chunks)
    return out.withColumn("lo", F.col("lo").cast(levels.wtype))


def guide_index(levels: Levels, alias: str, near: DataFrame | None = None) -> DataFrame:
    tree, keys = levels.tree, levels.tree.keys.get(alias, [])
    rows = intervals(levels, alias, near).filter("W > 0").withColumn("hi", (F.col("lo") + F.col("W")).cast(levels.wtype))
    if alias == tree.root:
        total, d = big(levels.total, levels.wtype), F.lit(max(1, levels.stats[alias]["size"])).cast("long")
    else:
        sums = totals(levels.rows[alias] if near is None else near, keys, alias, levels.wtype)
        rows = rows.join(sums.select(*keys, F.col(f"T_{alias}").alias("_T"), F.col(f"d_{alias}").alias("_d")), keys)
        total, d = F.col("_T"), F.col("_d")
    spread = F.sequence(bucket_of(F.col("lo"), total, d), bucket_of(F.col("hi") - 1, total, d))
    carried = [f"{x}_{g}" for g in tree.children(alias) for x in ("B", "T", "d")]
    return rows.select(*keys, F.explode(spread).alias("bucket"), "lo", "hi", f"rid_{alias}", *[c for c in levels.query.attrs[alias] if c not in keys], *carried)
