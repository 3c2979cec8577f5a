"""Keeping weights and statistics under inserts and deletes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.model import JoinQuery, JoinTree, Rel


@dataclass
class EdgeWeights:
    """Exact weights by edge: alias -> (keys, T)."""

    tables: dict[str, DataFrame]
    total: DataFrame


def edge_weights(query: JoinQuery, tree: JoinTree, wtype: str = "decimal(38,0)") -> EdgeWeights:
    tables: dict[str, DataFrame] = {}
    for a in tree.postorder():
        rows = _weighted(query.narrow(a), tree, a, tables, wtype)
        if a == tree.root:
            total = rows.agg(F.coalesce(F.sum("W"), F.lit(0)).cast(wtype).alias("total"))
        else:
            tables[a] = rows.groupBy(*tree.keys[a]).agg(F.sum("W").cast(wtype).alias("T"))
    return EdgeWeights(tables, total)


def _weighted(rows: DataFrame, tree: JoinTree, a: str, tables: dict[str, DataFrame], wtype: str) -> DataFrame:
    w = F.lit(1).cast(wtype)
    for g in tree.children(a):
        rows = rows.join(tables[g].withColumnRenamed("T", f"_T_{g}"), tree.keys[g])
        w = (w * F.col(f"_T_{g}")).cast(wtype)
    return rows.withColumn("W", w)


def apply(query: JoinQuery, tree: JoinTree, weights: EdgeWeights, alias: str, changes: DataFrame, wtype: str = "decimal(38,0)") -> tuple[EdgeWeights, JoinQuery]:
    """Weights and query after signed changes (op +1 or -1, the relation's columns) of
    one relation. The change of the edge's weights is a sum over the changed rows; only
    parents with changed keys are weighed again, up to the root."""
    r = query.rel[alias]
    plus, minus = changes.filter("op > 0").drop("op"), changes.filter("op < 0").select("rid")
    after = JoinQuery([Rel(x.alias, x.df.join(minus, "rid", "left_anti").unionByName(plus) if x.alias == alias else x.df, x.where) for x in query.rels], query.equalities, query.post, query.post_columns)
    signed = JoinQuery([Rel(x.alias, changes if x.alias == alias else x.df, x.where) for x in query.rels], query.equalities)
    narrow = signed.narrow(alias).join(changes.select(F.col("rid").alias(f"rid_{alias}"), "op"), f"rid_{alias}")
    del r
    tables = dict(weights.tables)
    moved = _weighted(narrow, tree, alias, tables, wtype).withColumn("dW", (F.col("W") * F.col("op")).cast(wtype))
    a = alias
    while a != tree.root:
        keys, p = tree.keys[a], tree.parent[a]
        d = moved.groupBy(*keys).agg(F.sum("dW").cast(wtype).alias("dT"))
        old = tables[a]
        tables[a] = old.join(d, keys, "full").select(*keys, (F.coalesce("T", F.lit(0)) + F.coalesce("dT", F.lit(0))).cast(wtype).alias("T")).filter("T <> 0")
        rest = [g for g in tree.children(p) if g != a]
        rows = after.narrow(p).join(d, keys)
        w = F.col("dT")
        for g in rest:
            rows = rows.join(tables[g].withColumnRenamed("T", f"_T_{g}"), tree.keys[g])
            w = (w * F.col(f"_T_{g}")).cast(wtype)
        moved = rows.withColumn("dW", w)
        a = p
    change = moved.agg(F.coalesce(F.sum("dW"), F.lit(0)).cast(wtype).alias("d"))
    total = weights.total.crossJoin(change).select((F.col("total") + F.col("d")).cast(wtype).alias("total"))
    return EdgeWeights(tables, total), after


def merge_degrees(old: DataFrame, changes: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, d) after signed changes; the maximum-degree bound follows by one max."""
    d = changes.groupBy(*keys).agg(F.sum("op").alias("_d"))
    return old.join(d, keys, "full").select(*keys, (F.coalesce("d", F.lit(0)) + F.coalesce("_d", F.lit(0))).alias("d")).filter("d > 0")


def touched(tree: JoinTree, alias: str) -> list[str]:
    """The edges whose limits lose their trust when a relation changes: from the
    relation up to the root."""
    out = []
    while alias != tree.root:
        out.append(alias)
        alias = tree.parent[alias]
    return out
