"""Statistics of join keys: sizes, degrees, heavy values, multiplicities."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.model import JoinQuery, JoinTree

LONG_SAFE = 1 << 62


def degrees(df: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, d): rows per key value."""
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("d"))


def heavy(df: DataFrame, keys: list[str], h: int) -> DataFrame:
    """Key values with at least h rows."""
    return degrees(df, keys).filter(F.col("d") >= h)


def heavy_candidates(df: DataFrame, key: str, k: int) -> DataFrame:
    """The most frequent values by a sketch, for tables too large to count by key. A
    sketch may only raise a bound, so take its upper estimates."""
    return df.agg(F.expr(f"approx_top_k({key}, {k})").alias("t")).select(F.inline("t")).withColumnRenamed("item", key).withColumnRenamed("count", "d")


def degree_histogram(df: DataFrame, keys: list[str]) -> DataFrame:
    """(d, n): how many key values have d rows. Under deletes it still gives the
    maximum, which a maximum alone would not."""
    return degrees(df, keys).groupBy("d").agg(F.count(F.lit(1)).alias("n"))


def multiplicity(df: DataFrame, keys: list[str]) -> DataFrame:
    """One row: the most rows with equal (in-key, out-key) values."""
    return degrees(df, keys).agg(F.max("d").alias("mu"))


def edge_stats(query: JoinQuery, tree: JoinTree, filtered: bool = True) -> dict[str, dict[str, int]]:
    """alias -> size, max degree on the key to its parent, distinct keys, and the most
    equal rows mu over all its attributes. One job for all relations; what is counted of
    kept ones is remembered by their query."""
    known, at = _known(query, tree, filtered)
    if at in known:
        return known[at]
    known[at] = _collected([_edge(query, tree, a, filtered, a) for a in tree.preorder()])
    return known[at]


def _known(query: JoinQuery, tree: JoinTree, filtered: bool = True) -> tuple[dict, tuple]:
    """What is remembered of a query's trees, and this tree's place there."""
    at = (tree.root, filtered, *sorted((a, *k) for a, k in tree.keys.items()))
    return query.__dict__.setdefault("_stats", {}) if all(r.df.is_cached and r.where is None for r in query.rels) else {}, at


def _edge(query: JoinQuery, tree: JoinTree, a: str, filtered: bool, name: str) -> DataFrame:
    pairs = query.narrow(a, filtered).groupBy(*query.attrs[a]).agg(F.count(F.lit(1)).alias("m"))
    d = pairs.groupBy(*tree.keys.get(a, [])).agg(F.sum("m").alias("d"), F.max("m").alias("m"))
    return d.agg(F.lit(name).alias("alias"), F.coalesce(F.sum("d"), F.lit(0)).alias("size"), F.coalesce(F.max("d"), F.lit(0)).alias("most"), F.count(F.lit(1)).alias("keys"), F.coalesce(F.max("m"), F.lit(0)).alias("mu"))


def _collected(parts: list[DataFrame]) -> dict[str, dict[str, int]]:
    return {r.alias: {"size": r["size"], "most": r["most"], "keys": r["keys"], "mu": r["mu"]} for r in reduce(DataFrame.unionByName, parts).collect()}


def stats_of(pairs: list[tuple[JoinQuery, JoinTree]]) -> list[dict[str, dict[str, int]]]:
    """``edge_stats`` of each query and tree, in one job: aliases of the same relation and
    key, in whichever tree, are counted once."""
    likes = [{a: q.like(a, t.keys.get(a, [])) for a in t.preorder()} for q, t in pairs]
    names: dict[tuple, str] = {}
    parts = []
    for (q, t), like in zip(pairs, likes, strict=True):
        for a, x in like.items():
            if x not in names:
                names[x] = str(len(names))
                parts.append(_edge(q, t, a, True, names[x]))
    counted = _collected(parts) if parts else {}
    out = [{a: counted[names[x]] for a, x in like.items()} for like in likes]
    for (q, t), s in zip(pairs, out, strict=True):
        known, at = _known(q, t)
        known[at] = s
    return out


def max_degree_product(tree: JoinTree, stats: dict[str, dict[str, int]]) -> int:
    out = stats[tree.root]["size"]
    for a in tree.preorder()[1:]:
        out *= stats[a]["most"]
    return out


def weight_type(tree: JoinTree, stats: dict[str, dict[str, int]]) -> str:
    """Longs where the largest bound is safe, else exact decimals."""
    return "bigint" if max_degree_product(tree, stats) < LONG_SAFE else "decimal(38,0)"
