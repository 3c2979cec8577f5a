"""Reverse sampling along foreign keys: a uniform row of the source relation decides
the whole result, since every other relation is reached by its primary key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import draw
from ..plans.model import JoinQuery
from . import stats as st
from .collect import SampleResult
from .descend import Rng, numbered, position_index
from ..plans.topology import join_tree


def foreign_keys(query: JoinQuery) -> DataFrame:
    """A row for each pair of relations that share an attribute: whether it is a key of
    the first, and how many rows of the second find no row there."""
    parts = []
    for a in query.aliases:
        for b in query.aliases:
            shared = sorted(set(query.attrs[a]) & set(query.attrs[b]))
            if a == b or not shared:
                continue
            one, two = query.narrow(a), query.rel[b].df
            unique = one.groupBy(*shared).agg(F.count(F.lit(1)).alias("c")).agg(F.coalesce(F.max("c") <= 1, F.lit(True)).alias("is_key"))
            lost = query.narrow(b).join(one, shared, "left_anti").agg(F.count(F.lit(1)).alias("dangling"))
            nulls = two.agg(F.count(F.lit(1)).alias("n")).crossJoin(query.narrow(b).agg(F.count(F.lit(1)).alias("m"))).select((F.col("n") - F.col("m")).alias("nulls"))
            parts.append(unique.crossJoin(lost).crossJoin(nulls).select(F.lit(a).alias("to_rel"), F.lit(b).alias("from_rel"), "is_key", "dangling", "nulls"))
    from functools import reduce

    return reduce(DataFrame.unionByName, parts)


def applicable(query: JoinQuery) -> tuple[bool, str, str | None]:
    """(yes, reason, source): some relation must reach all others by foreign keys that
    are sound."""
    links = [r for r in foreign_keys(query).collect()]
    good = {(r.from_rel, r.to_rel) for r in links if r.is_key and not r.dangling and not r.nulls}
    for source in query.aliases:
        seen, todo = {source}, [source]
        while todo:
            x = todo.pop()
            for f, t in good:
                if f == x and t not in seen:
                    seen.add(t)
                    todo.append(t)
        if len(seen) == len(query.aliases) and _tree_edges(query, source, good):
            return True, "foreign keys lead from the source to every relation", source
    return False, "no relation reaches all others along sound foreign keys", None


def _tree_edges(query: JoinQuery, source: str, good: set) -> bool:
    try:
        tree = join_tree(query, source)
    except ValueError:
        return False
    return all((p, c) in good for c, p in tree.parent.items())


def sample(query: JoinQuery, source: str, k: int, rng: Rng) -> SampleResult:
    """k draws of the source's rows by dense position, then a key lookup a relation; the
    draws are the small side of every join."""
    tree = join_tree(query, source)
    stats = st.edge_stats(query, tree)
    n = stats[source]["size"]
    spark = query.rels[0].df.sparkSession
    alone = query.subset([source])
    from ..plans.model import JoinTree

    pos = position_index(alone, JoinTree(source, {}, {}), {source: stats[source]})
    out = numbered(spark, k).withColumn("pos", F.pmod(draw(rng.mode, F.lit(rng.seed), F.col("round"), F.col("walk"), F.lit(source)), F.lit(max(1, n)))).join(pos.index[source], "pos").drop("pos")
    for a in tree.preorder()[1:]:
        out = out.join(query.narrow(a), tree.keys[a])
    return SampleResult(out, k, k, n)
