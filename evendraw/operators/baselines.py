"""What the samplers are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keep import keep
from ..functions.rng import draw
from ..plans.model import JoinQuery, Rel
from ..plans.topology import join_tree
from . import bounds as bd
from . import stats as st
from .collect import SampleResult, collect, first_k
from .descend import Rng, numbered, position_index, results, walk_by_position, walk_down
from .levels import EXACT, Bounds, weigh


def full_join(query: JoinQuery, hint: str | None = None) -> DataFrame:
    """The whole join, in an order that stays connected, by Spark's own planner; hint:
    broadcast, merge or shuffle_hash for every join."""
    todo = list(query.aliases)
    out = query.narrow(todo.pop(0))
    while todo:
        a = next((x for x in todo if set(query.attrs[x]) & set(out.columns)), todo[0])
        todo.remove(a)
        right = query.narrow(a)
        right = right.hint(hint) if hint else right
        shared = [c for c in query.attrs[a] if c in out.columns]
        out = out.join(right, shared) if shared else out.crossJoin(right)
    return out if query.post is None else query.payload(out, query.post_columns).filter(query.post)


def full_join_sample(query: JoinQuery, k: int, rng: Rng, replace: bool = True) -> DataFrame:
    """Computes the join, then samples it: k hashed ranks into the numbered results, or
    without replacement the k results with the least hashes."""
    joined = full_join(query)
    ids = [F.col(c) for c in results(query)]
    if not replace:
        # the hash stands for the walk's number: the results with the k least
        hashed = keep(joined.withColumn("round", F.lit(0).cast("long")).withColumn("walk", draw(rng.mode, F.lit(rng.seed), *ids)))
        return first_k(hashed, k).drop("round", "walk")
    chunk = F.pmod(F.xxhash64(*ids), F.lit(1024))
    from ..functions.prefix import running_total

    ranked = keep(running_total(joined, [], ids, F.lit(1), "rank", chunk_by=chunk))
    n = ranked.count()
    spark = query.rels[0].df.sparkSession
    if n == 0:
        return ranked
    drawn = numbered(spark, k).withColumn("rank", F.pmod(draw(rng.mode, F.lit(rng.seed), F.col("round"), F.col("walk")), F.lit(n)))
    return drawn.join(ranked, "rank")


def sampled_relations(query: JoinQuery, share: float, rng: Rng) -> JoinQuery:
    """The query over a sample of each relation."""
    rels = [Rel(r.alias, r.df.filter(draw(rng.mode, F.lit(rng.seed), F.lit(r.alias), F.col("rid")) < int(share * 2**52)), r.where) for r in query.rels]
    return JoinQuery(rels, query.equalities)


def naive_pushdown(query: JoinQuery, share: float, rng: Rng) -> DataFrame:
    """Samples of the relations, joined: each result comes with the same probability, but
    results that share a row come together. A negative control."""
    return full_join(sampled_relations(query, share, rng))


def two_way(spark, left: DataFrame, right: DataFrame, on: tuple[str, str]) -> JoinQuery:
    return JoinQuery([Rel("r1", left), Rel("r2", right)], [(("r1", on[0]), ("r2", on[1]))])


def two_way_max_degree(query: JoinQuery, k: int, rng: Rng) -> SampleResult:
    """A row of the first, accepted with its degree over the maximum degree."""
    tree = join_tree(query)
    pos = position_index(query, tree)
    spark = query.rels[0].df.sparkSession
    w0 = st.max_degree_product(tree, pos.stats)
    return collect(k, lambda r, n: walk_by_position(pos, numbered(spark, n, r), rng), w0)


def two_way_weighted(query: JoinQuery, k: int, rng: Rng) -> SampleResult:
    """A row of the first by its degree; nothing is rejected."""
    return by_bounds(query, k, rng, EXACT)


def two_way_hybrid(query: JoinQuery, k: int, rng: Rng, h: int) -> SampleResult:
    """Known degrees for frequent values, a common limit for the rest."""
    tree = join_tree(query)
    stats = st.edge_stats(query, tree)
    return by_bounds(query, k, rng, bd.heavy_light(query, tree, stats, h))


def by_bounds(query: JoinQuery, k: int, rng: Rng, bounds: Bounds, root: str | None = None) -> SampleResult:
    levels = weigh(query, join_tree(query, root), bounds, keep=True)
    # the pass can only lower W0 below the bound of the virtual root, never raise it
    spark = query.rels[0].df.sparkSession
    return collect(k, lambda r, n: walk_down(levels, numbered(spark, n, r), rng), levels.w0)
