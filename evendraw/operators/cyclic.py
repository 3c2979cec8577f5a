"""Cyclic joins: an acyclic skeleton, then the residual with its own rejection."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace as changed
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keep import Scratch, keep
from ..functions.lanes import at_once
from ..functions.prefix import running_total
from ..functions.rng import draw
from ..plans.model import JoinQuery, JoinTree, Rel
from ..plans.topology import Cut, cuts_by_condition, cuts_by_relation, join_tree
from . import stats as st
from .bounds import agm, fractional_cover, max_degree, minimum
from .collect import SampleResult, collect
from .descend import FEW_WALKS, Positions, Rng, few, numbered, position_index, walk_by_position, walk_down
from .explore import pilot, size_estimate
from .levels import EXACT, HOT_MEMBERS, Bounds, join_size, weigh


def held(query: JoinQuery, made: dict[int, DataFrame] | None = None) -> JoinQuery:
    """The query over row ids and join columns alone, kept: statistics, weights and indexes
    read these instead of making a view anew. made: what is kept of each relation. With
    selections the query stays as it is."""
    if query.post is not None or any(r.where is not None for r in query.rels):
        return query
    if all(r.df.is_cached for r in query.rels):
        return query
    made = {} if made is None else made
    wanted: dict[int, set[str]] = {}
    for r in query.rels:
        wanted.setdefault(id(r.df), set()).update(c for a, c in query.columns if a == r.alias)
    for r in query.rels:
        if id(r.df) not in made:
            made[id(r.df)] = r.df if r.df.is_cached else keep(r.df.select("rid", *sorted(wanted[id(r.df)] - {"rid"})))
    out = JoinQuery([Rel(r.alias, made[id(r.df)]) for r in query.rels], query.equalities)
    out.__dict__["columns"] = query.columns
    return out


def residual(query: JoinQuery, cut: Cut) -> list[tuple[DataFrame, list[str], list[str]]]:
    """The relations taken out, in parts: (joined rows, the attributes shared with the
    skeleton, aliases). Relations that share attributes beyond the skeleton's are one
    part; given a skeleton result, parts are chosen apart from each other."""
    skeleton = {x for s in cut.skeleton.attrs.values() for x in s}
    inner = {a: set(query.attrs[a]) - skeleton for a in cut.residual}
    parts: list[list[str]] = []
    for a in cut.residual:
        near = [p for p in parts if any(inner[a] & inner[b] for b in p)]
        parts = [p for p in parts if p not in near] + [[b for p in near for b in p] + [a]]
    out = []
    for part in parts:
        todo = part[1:]
        rows = query.narrow(part[0])
        while todo:  # in an order that stays connected
            a = next(x for x in todo if set(query.attrs[x]) & set(rows.columns))
            todo.remove(a)
            rows = rows.join(query.narrow(a), [c for c in query.attrs[a] if c in rows.columns])
        out.append((rows, sorted({x for a in part for x in query.attrs[a]} & skeleton), part))
    return out


def residual_max(query: JoinQuery, cut: Cut) -> DataFrame:
    """One row m: the most residual rows for one skeleton result; over several parts the
    product of their most."""
    most = None
    for i, (rows, shared, _) in enumerate(residual(query, cut)):
        m = rows.groupBy(*shared).agg(F.count(F.lit(1)).alias("d")).agg(F.coalesce(F.max("d"), F.lit(0)).alias(f"m{i}"))
        most = m if most is None else most.crossJoin(m).select((F.col("m") * F.col(f"m{i}")).alias("m"))  # of one row each
        most = most.withColumnRenamed("m0", "m")
    return most


@dataclass
class CutScore:
    cut: Cut
    m: int
    size: float

    @property
    def score(self) -> float:
        return self.m * self.size


def score_cuts(query: JoinQuery, cuts: list[Cut], estimator: str = "exact", pilots: int = 2_000, seed: int = 7) -> list[CutScore]:
    """M_r and the skeleton's size for each cut: exact, by pilot walks, which cost little
    and are part of a sampler's total time, or by the cover bound of the sizes."""
    most = [residual_max(query, c).select(F.lit(c.name).alias("cut"), F.col("m").cast("long").alias("m")) for c in cuts if c.kind != "condition"]
    m = {r["cut"]: r["m"] for r in union_all(most).collect()} if most else {}  # a row a cut
    trees = [join_tree(c.skeleton) for c in cuts]
    if estimator == "exact":
        sizes = [float(join_size(c.skeleton, t).first()[0]) for c, t in zip(cuts, trees, strict=True)]
    else:
        stats = st.stats_of([(c.skeleton, t) for c, t in zip(cuts, trees, strict=True)])
        if estimator == "cover":
            sizes = [fractional_cover(c.skeleton.attrs, {a: x["size"] for a, x in s.items()}, {a: x["mu"] for a, x in s.items()}) for c, s in zip(cuts, stats, strict=True)]
        else:
            spark, shared = query.rels[0].df.sparkSession, {}
            indexes = [position_index(c.skeleton, t, s, with_degrees=True, shared=shared) for c, t, s in zip(cuts, trees, stats, strict=True)]
            guess = lambda pos: float(size_estimate(pos, pilot(pos, numbered(spark, pilots), Rng(seed))).first()["estimate"] or 0.0)
            sizes = at_once([lambda pos=pos: guess(pos) for pos in indexes])
            for df in shared.values():
                df.unpersist()
    return [CutScore(c, m.get(c.name, 1), size) for c, size in zip(cuts, sizes, strict=True)]


def choose_cut(query: JoinQuery, estimator: str = "walk", conditions: bool = True, **kw) -> Cut:
    """The cut with the least M_r times skeleton size; the first such in name order."""
    cuts = cuts_by_relation(query) + (cuts_by_condition(query) if conditions else [])
    if not cuts:
        raise ValueError("no cut makes the query acyclic")
    return min(score_cuts(query, cuts, estimator, **kw), key=lambda s: (s.score, s.cut.kind != "relation", s.cut.name)).cut


@dataclass
class OrderScore:
    """A walk order: the weight that maximum degrees start from, the size that pilot walks
    along it estimate, and how far off that may be (z = 1.96)."""

    tree: JoinTree
    w0: float
    size: float
    half_width: float

    @property
    def tries(self) -> float:
        """Walks for a result, as estimated."""
        return self.w0 / max(self.size - self.half_width, 1.0)


#: Walks that have to be completed before an estimate's width is believed, and the most
#: walks for them; beyond, the size is counted.
COMPLETED, MOST_PILOTS = 100, 5_000_000


def sure_size(pos: Positions, pilots: int, seed: int) -> tuple[float, float]:
    """(estimate, half width) by pilot walks, ten times as many until enough of them are
    completed: the width of dead walks is nothing, however wrong their estimate."""
    spark, n = pos.query.rels[0].df.sparkSession, min(pilots, MOST_PILOTS)
    whole = reduce(lambda x, y: x & y, [F.col(f"rid_{a}").isNotNull() for a in pos.query.aliases])
    while True:
        walked = keep(pilot(pos, numbered(spark, n), Rng(seed), few(spark, n)))
        done = walked.filter(whole).count()
        if done >= COMPLETED:
            seen = size_estimate(pos, walked).first()
        walked.unpersist()
        if done >= COMPLETED:
            return float(seen["estimate"]), float(seen["half_width"])
        if n >= MOST_PILOTS or pos.stats[pos.tree.root]["size"] == 0:
            return float(join_size(pos.query, pos.tree).first()[0]), 0.0
        n = min(10 * n, MOST_PILOTS)


def orders(query: JoinQuery, cut: Cut, pilots: int = 2_000, seed: int = 7) -> list[OrderScore]:
    """Walk orders of a cut's skeleton, one for each root, by the walks that a result
    takes: the weight they start from over the size that pilot walks surely see."""
    out = []
    for a in cut.skeleton.aliases:
        tree = join_tree(cut.skeleton, a)
        pos = position_index(cut.skeleton, tree, with_degrees=True)
        out.append(OrderScore(tree, float(st.max_degree_product(tree, pos.stats)), *sure_size(pos, pilots, seed)))
        pos.release()
    return sorted(out, key=lambda x: (x.tries, x.tree.root))


def residual_index(query: JoinQuery, cut: Cut) -> tuple[list[tuple[DataFrame, list[str], int]], int]:
    """([(positions of a part's rows by shared key, the key, most rows of one)], M_r). A
    hot key is numbered in chunks."""
    out, m = [], 1
    for rows, shared, part in residual(query, cut):
        most, size = rows.groupBy(*shared).agg(F.count(F.lit(1)).alias("d")).agg(F.coalesce(F.max("d"), F.lit(0)), F.coalesce(F.sum("d"), F.lit(0))).first()
        index = keep(running_total(rows, shared, [F.col(f"rid_{a}") for a in part], F.lit(1), "pos", 1 if most <= HOT_MEMBERS else size // HOT_MEMBERS + 1))
        out.append((index, shared, most))
        m *= most
    return out, m


def residual_step(walks: DataFrame, parts: list[tuple[DataFrame, list[str], int]], rng: Rng) -> DataFrame:
    """For each part a position below its most rows is drawn for each skeleton result; a
    missing one rejects it, so acceptance and the uniform choice are one join on
    (shared key, position)."""
    out = walks
    for i, (index, shared, most) in enumerate(parts):
        pos = F.pmod(draw(rng.mode, F.lit(rng.seed), F.col("round"), F.col("walk"), F.lit(f"residual{i or ''}")), F.lit(max(1, most)))
        out = out.withColumn("pos", pos).join(index, [*shared, "pos"]).drop("pos")
    return out


def weak_bounds(query: JoinQuery, tree: JoinTree, stats: dict) -> Bounds:
    """The weak sampler's bounds: the lesser of the cover's and the degrees' at each key.
    Covers are for chains; elsewhere, and where their start is no lower, degrees serve."""
    product = max_degree(tree, stats)
    if not tree.is_chain() or len(tree.preorder()) < 2:
        return product
    cover = agm(query, tree, stats)
    return minimum(tree, query, product, cover) if cover.root < product.root else product


def skeleton_sampler(skeleton: JoinQuery, tree: JoinTree, method: str, rng: Rng, bounds: Bounds | None = None, indexed: bool = False):
    """(draw(round, n), W0) for the skeleton: "ew" exact weights, "eo" the lesser of
    maximum degrees and covers, "md" maximum degrees, "bound" any given bounds. indexed:
    whole relations are indexed at once, however few walks a round has."""
    spark, stats = skeleton.rels[0].df.sparkSession, None
    if method == "eo":
        stats = st.edge_stats(skeleton, tree)
        bounds = weak_bounds(skeleton, tree, stats)
        method = "md" if bounds.kind == "max_degree" else "bound"
    if method == "md":
        pos = position_index(skeleton, tree, stats)
        if indexed:
            at_once([df.count for df in pos.index.values()])
            return lambda r, n: walk_by_position(pos, numbered(spark, n, r), rng, small=n <= FEW_WALKS), st.max_degree_product(tree, pos.stats)
        return lambda r, n: walk_by_position(pos, numbered(spark, n, r), rng, scratch=few(spark, n)), st.max_degree_product(tree, pos.stats)
    levels = weigh(skeleton, tree, bounds if method == "bound" else EXACT, stats, keep=True)
    if indexed:
        at_once([levels.guide(a).count for a in tree.preorder()])
        return lambda r, n: walk_down(levels, numbered(spark, n, r), rng, small=n <= FEW_WALKS), levels.w0
    return lambda r, n: walk_down(levels, numbered(spark, n, r), rng, few(spark, n)), levels.w0


def sample(query: JoinQuery, k: int, rng: Rng, method: str = "ew", cut: Cut | None = None, root: str | None = None, replace: bool = True, estimator: str = "walk", pilots: int | None = None) -> SampleResult:
    """k results of a cyclic query (an acyclic one is its own skeleton). root "best": the
    order in which a result takes the fewest walks by maximum degrees."""
    return sampler(query, rng, method, cut, root, replace, estimator, pilots)(k)


def sampler(query: JoinQuery, rng: Rng, method: str = "ew", cut: Cut | None = None, root: str | None = None, replace: bool = True, estimator: str = "walk", pilots: int | None = None, indexed: bool = False) -> Callable[[int], SampleResult]:
    """As ``sample``, for samples of several sizes: their weights and indexes are made once.
    Pilots are walked for each, as their number goes with k; what exploration counts of
    whole edges is counted once. indexed: for large samples, or many."""
    spark, made = query.rels[0].df.sparkSession, {}
    query = held(query, made)
    cut = cut and changed(cut, skeleton=held(cut.skeleton, made))
    from ..plans.topology import is_acyclic

    if is_acyclic(query.attrs) and cut is None:
        cut = Cut("none", "acyclic", query)
    cut = cut or choose_cut(query, estimator)
    tree = orders(query, cut)[0].tree if root == "best" else join_tree(cut.skeleton, root)
    ids = [f"rid_{a}" for a in query.aliases]
    if method == "oe":
        from .explore import Explorer, confidence_bounds, trusted

        pos = position_index(cut.skeleton, tree, with_degrees=True)
        extra, counts = _residual_parts(query, cut), {}

        def explored(k: int) -> SampleResult:
            scratch = Scratch(spark)
            n = pilots or max(2_000, k)
            walked = scratch.put(pilot(pos, numbered(spark, n, -1), Rng(rng.seed + 1, rng.mode), few(spark, n)))
            ex = Explorer(cut.skeleton, tree, rng, trusted(confidence_bounds(pos, walked), scratch), scratch, counts=counts)
            return ex.run(lambda base, w0: _rounds(query, cut, base, w0, k, rng, replace, ids, extra))

        return explored
    draw_skeleton, w0 = skeleton_sampler(cut.skeleton, tree, method, rng, indexed=indexed)
    extra = _residual_parts(query, cut)
    return lambda k: _rounds(query, cut, draw_skeleton, w0, k, rng, replace, ids, extra)


def _residual_parts(query: JoinQuery, cut: Cut) -> tuple[list, int] | None:
    return residual_index(query, cut) if cut.kind == "relation" else None


def _rounds(query, cut, base, w0, k, rng, replace, ids, extra) -> SampleResult:
    if cut.kind == "relation":
        parts, m = extra
        one, w = lambda r, n: residual_step(base(r, n), parts, rng), w0 * m
    elif cut.kind == "condition":
        (a, x), (b, y) = cut.demoted
        left, right = cut.skeleton.columns[(a, x)], cut.skeleton.columns[(b, y)]
        one, w = lambda r, n: base(r, n).filter(F.col(left) == F.col(right)), w0
    else:
        one, w = base, w0
    if query.post is not None:
        kept = one
        one = lambda r, n: query.payload(kept(r, n), query.post_columns).filter(query.post)
    empty = lambda: int(join_size(cut.skeleton, join_tree(cut.skeleton)).first()[0]) == 0
    out = collect(k, one, w, 0.05 if cut.kind != "none" else None, replace, ids, is_empty=empty)
    out.extra |= {"cut": cut.name}
    return out


def wedge(edges: DataFrame, k: int, rng: Rng) -> SampleResult:
    """Uniform wedges (two edges that share their middle) of an edge table (src, dst, rid)."""
    from ..plans.model import Rel

    q = JoinQuery([Rel("A", edges), Rel("B", edges)], [(("A", "dst"), ("B", "src"))])
    return sample(q, k, rng)


def path4(edges: DataFrame, k: int, rng: Rng) -> SampleResult:
    """Uniform paths of four vertices."""
    from ..plans.model import Rel

    q = JoinQuery([Rel("A", edges), Rel("B", edges), Rel("C", edges)], [(("A", "dst"), ("B", "src")), (("B", "dst"), ("C", "src"))])
    return sample(q, k, rng)


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)
