"""Upper bounds on the number of results below a key, cheaper than exact weights.

All give B for each edge with B >= the sum of the children's weights, so every
result keeps probability 1/W0. Cover bounds depend on the key only through a degree;
taking a whole relation's size as a constant weight of every tuple would break the
rule, and multiplicities of equal rows are factors, as our relations are bags."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.numeric import big
from ..plans.model import JoinQuery, JoinTree
from . import stats as st
from .levels import Bounds, Levels, weigh


def max_degree(tree: JoinTree, stats: dict) -> Bounds:
    """B = product of the maximum degrees on the edges from there down: constants, no
    set-up. Used by the position walk, and as a weight for comparisons."""
    const: dict[str, int] = {}
    for a in tree.postorder():
        if a != tree.root:
            w = stats[a]["most"]
            for g in tree.children(a):
                w *= const[g]
            const[a] = w
    root = stats[tree.root]["size"]
    for g in tree.children(tree.root):
        root *= const[g]
    return Bounds("max_degree", const=const, root=root)


def chain_of(tree: JoinTree) -> list[str]:
    if not tree.is_chain():
        raise ValueError("this bound is for chains")
    return tree.preorder()


def agm_chain(sizes: list[int]) -> tuple[int, list[int]]:
    """(bound, cover): the least product of sizes over sets of relations with both ends
    and one of every two neighbours."""
    n = len(sizes)
    if n == 0:
        return 1, []
    best: dict[bool, tuple[int, list[int]]] = {True: (sizes[0], [0])}
    for i in range(1, n):
        new: dict[bool, tuple[int, list[int]]] = {}
        value, cover = min(best.values())
        new[True] = (value * sizes[i], [*cover, i])
        if True in best and i < n - 1:
            new[False] = best[True]
        best = new
    return best[True]


def packing(attrs: dict[str, list[str]], cost: dict[str, float]) -> tuple[float, dict[str, float]]:
    """The largest sum of attribute weights of which no relation holds more than its
    cost, and the relations' shadow prices: the cheapest fractional cover, by the
    simplex method with the lowest index first, which cannot cycle."""
    rows, cols = list(attrs), sorted({x for s in attrs.values() for x in s})
    n = len(cols)
    table = [[float(x in attrs[a]) for x in cols] + [float(i == j) for j in range(len(rows))] + [cost[a]] for i, a in enumerate(rows)]
    gain = [1.0] * n + [0.0] * (len(rows) + 1)
    basis = [n + i for i in range(len(rows))]
    while (enter := next((j for j in range(n + len(rows)) if gain[j] > 1e-12), None)) is not None:
        ratios = [(row[-1] / row[enter], basis[i], i) for i, row in enumerate(table) if row[enter] > 1e-12]
        if not ratios:
            break
        leave = min(ratios)[2]
        pivot = [x / table[leave][enter] for x in table[leave]]
        table = [pivot if i == leave else [x - row[enter] * y for x, y in zip(row, pivot, strict=True)] for i, row in enumerate(table)]
        gain = [x - gain[enter] * y for x, y in zip(gain, pivot, strict=True)]
        basis[leave] = enter
    return -gain[-1], {a: -gain[n + i] for i, a in enumerate(rows)}


def fractional_cover(attrs: dict[str, list[str]], sizes: dict[str, int], multiplicity: dict[str, int] | None = None) -> float:
    """The least product of sizes ** weight over fractional edge covers: a bound on any
    query's size, cyclic or not, with relations of any number of attributes. Relations
    that repeat rows count with their distinct rows and the most equal ones."""
    if any(n == 0 for n in sizes.values()):
        return 0.0
    value, _ = packing(attrs, {a: math.log(n) for a, n in sizes.items()})
    return math.exp(value) * math.prod((multiplicity or {}).values())


def agm(query: JoinQuery, tree: JoinTree, stats: dict) -> Bounds:
    """Cover bound by tuple: for the chosen cover, the rest of the cover's sizes below,
    the multiplicities of the relations not in it, and the key's own degree where the
    next relation is in it."""
    chain = chain_of(tree)
    value, cover = agm_chain([stats[a]["size"] for a in chain])
    chosen = {chain[i] for i in cover}
    factor = {a: stats[a]["size"] if a in chosen else stats[a]["mu"] for a in chain}
    table, const = {}, {}
    rest = 1
    for a in reversed(chain[1:]):
        if a in chosen:
            d = st.degrees(query.narrow(a), tree.keys[a])
            table[a] = d.select(*tree.keys[a], (F.col("d") * big(rest)).cast("decimal(38,0)").alias(f"B_{a}"))
        else:
            const[a] = rest * stats[a]["mu"]
        rest *= factor[a]
    root = 1
    for a in chain:
        root *= factor[a]
    return Bounds("agm", table, const, root)


def heavy_light(query: JoinQuery, tree: JoinTree, stats: dict, h: int | None = None) -> Bounds:
    """Degrees of heavy values (at least h rows) are known, others are below h (by default
    the least that leaves few heavy values). The
    bound of a key adds what its light children can reach and, over all heavy values
    that its children can meet, what those reach. Heavy tables have at most size/h
    rows."""
    chain, h = chain_of(tree), h or default_threshold(query, tree)
    light, table, const = 1, {}, {}  # light: bound of a tuple of a whose next value is light
    over_heavy = 0  # sum of bounds over heavy next values of a
    for i in reversed(range(1, len(chain))):
        a = chain[i]
        often = st.heavy(query.narrow(a), tree.keys[a], h)
        bound = lambda d, light=light, over=over_heavy, mu=stats[a]["mu"]: d * big(light) + big(mu * over)
        table[a] = often.select(*tree.keys[a], bound(F.col("d").cast("decimal(20,0)")).cast("decimal(38,0)").alias(f"B_{a}"))
        const[a] = min(h - 1, stats[a]["most"]) * light + stats[a]["mu"] * over_heavy
        over_heavy = int(table[a].agg(F.coalesce(F.sum(f"B_{a}"), F.lit(0))).first()[0])
        light = const[a]
    first = chain[0]
    # at the root: exact degrees of its keys would be a full pass; sizes bound it
    root = stats[first]["size"] * light + (over_heavy * _root_mu(query, tree, first, stats) if over_heavy else 0)
    return Bounds("heavy_light", table, const, root)


def _root_mu(query: JoinQuery, tree: JoinTree, first: str, stats: dict) -> int:
    """Most rows of the root with one next value."""
    return st.degrees(query.narrow(first), tree.keys[tree.children(first)[0]]).agg(F.max("d")).first()[0] or 0


def default_threshold(query: JoinQuery, tree: JoinTree, heavy_rows: int = 10_000) -> int:
    """The least h that leaves at most heavy_rows heavy values in every relation."""
    h = 2
    for a in tree.preorder()[1:]:
        hist = st.degree_histogram(query.narrow(a), tree.keys[a])
        total = 0
        for r in hist.orderBy(F.desc("d")).toLocalIterator():  # a row for each distinct degree
            total += r["n"]
            if total > heavy_rows:
                h = max(h, r["d"] + 1)
                break
    return h


def minimum(tree: JoinTree, query: JoinQuery, one: Bounds, two: Bounds) -> Bounds:
    """The lesser of two valid bounds at every key; it is valid again, as the sum of
    minima is at most the minimum of sums."""
    table, const = {}, {}
    for a in tree.preorder()[1:]:
        b = f"B_{a}"
        pair = [x for x in (one, two) if a in x.table]
        if not pair:
            const[a] = min(x.const[a] for x in (one, two) if a in x.const)
            continue
        keys = query.narrow(a).select(*tree.keys[a]).distinct()
        for i, x in enumerate((one, two)):
            if a in x.table:
                keys = keys.join(x.table[a].withColumnRenamed(b, f"_{i}"), tree.keys[a], "left")
                if a in x.const:
                    keys = keys.withColumn(f"_{i}", F.coalesce(F.col(f"_{i}").cast("decimal(38,0)"), big(x.const[a])))
            else:
                keys = keys.withColumn(f"_{i}", big(x.const[a]))
        table[a] = keys.select(*tree.keys[a], F.least(F.col("_0").cast("decimal(38,0)"), F.col("_1").cast("decimal(38,0)")).alias(b))
    return Bounds("minimum", table, const, min(one.root, two.root))


def heavy_light_3(n1: int, n2_heavy: int, n3_heavy: int, h: int) -> int:
    """The closed form for three relations in a chain: results through a heavy value of
    the last join, of the first only, and through light values only."""
    return n1 * n3_heavy + n1 * n2_heavy * h + n1 * h * h


def check(levels: Levels) -> DataFrame:
    """(alias, violations): keys whose bound is below their children's total weight,
    and the root against W0. Valid bounds have none."""
    spark = levels.rows[levels.tree.root].sparkSession
    out = spark.createDataFrame([(levels.tree.root, int(levels.bounds.root is not None and levels.total > levels.bounds.root))], "alias string, violations long")
    for a in levels.tree.preorder():
        for g in levels.tree.children(a):
            bad = levels.rows[a].agg(F.count(F.when(F.col(f"B_{g}") < F.col(f"T_{g}"), 1)).alias("violations")).select(F.lit(g).alias("alias"), "violations")
            out = out.unionByName(bad)
    return out


def repair(levels: Levels) -> Levels:
    """Raises every bound below its children's weight to that weight, bottom-up."""
    table = {}
    for a in levels.tree.preorder():
        for g in levels.tree.children(a):
            keys = levels.tree.keys[g]
            table[g] = levels.rows[a].groupBy(*keys).agg(F.max(F.greatest(f"B_{g}", f"T_{g}")).alias(f"B_{g}"))
    raised = Bounds(f"{levels.bounds.kind} repaired", table, {}, levels.bounds.root)
    out = weigh(levels.query, levels.tree, raised, levels.stats, wtype=levels.wtype)
    return out if check(out).agg(F.sum("violations")).first()[0] == 0 else repair(out)


def tighten(bounds: Bounds, visited: DataFrame, alias: str, keys: list[str]) -> Bounds:
    """Self-improvement: at visited keys the children's total weight T (columns keys, T)
    replaces a larger bound; between rounds only, as a round's weights are frozen."""
    b = f"B_{alias}"
    seen = visited.groupBy(*keys).agg(F.min("T").cast("decimal(38,0)").alias("_T"))
    old = bounds.table.get(alias)
    if old is None:
        base = big(bounds.const[alias])
        new = seen.select(*keys, F.least(F.col("_T"), base).alias(b))
    else:
        low = F.least(F.coalesce(F.col(b).cast("decimal(38,0)"), big(bounds.const[alias]) if alias in bounds.const else F.col("_T")), F.coalesce("_T", F.col(b).cast("decimal(38,0)")))
        new = old.join(seen, keys, "full").select(*keys, low.alias(b))
    return Bounds(bounds.kind, {**bounds.table, alias: new}, bounds.const, bounds.root)
