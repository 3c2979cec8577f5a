"""Selections and other conditions on a sampled join."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.model import JoinQuery
from ..plans.topology import join_tree
from . import stats as st
from .collect import SampleResult, collect
from .descend import Rng, numbered, position_index, walk_by_position
from .levels import join_size


def push(query: JoinQuery, **where: Column) -> JoinQuery:
    """Selections filter their relations before anything else: always right for exact
    weights, where the pass then reads less."""
    return query.filtered(**where)


def in_walk(query: JoinQuery, where: dict[str, Column], k: int, rng: Rng, root: str | None = None) -> SampleResult:
    """Maximum-degree walks over the unfiltered index; a row that fails its selection
    rejects the walk, and results that pass keep probability 1/W0. No filtered copy
    of the index is needed. A selection on the root filters the root at once."""
    tree = join_tree(query, root)
    top = {a: w for a, w in where.items() if a == tree.root}
    pos = position_index(query.filtered(**top), tree)
    spark = query.rels[0].df.sparkSession
    passing = {a: query.rel[a].df.filter(w).select(F.col("rid").alias(f"rid_{a}")) for a, w in where.items() if a not in top}

    def one(r: int, n: int) -> DataFrame:
        out = walk_by_position(pos, numbered(spark, n, r), rng)
        for a, ok in passing.items():
            out = out.join(ok, f"rid_{a}", "left_semi")
        return out

    return collect(k, one, st.max_degree_product(tree, pos.stats))


def prefer_push(selectivity: float, method: str) -> bool:
    """Push where weights are computed anyway, or where few rows pass."""
    return method in ("ew", "oe", "bound") or selectivity < 0.3


def theta(query: JoinQuery, condition: Column, columns: list[tuple[str, str]]) -> JoinQuery:
    """Adds a condition that is no equality, over columns alias_column; it is tested on
    results, and acceptance shrinks by its selectivity."""
    both = condition if query.post is None else query.post & condition
    return JoinQuery(query.rels, query.equalities, both, list(dict.fromkeys([*query.post_columns, *columns])))


def selectivity(query: JoinQuery, chosen: JoinQuery, root: str | None = None) -> DataFrame:
    """One row: results with the selections, and without."""
    a = join_size(chosen, join_tree(chosen, root)).withColumnRenamed("join_size", "with_predicate")
    return a.crossJoin(join_size(query, join_tree(query, root)).withColumnRenamed("join_size", "without"))
