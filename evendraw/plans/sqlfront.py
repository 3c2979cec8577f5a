"""A SQL front: a FROM list and a conjunction over temporary views -> a join query."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import JoinQuery, Rel

_SHAPE = re.compile(r"^\s*select\s+(?P<what>.+?)\s+from\s+(?P<rels>.+?)(?:\s+where\s+(?P<cond>.+?))?\s*;?\s*$", re.I | re.S)
_EQ = re.compile(r"^\s*(\w+)\.(\w+)\s*=\s*(\w+)\.(\w+)\s*$")


def parse(spark: SparkSession, sql: str, views: dict[str, DataFrame] | None = None) -> tuple[JoinQuery, list[tuple[str, str]]]:
    """(query, selected columns). Conditions on one alias are selections, equalities of
    two columns join, and any other condition is tested on results. Relations without a
    row id are refused."""
    m = _SHAPE.match(sql)
    if not m:
        raise ValueError("expected: select columns from relations where conditions")
    frames, order = {}, []
    for item in m["rels"].split(","):
        parts = [p for p in item.split() if p.lower() != "as"]
        name, alias = parts[0], parts[-1]
        df = (views or {}).get(name)
        df = spark.table(name) if df is None else df
        if "rid" not in df.columns:
            raise ValueError(f"{name} has no column rid")
        frames[alias] = df
        order.append(alias)
    joins, where, post, post_columns = [], {}, None, []
    for cond in re.split(r"\s+and\s+(?![^()]*\))", m["cond"] or "", flags=re.I):
        if not cond.strip():
            continue
        eq = _EQ.match(cond)
        if eq and eq[1] in frames and eq[3] in frames and eq[1] != eq[3]:
            joins.append(((eq[1], eq[2]), (eq[3], eq[4])))
            continue
        used = sorted({(a, c) for a, c in re.findall(r"\b(\w+)\.(\w+)\b", cond) if a in frames})
        aliases = {a for a, _ in used}
        if len(aliases) == 1:
            e = F.expr(re.sub(rf"\b{next(iter(aliases))}\.", "", cond))
            a = next(iter(aliases))
            where[a] = e if a not in where else where[a] & e
        else:
            e = F.expr(re.sub(r"\b(\w+)\.(\w+)\b", lambda x: f"{x[1]}_{x[2]}" if x[1] in frames else x[0], cond))
            post = e if post is None else post & e
            post_columns += [u for u in used if u not in post_columns]
    query = JoinQuery([Rel(a, frames[a], where.get(a)) for a in order], joins, post, post_columns)
    query.validate()
    what = [] if m["what"].strip() == "*" else [tuple(x.strip().split(".")) for x in m["what"].split(",")]
    return query, what


def sample(spark: SparkSession, sql: str, k: int, method: str = "ew", seed: int = 1, mode: str = "xx", views: dict[str, DataFrame] | None = None) -> DataFrame:
    """k uniform, independent results of a SQL join, with its selected columns."""
    from ..operators import cyclic
    from ..operators.descend import Rng

    query, what = parse(spark, sql, views)
    out = cyclic.sample(query, k, Rng(seed, mode), method)
    return query.payload(out.df, what).select("round", "walk", *[f"{a}_{c}" for a, c in what]) if what else out.df
