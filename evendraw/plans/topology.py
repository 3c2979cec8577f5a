"""Shapes of join queries: acyclicity, rooted trees, and cuts of cyclic ones."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

from .model import JoinQuery, JoinTree, Side


def is_acyclic(attrs: dict[str, list[str]]) -> bool:
    """Ear removal: drop attributes of one relation only, and relations inside others,
    until nothing or a cycle is left."""
    edges = {a: set(x) for a, x in attrs.items()}
    while True:
        before = {a: set(x) for a, x in edges.items()}
        for a in edges:
            edges[a] = {x for x in edges[a] if any(x in edges[b] for b in edges if b != a)}
        for a in list(edges):
            if any(edges[a] <= edges[b] for b in edges if b != a):
                del edges[a]
                break
        if len(edges) <= 1:
            return True
        if edges == before:
            return False


def is_connected(attrs: dict[str, list[str]]) -> bool:
    names = list(attrs)
    seen, todo = {names[0]}, [names[0]]
    while todo:
        a = todo.pop()
        for b in names:
            if b not in seen and set(attrs[a]) & set(attrs[b]):
                seen.add(b)
                todo.append(b)
    return len(seen) == len(names)


def join_tree(query: JoinQuery, root: str | None = None) -> JoinTree:
    """A join tree by a heaviest spanning tree over shared attributes, grown from the
    root; the last relation reached that shares most is the parent, so chains stay
    chains. Raises if the query has no join tree."""
    attrs = {a: set(x) for a, x in query.attrs.items()}
    if not is_connected(query.attrs) or not is_acyclic(query.attrs):
        raise ValueError("the query is cyclic or not connected")
    root = root or query.aliases[0]
    order, parent, keys = [root], {}, {}
    while len(order) < len(attrs):
        best = None
        for c in query.aliases:
            if c in order:
                continue
            for i, p in enumerate(order):
                shared = attrs[c] & attrs[p]
                if shared and (best is None or (len(shared), i) > best[0]):
                    best = ((len(shared), i), c, p, sorted(shared))
        _, c, p, shared = best
        parent[c], keys[c] = p, shared
        order.append(c)
    covered = sum(len(k) for k in keys.values())
    if covered != sum(sum(x in s for s in attrs.values()) - 1 for x in set().union(*attrs.values())):
        raise ValueError("no join tree from this root")
    return JoinTree(root, parent, keys)


@dataclass(frozen=True)
class Cut:
    """A cyclic query made acyclic: kind "relation" takes relations out into the
    residual; kind "condition" drops an equality and tests it on results."""

    kind: str
    name: str
    skeleton: JoinQuery
    residual: tuple[str, ...] = ()
    demoted: tuple[Side, Side] | None = None


def cuts_by_relation(query: JoinQuery, most: int = 2) -> list[Cut]:
    """All valid removals of the fewest relations that break the cycles."""
    for n in range(1, most + 1):
        out = []
        for gone in combinations(query.aliases, n):
            rest = [a for a in query.aliases if a not in gone]
            sub = query.subset(rest)
            if len(rest) > 0 and is_connected(sub.attrs) and is_acyclic(sub.attrs):
                out.append(Cut("relation", "remove " + "+".join(gone), sub, gone))
        if out:
            return out
    return []


def cuts_by_condition(query: JoinQuery) -> list[Cut]:
    """All equalities whose loss makes the query acyclic and leaves it connected."""
    out = []
    for i, eq in enumerate(query.equalities):
        rest = JoinQuery(query.rels, [e for j, e in enumerate(query.equalities) if j != i])
        for side in eq:  # the column stays, as an attribute of its own
            if side not in rest.columns:
                rest.columns[side] = f"own_{side[0]}_{side[1]}"
        rest.__dict__.pop("attrs", None)
        if is_connected(rest.attrs) and is_acyclic(rest.attrs):
            (a, x), (b, y) = eq
            out.append(Cut("condition", f"demote {a}.{x}={b}.{y}", rest, (), eq))
    return out


def trees(query: JoinQuery, roots: list[str] | None = None) -> list[JoinTree]:
    """One join tree for each possible root: the join orders of a walk."""
    out = []
    for r in roots or query.aliases:
        try:
            out.append(join_tree(query, r))
        except ValueError:
            continue
    return out
