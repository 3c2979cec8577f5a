"""Join queries: relations, equalities and the attributes they make."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Side = tuple[str, str]


@dataclass(frozen=True)
class Rel:
    """A relation under an alias: a DataFrame with a unique column rid, and a filter."""

    alias: str
    df: DataFrame
    where: Column | None = None


@dataclass
class JoinQuery:
    """Relations joined by equalities of columns. Columns that are made equal are one
    attribute a0, a1, ...; relations are joined wherever they share attributes.
    post: a condition over attributes and columns alias_column named in post_columns,
    tested on results."""

    rels: list[Rel]
    equalities: list[tuple[Side, Side]]
    post: Column | None = None
    post_columns: list[Side] = field(default_factory=list)

    @cached_property
    def rel(self) -> dict[str, Rel]:
        return {r.alias: r for r in self.rels}

    @property
    def aliases(self) -> list[str]:
        return [r.alias for r in self.rels]

    @cached_property
    def columns(self) -> dict[Side, str]:
        """(alias, column) -> attribute."""
        root: dict[Side, Side] = {}

        def find(s: Side) -> Side:
            while root.setdefault(s, s) != s:
                s = root[s]
            return s

        for a, b in self.equalities:
            x, y = find(a), find(b)
            if x != y:
                root[y] = x
        names: dict[Side, str] = {}
        return {s: names.setdefault(find(s), f"a{len(names)}") for s in list(root)}

    @cached_property
    def attrs(self) -> dict[str, list[str]]:
        """alias -> its attributes."""
        out: dict[str, list[str]] = {a: [] for a in self.aliases}
        for (alias, _), attr in self.columns.items():
            if attr not in out[alias]:
                out[alias].append(attr)
        return out

    def validate(self) -> None:
        for alias, column in self.columns:
            if alias not in self.rel:
                raise ValueError(f"no relation {alias}")
            if column not in self.rel[alias].df.columns:
                raise ValueError(f"{alias} has no column {column}")
        for r in self.rels:
            if "rid" not in r.df.columns:
                raise ValueError(f"{r.alias} has no row id")

    def sides(self, alias: str) -> dict[str, list[str]]:
        """attribute -> its columns."""
        by_attr: dict[str, list[str]] = {}
        for (a, column), attr in self.columns.items():
            if a == alias:
                by_attr.setdefault(attr, []).append(column)
        return by_attr

    def like(self, alias: str, keys: list[str]) -> tuple:
        """Equal for aliases of one relation with the same selection, columns and key."""
        r, cols = self.rel[alias], {x: tuple(sorted(c)) for x, c in self.sides(alias).items()}
        return id(r.df), id(r.where), tuple(sorted(cols.values())), tuple(sorted(cols[k] for k in keys))

    def narrow(self, alias: str, filtered: bool = True) -> DataFrame:
        """rid_alias and the attributes; null keys match nothing and go, and so do rows
        whose columns of one attribute differ."""
        r = self.rel[alias]
        df = r.df.filter(r.where) if filtered and r.where is not None else r.df
        by_attr = self.sides(alias)
        for cols in by_attr.values():
            df = df.filter(F.col(cols[0]).isNotNull())
            for other in cols[1:]:
                df = df.filter(F.col(other) == F.col(cols[0]))
        return df.select(F.col("rid").alias(f"rid_{alias}"), *[F.col(cols[0]).alias(attr) for attr, cols in by_attr.items()])

    def subset(self, aliases: Iterable[str]) -> JoinQuery:
        """The query over some of its relations; attributes keep their names."""
        keep = set(aliases)
        sub = JoinQuery([r for r in self.rels if r.alias in keep], self.equalities)
        sub.__dict__["columns"] = {s: a for s, a in self.columns.items() if s[0] in keep}
        return sub

    def filtered(self, **where: Column) -> JoinQuery:
        """With selections on relations, by alias."""
        rels = [Rel(r.alias, r.df, w if r.where is None else r.where & w) if (w := where.get(r.alias)) is not None else r for r in self.rels]
        return JoinQuery(rels, self.equalities, self.post, self.post_columns)

    def payload(self, sample: DataFrame, columns: list[Side], few: bool = False) -> DataFrame:
        """Adds columns alias_column to a sample by its row ids; the sample is the small side.
        few: so small that it goes to the relations, which are not moved."""
        out = sample
        for alias in dict.fromkeys(a for a, _ in columns):
            wanted = [c for a, c in columns if a == alias]
            wide = self.rel[alias].df.select(F.col("rid").alias(f"rid_{alias}"), *[F.col(c).alias(f"{alias}_{c}") for c in wanted])
            out = (F.broadcast(out) if few else out).join(wide, f"rid_{alias}")
        return out


@dataclass(frozen=True)
class JoinTree:
    """A rooted tree of aliases; keys[c] are the attributes a child shares with its parent."""

    root: str
    parent: dict[str, str]
    keys: dict[str, list[str]]

    def children(self, alias: str) -> list[str]:
        return [c for c, p in self.parent.items() if p == alias]

    def preorder(self) -> list[str]:
        out, todo = [], [self.root]
        while todo:
            a = todo.pop()
            out.append(a)
            todo += reversed(self.children(a))
        return out

    def postorder(self) -> list[str]:
        return self.preorder()[::-1]

    def is_chain(self) -> bool:
        return all(len(self.children(a)) <= 1 for a in self.preorder())

    def below(self, alias: str) -> list[str]:
        return [alias, *[x for c in self.children(alias) for x in self.below(c)]]
