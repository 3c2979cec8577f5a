"""Pipeline stages: an operator's decisions applied to a table of documents.

Rows are matched by a key: doc_id where ids are unique and present, else a row
number in order of ids, written with the documents first. The key's column has a name
that no column of the documents has, so every column comes back as it was.

Cases, for all stages: null, empty and blank texts are documents without words:
language identification drops them (no text evidence), the exact and near stages keep
one row of each group of equal ones, decontamination leaves them as they are, and the
mixture never takes them. Very long texts are read whole. Rows that repeat an id, or
have none, are rows of their own; of a group's rows with equal ids one stays. Ties are
broken by id, then by the row number. An empty table gives an empty table with the same
columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import decontaminate, exact_dedup, language_id, mixing, simhash
from .workspace import Workspace


def keyed(docs: DataFrame, ws: Workspace, id_col: str = "doc_id") -> tuple[DataFrame, str]:
    """The documents with a key, and its column's name."""
    key = mixing.fresh("__row", docs.columns)
    ids = docs.select(F.col(id_col).cast("long").alias("k"))
    if ids.groupBy("k").count().filter("k is null or count > 1").isEmpty():
        return docs.withColumn(key, F.col(id_col).cast("long")), key
    return ws.put("keyed", docs.orderBy(id_col).withColumn(key, F.monotonically_increasing_id())), key


def without(rows: DataFrame, key: str, dropped: DataFrame, ws: Workspace, columns: list[str]) -> DataFrame:
    """rows whose key is not in dropped. The dropped keys are written first, so that
    a small list is broadcast by its known size and the texts stay in place."""
    gone = ws.put("dropped", dropped.select(F.col(dropped.columns[0]).alias(key)).distinct())
    return rows.join(gone, key, "left_anti").select(*[f"`{c}`" for c in columns])


def by_language(docs: DataFrame, wanted: list[str] | None = None) -> DataFrame:
    """Drops documents whose language is none, or none of the wanted ones."""
    ws = Workspace(docs.sparkSession)
    rows, key = keyed(docs, ws)
    found = language_id.documents_language(rows, wanted, id_col=key, ws=ws)
    return without(rows, key, found.filter("not accepted").select("doc_id"), ws, docs.columns)


def exact(docs: DataFrame) -> DataFrame:
    """Keeps one row of each group of equal texts, that with the largest id."""
    ws = Workspace(docs.sparkSession)
    rows, key = keyed(docs, ws)
    return without(rows, key, exact_dedup.exact_groups(rows, id_col=key).filter("not kept").select("doc_id"), ws, docs.columns)


def near(docs: DataFrame) -> DataFrame:
    """Keeps the document with the smallest id of each group of near duplicates: texts
    with close fingerprints, or with five-word shingles of similarity 0.8 or more."""
    ws = Workspace(docs.sparkSession)
    rows, key = keyed(docs, ws)
    return without(rows, key, simhash.similar_groups(rows, id_col=key).filter("doc_id <> component_id").select("doc_id"), ws, docs.columns)


def clean_of_benchmark(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Cuts benchmark passages out of the texts; every document stays."""
    out = decontaminate.removed(docs, benchmark)
    return out.withColumn("n_chars", F.char_length("text").cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in docs.columns else out


def mix(docs: DataFrame) -> DataFrame:
    """The training order: a row for each copy taken, range-sorted by position."""
    return mixing.training_order(docs)
