"""Secret scans over an incremental blob ledger, native.

Every text is a blob named by its SHA-256, whatever rows or paths hold it. The
ledger lists which blobs were scanned by which rule version and what was found; a
run scans only pairs of blob and rule version that it lacks, each distinct blob
once, and joins the ledger's findings back to all rows.

The ledger is a table in the shared folder, a folder for each rule version, to which runs
append. Blobs meet in one shuffle by name, copies collapse before it, and the anti-join
against the ledger and the scan follow without another one.

Cases: null counts as empty; repeated rows are rows of their own with the same
findings; an empty table gives an empty result; extra columns are dropped.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .spans import add_spans, joined_spans
from .workspace import Workspace

# The kinds' patterns.
ASSIGN_HEAD = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?"""
ASSIGN = ASSIGN_HEAD + r"[A-Za-z0-9+/_.=-]+"
ACCESS = r"AKIA[A-Z0-9]{16,}+"
HEX = r"[0-9a-f]{24,}+"
PEM = r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"
JWT = r"\beyJ[A-Za-z0-9_-]{10,}+\.[A-Za-z0-9_-]{10,}+\.[A-Za-z0-9_-]{10,}+"
FORGE = r"\bgh[pousr]_[A-Za-z0-9]{36,}+"

BASE_KINDS, ADDED_KINDS = ("assign", "access", "hex"), ("pem", "jwt", "forge")
RULE_VERSION = 1


def _value(m: Column) -> Column:
    return F.regexp_extract(m, ASSIGN_HEAD + r"([A-Za-z0-9+/_.=-]+)", 1)


def _rules(t: Column) -> dict[str, tuple]:
    always = lambda m: F.lit(True)
    return {
        "assign": (t.rlike(ASSIGN), ASSIGN, lambda m: F.char_length(_value(m)) >= 6),
        "access": (F.contains(t, F.lit("AKIA")), ACCESS, always),
        "hex": (t.rlike(HEX), HEX, always),
        "pem": (F.contains(t, F.lit("-----BEGIN")), PEM, always),
        "jwt": (F.contains(t, F.lit("eyJ")), JWT, always),
        "forge": (F.contains(t, F.lit("gh")) & t.rlike(FORGE), FORGE, always),
    }


def named_blobs(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.sha2(text, 256).alias("blob"), text.alias("text"))


def scan_blobs(blobs: DataFrame, version: int = RULE_VERSION) -> DataFrame:
    """blobs (blob, text) -> ledger rows (blob, version, and spans without texts
    for each kind)."""
    kinds = (*BASE_KINDS, *ADDED_KINDS)
    found = add_spans(blobs, "text", _rules(F.col("text")))
    return found.select("blob", F.lit(version).alias("version"), *[F.transform(k, lambda z: F.struct(z["s"].alias("s"), z["e"].alias("e"))).alias(k) for k in kinds])


def update_ledger(docs: DataFrame, ledger: DataFrame | None = None, version: int = RULE_VERSION, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """The ledger rows that this version lacks for the texts of docs."""
    blobs = named_blobs(docs, text_col, id_col).groupBy("blob").agg(F.first("text").alias("text"))
    if ledger is not None:
        blobs = blobs.join(ledger.filter(F.col("version") == version).select("blob"), "blob", "left_anti")
    return scan_blobs(blobs, version)


class Ledger:
    """The table of scanned pairs of blob and rule version. Without a path it lives as
    long as the session's scratch tables."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path = spark, path or f"{Workspace(spark).root}/ledger"
        self.started = path is not None

    def read(self, version: int) -> DataFrame | None:
        """The rows of a rule version; None if the ledger has not been begun."""
        if not self.started:
            return None
        return self.spark.read.schema(scan_blobs(self._blank()).schema).parquet(self.path).filter(F.col("version") == version)

    def _blank(self) -> DataFrame:
        return self.spark.createDataFrame([], "blob string, text string")

    def scan(self, docs: DataFrame, version: int = RULE_VERSION, **kw) -> DataFrame:
        """Scans what the ledger lacks of the texts of docs, appends it and returns it."""
        run = f"{self.path}/run={uuid.uuid4().hex}"
        schema = scan_blobs(self._blank()).schema
        update_ledger(docs, self.read(version), version, **kw).write.parquet(run)
        self.started = True
        return self.spark.read.schema(schema).parquet(run)


def findings(docs: DataFrame, ledger: Ledger | None = None, version: int = RULE_VERSION, text_col: str = "text", id_col: str = "doc_id") -> tuple[DataFrame, DataFrame]:
    """(one row per row of docs with its spans, the ledger rows that this run added)."""
    ledger = ledger or Ledger(docs.sparkSession)
    new = ledger.scan(docs, version, text_col=text_col, id_col=id_col)
    kinds = (*BASE_KINDS, *ADDED_KINDS)
    hits = ledger.read(version).filter(" or ".join(f"size({k}) > 0" for k in kinds)).select("blob", *kinds)
    rows = named_blobs(docs, text_col, id_col).select("doc_id", "blob").join(hits, "blob", "left")
    none = F.array().cast("array<struct<s:bigint,e:bigint>>")
    return rows.select("doc_id", "blob", *[F.coalesce(k, none).alias(k) for k in kinds]), new


def increments(runs: list[tuple[str, DataFrame, int]], ledger: Ledger | None = None) -> DataFrame:
    """Scans (name, documents, rule version) one after another over one ledger: step,
    what, blobs of its documents, and those scanned in it."""
    spark = runs[0][1].sparkSession
    ledger, out = ledger or Ledger(spark), []
    for i, (what, docs, version) in enumerate(runs, 1):
        new = ledger.scan(docs, version)
        blobs = named_blobs(docs).agg(F.count_distinct("blob").alias("blobs"))
        out.append(blobs.crossJoin(new.agg(F.count(F.lit(1)).alias("scanned"))).select(F.lit(i).cast("long").alias("step"), F.lit(what).alias("what"), "blobs", "scanned"))
    return reduce(DataFrame.unionByName, out)


def digest(docs: DataFrame, **kw) -> DataFrame:
    """One row per row of docs: counts, the base spans' hash and all spans."""
    found, _ = findings(docs, **kw)
    kinds = [(k, F.col(k)) for k in (*BASE_KINDS, *ADDED_KINDS)]
    return found.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(joined_spans(kinds[: len(BASE_KINDS)]), 256).alias("base_sha256"), joined_spans(kinds).alias("spans"),
    )
