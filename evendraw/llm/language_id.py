"""Language identification by fusing evidence in log odds.

Text: a naive Bayes model over hashed byte trigrams of letters, fitted on a bounded
sample of labelled rows, scores every whole text under each language and under
"und", a flat model that no language explains. Declared language (a page's markup,
a document's field): right with a fixed reliability. Address suffix: country
suffixes favour their languages. Host: its language shares by the texts' own best
guesses, smoothed towards its parent domain's, and those towards the whole corpus's,
all from grouped counts. The fused posterior decides; a document is rejected if
"und" wins or its language is not wanted.

Cases: null, empty or letterless texts have no text evidence and are "und" with
confidence 0, rejected; missing declared language, address or host give no evidence;
repeated rows are rows of their own; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .workspace import Workspace, lean, ship

BUCKETS = 1 << 15
#: At most about so many labelled rows of each language fit the text model.
TRAIN_ROWS = 1500
UND_BITS = 13.5
TEMPER = 1 / 3  # neighbouring trigrams share two bytes of three
DECLARED_RIGHT = 0.9
SUFFIX_RIGHT = 0.7
HOST_PSEUDO, DOMAIN_PSEUDO = 20.0, 50.0

# Country suffixes and their languages.
SUFFIXES = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "cl": "es", "co": "es", "uk": "en", "us": "en", "au": "en", "nz": "en", "ie": "en"}

ship(__name__)

#: ASCII letters folded, other ASCII bytes are spaces, non-ASCII bytes stay.
LETTERS = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def trigram_buckets(text: bytes) -> np.ndarray:
    words = b" ".join(text.translate(LETTERS).split())
    if not words:
        return np.zeros(0, np.int32)
    b = np.frombuffer(b" " + words + b" ", np.uint8).astype(np.int32)
    return (b[:-2] * 7919 + b[1:-1] * 263 + b[2:] * 31) & (BUCKETS - 1)


def fit(labelled: DataFrame, text_col: str, lang_col: str, id_col: str, train_rows: int = TRAIN_ROWS) -> tuple[list[str], np.ndarray]:
    """(languages, table[bucket, language] of log probabilities in bits); the last
    column is "und". Every label present is fitted: the table takes BUCKETS x 4 bytes
    (128 KB) a label. Rows are drawn by a hash of their ids, so refits agree."""
    sizes = {r[lang_col]: r["n"] for r in labelled.filter(F.col(lang_col).isNotNull()).groupBy(lang_col).agg(F.count(F.lit(1)).alias("n")).collect()}
    langs = sorted(sizes)
    if not langs:
        return [], np.full((BUCKETS, 1), -UND_BITS, np.float32)
    share = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, train_rows / n))])[F.col(lang_col)]
    drawn = labelled.filter(F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(1_000_000)) < share * 1_000_000).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))

    def counts(batches):
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for k, t in zip(batch.column("lang").to_pylist(), batch.column("text").cast(pa.binary()).to_pylist(), strict=True):
                if t:
                    sums.setdefault(k, np.zeros(BUCKETS, np.int64))
                    sums[k] += np.bincount(trigram_buckets(t), minlength=BUCKETS)
        for k, v in sums.items():
            at = np.flatnonzero(v)
            yield pa.RecordBatch.from_arrays([pa.array([k] * len(at), pa.string()), pa.array(at, pa.int64()), pa.array(v[at], pa.int64())], ["lang", "bucket", "n"])

    table, place = np.zeros((BUCKETS, len(langs) + 1), np.float32), {k: j for j, k in enumerate(langs)}
    total = drawn.mapInArrow(lean(counts), "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    for r in total.toLocalIterator():  # at most BUCKETS rows a language
        table[r["bucket"], place[r["lang"]]] = r["n"]
    for j in range(len(langs)):
        n = table[:, j].astype(np.float64) + 0.2
        table[:, j] = np.log2(n / n.sum())
    table[:, -1] = -UND_BITS
    return langs, table


def text_scores(df: DataFrame, text_col: str, table: np.ndarray, keep: list[str]) -> DataFrame:
    """keep columns, ll: array of tempered log2 likelihoods (empty without letters)."""
    sent = df.sparkSession.sparkContext.broadcast(table)

    def rows(batches):
        t = sent.value
        columns = [np.ascontiguousarray(t[:, j]) for j in range(t.shape[1])]
        for batch in batches:
            out = []
            for x in batch.column("_text").cast(pa.binary()).to_pylist():
                at = trigram_buckets(x or b"")
                out.append([float(c[at].sum(dtype=np.float64)) * TEMPER for c in columns] if len(at) else [])
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], pa.array(out, pa.list_(pa.float64()))], [*keep, "ll"])

    named = df.select(*keep, F.col(text_col).alias("_text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.select(*keep).schema)
    return named.mapInArrow(lean(rows), f"{schema}, ll array<double>")


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@]*@)?([^/:?#]+)", 1))


def domain_of(host: Column) -> Column:
    return F.coalesce(F.nullif(F.regexp_extract(host, r"([^.]+\.[^.]+)$", 1), F.lit("")), host)


def identify(df: DataFrame, langs: list[str], table: np.ndarray, id_col: str, text_col: str, declared: Column, host: Column, suffix: Column, ws: Workspace | None = None) -> DataFrame:
    """One row per row of df: id, th (hash of the text), declared, lang, confidence."""
    ws = ws or Workspace(df.sparkSession)
    names = [*langs, "und"]
    ready = df.select(
        F.col(id_col).cast("long").alias("id"), F.xxhash64(F.col(text_col)).alias("th"), F.col(text_col).alias("text"),
        F.substring(F.lower(declared.cast("string")), 1, 2).alias("declared"), host.cast("string").alias("host"), F.lower(suffix.cast("string")).alias("suffix"),
    )
    scored = ws.put("scored", text_scores(ready, "text", table, ["id", "th", "declared", "host", "suffix"]))
    lang_array = F.array(*[F.lit(k) for k in names])
    guess = F.when(F.size("ll") > 0, F.element_at(lang_array, F.array_position("ll", F.array_max("ll")).cast("int")))
    guessed = scored.select("host", domain_of(F.col("host")).alias("domain"), guess.alias("g")).filter("g is not null")
    per = lambda keys: guessed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), *[F.count(F.when(F.col("g") == k, 1)).alias(f"n{i}") for i, k in enumerate(names)])
    whole = per([]).first()
    base = [(whole[f"n{i}"] + 1.0) / (whole["n"] + len(names)) for i in range(len(names))]
    hosts = per(["host", "domain"]).filter("host is not null")
    domains = hosts.groupBy("domain").agg(F.sum("n").alias("dn"), *[F.sum(f"n{i}").alias(f"d{i}") for i in range(len(names))])
    parent = lambda i: (F.col(f"d{i}") + DOMAIN_PSEUDO * base[i]) / (F.col("dn") + DOMAIN_PSEUDO)
    prior = F.array(*[F.log2((F.col(f"n{i}") + HOST_PSEUDO * parent(i)) / (F.col("n") + HOST_PSEUDO)) for i in range(len(names))])
    priors = ws.put("priors", hosts.join(domains, "domain").select("host", prior.alias("prior")))

    def evidence(value: Column, right: float) -> Column:
        """For each name log2 of right if value names it, of its share of the rest
        otherwise; nothing if value is no known language."""
        wrong = (1 - right) / max(1, len(names) - 1)
        return F.array(*[F.when(~value.isin(langs) | value.isNull(), 0.0).when(value == k, math.log2(right)).otherwise(math.log2(wrong)) for k in names])

    by_suffix = F.create_map(*[F.lit(x) for kv in SUFFIXES.items() for x in kv])[F.col("suffix")]
    joined = scored.join(priors, "host", "left").withColumns({"e1": evidence(F.col("declared"), DECLARED_RIGHT), "e2": evidence(by_suffix, SUFFIX_RIGHT), "e0": F.coalesce("prior", F.array(*[F.lit(math.log2(b)) for b in base]))})
    add = lambda a, b: F.zip_with(a, b, lambda x, y: x + y)
    fused = joined.withColumn("post", add(add(add(F.col("ll"), F.col("e0")), F.col("e1")), F.col("e2")))
    top = F.array_max("post")
    seen = F.size("ll") > 0
    return fused.select(
        "id", "th", "declared",
        F.when(seen, F.element_at(lang_array, F.array_position("post", top).cast("int"))).otherwise("und").alias("lang"),
        F.when(seen, F.round(1 / F.aggregate("post", F.lit(0.0), lambda a, x: a + F.pow(F.lit(2.0), F.greatest(x - top, F.lit(-1000.0)))), 6)).otherwise(0.0).alias("confidence"),
    )


def documents_language(docs: DataFrame, wanted: list[str] | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source", ws: Workspace | None = None) -> DataFrame:
    """Documents: the lang field is the declared language and labels the training
    sample, the source is the host. doc_id, th, declared, lang, confidence, accepted."""
    langs, table = fit(docs, text_col, lang_col, id_col)
    found = identify(docs, langs, table, id_col, text_col, F.col(lang_col), F.col(source_col), F.lit(None), ws)
    return found.withColumnRenamed("id", "doc_id").withColumn("accepted", F.col("lang").isin(wanted or langs or [""]))


def pages_language(pages: DataFrame, docs: DataFrame, id_col: str = "page_id") -> DataFrame:
    """Pages: language in the markup, address suffix and host; the text model comes
    from labelled documents, and markup is stripped from the text."""
    langs, table = fit(docs, "text", "lang", "doc_id")
    body = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>", " "), r"<[^>]*>", " ")
    host = host_of(F.col("url"))
    ready = pages.select(F.col(id_col), body.alias("text"), F.regexp_extract("html", r"(?i)<html\b[^>]*\blang\s*=\s*[\"']?([a-zA-Z]+)", 1).alias("declared"), host.alias("host"))
    suffix = F.regexp_extract("host", r"\.([a-z]+)$", 1)
    return identify(ready, langs, table, id_col, "text", F.nullif(F.col("declared"), F.lit("")), F.nullif(F.col("host"), F.lit("")), suffix).withColumnRenamed("id", id_col)
