"""Personal data, native: patterns propose spans, checksums confirm them, context
words near a span adjust its score.

Patterns are written so that they take linear time on long runs: quantifiers that
cannot give back are possessive, and a match of a run may only begin at the run's
start or where the last match ended, which changes no match.

A span that fails its checksum still hides those that begin inside it.

Cases: null counts as empty, without spans; repeated rows and ids are rows of their
own; an empty table gives an empty result; extra columns are dropped.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .spans import add_spans, joined_spans

# The kinds' patterns.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Characters of an account number, by country.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM",
    28: "AL AZ BY CY DO GT HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
_KNOWN = "|".join(rf"(?:{c.replace(' ', '|')})[0-9]{{2}}(?:\x20?[A-Z0-9]){{{n - 4}}}\b" for n, c in IBAN_LENGTHS.items())
#: Countries outside the table: as far as it goes, but not into a number of one that is in it.
_OTHER = rf"(?!{'|'.join(' '.join(IBAN_LENGTHS.values()).split())})[A-Z]{{2}}[0-9]{{2}}(?:(?:\x20(?!{_KNOWN}))?[A-Z0-9]){{11,30}}\b"
IBAN = rf"\b(?:{_KNOWN}|{_OTHER})"
BYTE = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])"

#: The kinds of the base, in order, and those the method adds.
BASE_KINDS, ADDED_KINDS = ("email", "ip", "card", "phone"), ("iban",)

#: Words that raise a span's score if they stand within CONTEXT_CHARS before or after it.
CONTEXT = {
    "email": "email|e-mail|mail|contact|write", "ip": "ip|address|host|server|login", "card": "card|credit|visa|mastercard|payment|cvv",
    "phone": "phone|tel|call|mobile|fax", "iban": "iban|bank|account|transfer|konto",
}
CONTEXT_CHARS = 40
#: Without a checksum, and with one that holds.
BASE_SCORE = {"email": 0.8, "ip": 0.6, "card": 0.7, "phone": 0.5, "iban": 0.8}
CONTEXT_BONUS = 0.2


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def card_passes(m: Column) -> Column:
    """12 to 19 digits with a right Luhn digit."""
    d = _digits(m)
    return F.when(F.char_length(d).between(12, 19), F.call_function("luhn_check", d)).otherwise(F.lit(False))


def phone_passes(m: Column) -> Column:
    return F.char_length(_digits(m)).between(9, 15)


def ip_passes(m: Column) -> Column:
    return m.rlike(rf"^{BYTE}(?:\.{BYTE}){{3}}$")


def iban_passes(m: Column) -> Column:
    """Country, check digits and account number leave remainder 1 modulo 97."""
    c = F.regexp_replace(m, r"\x20", "")
    moved = F.concat(F.substring(c, 5, 60), F.substring(c, 1, 4))
    value = lambda x: F.when(x.rlike("[0-9]"), x.cast("int")).otherwise(F.ascii(x) - 55)
    letters = F.regexp_extract_all(moved, F.lit("[A-Z0-9]"), F.lit(0))
    rest = F.aggregate(F.transform(letters, value), F.lit(0), lambda a, v: (a * F.when(v > 9, 100).otherwise(10) + v) % 97)
    return F.char_length(c).between(15, 34) & (rest == 1)


def _rules(t: Column) -> dict[str, tuple]:
    return {
        "email": (F.contains(t, F.lit("@")) & t.rlike(r"@[A-Za-z0-9-]++\."), EMAIL, lambda m: F.lit(True)),
        "ip": (t.rlike(IP), IP, ip_passes),
        "card": (t.rlike(r"[0-9](?:[\x20-]?[0-9]){11}"), CARD, card_passes),
        "phone": (F.contains(t, F.lit("+")) & t.rlike(r"\+[0-9]"), PHONE, phone_passes),
        "iban": (t.rlike(r"\b[A-Z]{2}[0-9]{2}"), IBAN, iban_passes),
    }


def with_pii(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, text and a column array<struct<s, e, m>> for each kind."""
    named = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return add_spans(named, "text", _rules(F.col("text")))


def _scored(kind: str) -> Column:
    """The kind's spans as array<struct<kind, s, e, match, score>>."""

    def each(z):
        start = F.greatest(z["s"] - CONTEXT_CHARS, F.lit(0).cast("long"))
        near = lambda at, n: F.substring(F.col("text"), at.cast("int"), n.cast("int"))
        around = F.lower(F.concat_ws(" ", near(start + 1, z["s"] - start), near(z["e"] + 1, F.lit(CONTEXT_CHARS))))
        score = F.lit(BASE_SCORE[kind]) + F.when(around.rlike(rf"\b(?:{CONTEXT[kind]})\b"), CONTEXT_BONUS).otherwise(0.0)
        return F.struct(F.lit(kind).alias("kind"), z["s"].alias("s"), z["e"].alias("e"), z["m"].alias("match"), F.round(score, 2).alias("score"))

    return F.transform(kind, each)


def with_findings(docs: DataFrame, **kw) -> DataFrame:
    """As ``with_pii``, with a column findings: all spans with their scores."""
    return with_pii(docs, **kw).withColumn("findings", F.concat(*[_scored(k) for k in (*BASE_KINDS, *ADDED_KINDS)]))


def findings(docs: DataFrame, **kw) -> DataFrame:
    """One row per span: doc_id, kind, s, e, match, score in 0..1."""
    return with_findings(docs, **kw).select("doc_id", F.inline("findings"))


def digest(docs: DataFrame, **kw) -> DataFrame:
    """One row per row of docs: counts, the base spans' hash, all spans, and their scores
    in the same order."""
    found = with_findings(docs, **kw)
    ranks = F.create_map(*[F.lit(x) for i, k in enumerate((*BASE_KINDS, *ADDED_KINDS)) for x in (k, i)])
    scores = F.array_sort(F.transform("findings", lambda z: F.struct(z["s"].alias("s"), ranks[z["kind"]].alias("i"), z["score"].alias("score"))))
    kinds = [(k, F.col(k)) for k in (*BASE_KINDS, *ADDED_KINDS)]
    return found.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(joined_spans(kinds[: len(BASE_KINDS)]), 256).alias("base_sha256"), joined_spans(kinds).alias("spans"),
        F.array_join(F.transform(scores, lambda z: z["score"].cast("string")), ",").alias("scores"),
    )
