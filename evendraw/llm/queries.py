"""One query an operator over its whole table, and the SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, exact_dedup, html_extract, language_id, mixing, pii, secrets, simhash, suffix_dedup, token_counts
from .textcols import LOWER, UPPER

TOKENIZER = "word_bpe_49k.json"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return _table(spark, sf_dir, "documents").select(*columns)


def op1_decontaminate(spark, sf_dir):
    return decontaminate.contamination(_documents(spark, sf_dir, "doc_id", "text"), _table(spark, sf_dir, "benchmark"))


def op2_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_groups(_documents(spark, sf_dir, "doc_id", "text"))


def op3_source_mixing(spark, sf_dir):
    plan = mixing.mixed(_documents(spark, sf_dir, "doc_id", "text", "source"))
    plan = plan.select("doc_id", "size", "source_size", "target", "taken", "first_position")
    return plan.repartitionByRange(F.col("first_position").asc_nulls_last()).sortWithinPartitions(F.col("first_position").asc_nulls_last(), "doc_id")


def op4_simhash(spark, sf_dir):
    found = simhash.near_groups(_documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", simhash.hex_fingerprint("fp").alias("fingerprint"), "component_id")


def op5_token_counts(spark, sf_dir, tokenizer_path: str | None = None):
    if tokenizer_path is None:
        from evendraw import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path(TOKENIZER)
    return token_counts.token_counts(_documents(spark, sf_dir, "doc_id", "text"), str(tokenizer_path))


def op6_secret_scan(spark, sf_dir):
    return secrets.digest(_documents(spark, sf_dir, "doc_id", "text"))


def op6_ledger_increments(spark, sf_dir):
    """Blobs scanned when the English documents come first, then all, then a new version
    of the rules; documents scanned before are not scanned again."""
    docs = _documents(spark, sf_dir, "doc_id", "text", "lang")
    return secrets.increments([("english", docs.filter("lang = 'en'"), 1), ("all", docs, 1), ("all, new rules", docs, 2)])


def op7_html_text(spark, sf_dir):
    return html_extract.extract(_table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op8_personal_data(spark, sf_dir):
    return pii.digest(_documents(spark, sf_dir, "doc_id", "text"))


def op9_language(spark, sf_dir):
    found = language_id.documents_language(_documents(spark, sf_dir, "doc_id", "text", "lang", "source"))
    return found.select("doc_id", "declared", "lang", "confidence", "accepted")


def op9_page_language(spark, sf_dir):
    """The pages, by their markup, address suffix and host."""
    found = language_id.pages_language(_table(spark, sf_dir, "pages"), _documents(spark, sf_dir, "doc_id", "text", "lang"))
    return found.select("page_id", "declared", "lang", "confidence")


def op10_suffix_dedup(spark, sf_dir):
    return suffix_dedup.removals(_documents(spark, sf_dir, "doc_id", "text"))


def queries() -> dict:
    return {f.__name__: f for f in (op1_decontaminate, op2_exact_dedup, op3_source_mixing, op4_simhash, op5_token_counts, op6_secret_scan, op6_ledger_increments, op7_html_text, op8_personal_data, op9_language, op9_page_language, op10_suffix_dedup)}


OP2_SQL = f"""
with d as (select doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') as t from documents),
g as (select t, max(doc_id) as keep_id, count(*) as group_size from d group by t)
select d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id as kept, sha256(d.t) as text_sha256
from d join g on d.t = g.t
"""

OP3_SQL = r"""
with sized as (
  select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::bigint as size,
         md5(coalesce(doc_id::varchar, '')) as okey from documents),
s as (select source, sum(size)::bigint as source_size from sized group by source),
r as (select *, (row_number() over (order by source asc nulls last) - 1) as rnk from s),
w as (select *, (rnk % 3 + 1)::double as weight, (3 * source_size)::double as cap, (sum(source_size) over ())::double as total from r),
f as (select *, coalesce(sum(cap) over (order by cap / weight, rnk rows between unbounded preceding and 1 preceding), 0.0) as capped,
             sum(weight) over (order by cap / weight, rnk rows between current row and unbounded following) as open_weight from w),
l as (select *, (total - capped) / open_weight as scale from f),
v as (select scale as lev from l where scale * weight <= cap order by cap / weight, rnk limit 1),
t as (select l.source, l.source_size, least(l.cap, v.lev * l.weight) as target, (1.5 + (l.rnk % 3) * 0.5::double) * 0.5::double / l.weight as half from l, v),
q as (select d.doc_id, d.size, t.source_size, t.target, t.half,
             coalesce(sum(d.size) over (partition by d.source order by d.okey, d.doc_id rows between unbounded preceding and 1 preceding), 0)::bigint as bef,
             case when t.source_size > 0 then floor(t.target / t.source_size) else 0 end as epochs
      from sized d join t on d.source is not distinct from t.source),
c as (select *, case when size = 0 then 0 else epochs + case when bef + size / 2.0 <= target - epochs * source_size then 1 else 0 end end as copies,
             (bef + size / 2.0::double) / nullif(target, 0.0) as part from q)
select doc_id, size, source_size, target, (size * copies)::bigint as taken,
       case when copies > 0 then least(case when part < half then part / half * 0.5::double when part < 1 then 0.5::double + (part - half) / (1.0::double - half) * 0.5::double else 1.0::double end, 1.0::double) end as first_position
from c
"""


OP6_LEDGER_SQL = """
with b as (select distinct sha256(coalesce(text, '')) as blob, coalesce(lang, '') = 'en' as en from documents),
n as (select count(distinct blob) as every, count(distinct case when en then blob end) as english from b)
select 1::bigint as step, 'english' as what, english::bigint as blobs, english::bigint as scanned from n
union all select 2::bigint as step, 'all' as what, every::bigint as blobs, (every - english)::bigint as scanned from n
union all select 3::bigint as step, 'all, new rules' as what, every::bigint as blobs, every::bigint as scanned from n
"""


def oracle_sql() -> dict[str, str]:
    return {"op6_ledger_increments": OP6_LEDGER_SQL, "op2_exact_dedup": OP2_SQL, "op3_source_mixing": OP3_SQL}
