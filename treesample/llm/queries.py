"""The registered queries of the corpus operators, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chunk_dedup, decontamination, katz, language, licenses, mixing, near_dedup, quality, training_order, warc
from .common import table

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
ALNUM_WORDS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
SOLID_WORDS = r"[^\x20\x09-\x0D]+"


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.report(table(spark, sf_dir, "documents"))


def op3_katz_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return katz.report(table(spark, sf_dir, "documents"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.report(table(spark, sf_dir, "documents"))


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.report(table(spark, sf_dir, "documents"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.report(table(spark, sf_dir, "pages"))


def op7_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return training_order.report(table(spark, sf_dir, "documents"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_chunk_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chunk_dedup.repeated_spans(table(spark, sf_dir, "documents"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.report(table(spark, sf_dir, "documents"))


# What the contracts fix apart from the methods, as queries of their own that SQL can check. They run the same operators.


def base_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.report(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


def base_katz(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Held out here: ids that leave 2 when divided by 7."""
    found = katz.score(table(spark, sf_dir, "documents"), F.col("doc_id") % 7 == 2)
    return found.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", F.round("base_score", 4).alias("base_score"))


def base_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.report(table(spark, sf_dir, "documents")).select("doc_id", (F.col("lang_pred") == "und").alias("undetermined"))


def base_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op8_quality_rules(spark, sf_dir).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def base_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op10_mixing(spark, sf_dir).select("doc_id", "size", "source_size", F.round("target", 3).alias("target"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_decontamination": op1_decontamination,
    "op2_license_scan": op2_license_scan,
    "op3_katz_scoring": op3_katz_scoring,
    "op4_language_id": op4_language_id,
    "op5_near_dedup": op5_near_dedup,
    "op6_warc": op6_warc,
    "op7_token_shards": op7_token_shards,
    "op8_quality_rules": op8_quality_rules,
    "op9_chunk_dedup": op9_chunk_dedup,
    "op10_mixing": op10_mixing,
    "base_licenses": base_licenses,
    "base_katz": base_katz,
    "base_language": base_language,
    "base_quality": base_quality,
    "base_mixing": base_mixing,
}

ORACLE: dict[str, str] = {
    "op1_decontamination": rf"""
with d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{ALNUM_WORDS}') as w from documents),
b as (select item_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{ALNUM_WORDS}') as w from benchmark),
bl as (select item_id, w, least(13, len(w)) as l from b where len(w) > 0),
iw as (select distinct item_id, l, array_to_string(w[i : i + l - 1], ' ') as g from (select *, unnest(range(1, len(w) - l + 2)) as i from bl)),
ls as (select distinct l from bl),
dw as (select doc_id, l, i, array_to_string(w[i : i + l - 1], ' ') as g from (select doc_id, w, l, unnest(range(1, len(w) - l + 2)) as i from d, ls where len(w) >= l)),
hits as (select doc_id, dw.l as l, i, item_id from dw join iw on dw.l = iw.l and dw.g = iw.g),
words as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(i, i + l)) as p from hits) group by doc_id),
items as (select doc_id, count(*) as n_items, string_agg(x, ',' order by x) as xs from (select distinct doc_id, item_id::varchar as x from hits) group by doc_id)
select d.doc_id::bigint as doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items,
  sha256(coalesce(xs, '')) as items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) as contaminated
from d left join words using (doc_id) left join items using (doc_id)""",
    "op5_near_dedup": rf"""
with recursive d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{SOLID_WORDS}') as w from documents),
s as (select distinct doc_id, hash(array_to_string(w[i : i + 3], ' ')) as g from (select doc_id, w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) as i from d where len(w) > 0)),
n as (select doc_id, count(*) as n from s group by doc_id),
common as (select a.doc_id as x, b.doc_id as y, count(*) as k from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by all),
links as (select x, y from common join n nx on nx.doc_id = x join n ny on ny.doc_id = y where 100 * k >= 80 * (nx.n + ny.n - k)),
both_ways as (select x, y from links union all select y, x from links),
reach as (select doc_id as x, doc_id as r from d union select b.y, reach.r from reach join both_ways b on b.x = reach.x where reach.r < b.y),
c as (select x as doc_id, min(r) as component_id from reach group by x)
select d.doc_id::bigint as doc_id, coalesce(n.n, 0)::bigint as n_shingles, component_id::bigint as component_id, d.doc_id = component_id as kept
from d left join n using (doc_id) join c using (doc_id)""",
    "op6_warc": """
with p as (select page_id, coalesce(html, '') as h from pages),
k as (select h, max(page_id) as first_id from p where strlen(h) >= 1000 group by h)
select page_id::bigint as page_id, strlen(p.h)::bigint as payload_bytes, sha1(p.h) as payload_digest,
  case when first_id is not null and first_id <> page_id then 'revisit' else 'response' end as record_type,
  case when first_id is not null and first_id <> page_id then first_id end::bigint as refers_to
from p left join k on k.h = p.h""",
    "base_licenses": rf"""
with d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{ALNUM_WORDS}') as w from documents),
p as (select * from (values (['gnu', 'general', 'public', 'license'], 'gpl'), (['apache', 'license'], 'apache'), (['cc', 'by'], 'cc-by'), (['mit', 'license'], 'mit')) x(p, label)),
h as (select doc_id, label, i - 1 as pos from (select doc_id, label, p, w, unnest(range(1, len(w) - len(p) + 2)) as i from d, p where len(w) >= len(p)) where w[i : i + len(p) - 1] = p),
g as (select doc_id, count(*) as n_base, min(pos) as first_word, max(pos) as last_word, string_agg(distinct label, ',' order by label) as base_labels from h group by doc_id)
select doc_id::bigint as doc_id, len(w)::bigint as n_words, coalesce(n_base, 0)::bigint as n_base, first_word::bigint as first_word, last_word::bigint as last_word, coalesce(base_labels, '') as base_labels from d left join g using (doc_id)""",
    "base_katz": rf"""
with d as (select doc_id, doc_id % 7 = 2 as held, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{SOLID_WORDS}') as w from documents),
t as (select doc_id, held, unnest(list_append(w, ' ')) as x from d), c as (select x, count(*) as c from t where not held group by x), s as (select sum(c)::bigint as n, count(*) as v from c)
select doc_id::bigint as doc_id, held as held_out, count(*) as n_tokens, count(c) as n_known, max(n) as train_tokens, round(sum(log10((coalesce(c, 0) + 1) / (n + v + 1.0)::double)), 4) as base_score
from t left join c using (x) cross join s group by doc_id, held""",
    "base_language": r"select doc_id::bigint as doc_id, not coalesce(regexp_matches(text, '\p{L}'), false) as undetermined from documents",
    "base_quality": rf"""
with d as (select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), '{SOLID_WORDS}') as w, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '{SOLID_WORDS}')) as l from documents),
g as (select doc_id, i, array_to_string(w[i : i + 2], ' ') as g from (select doc_id, w, unnest(range(1, len(w) - 1)) as i from d where len(w) >= 3)),
r as (select doc_id, count(distinct p) as n from (select doc_id, unnest([i, i + 1, i + 2]) as p from (select *, count(*) over (partition by doc_id, g) as k from g) where k > 1) group by doc_id)
select doc_id::bigint as doc_id, len(w)::bigint as n_words, len(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars, (len(t) - len(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
  (len(l) - len(list_distinct(l)))::bigint as n_dup_lines, coalesce(n, 0)::bigint as n_repeat_words, len(w) < 50 or 100 * coalesce(n, 0) > 50 * len(w) as base_failed from d left join r using (doc_id)""",
    "base_mixing": rf"""
with d as (select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{SOLID_WORDS}')) as size from documents),
s as (select source, sum(size)::double as z, (case (row_number() over (order by source nulls last) - 1) % 3 when 0 then 5 when 1 then 2 else 1 end)::double as w from d group by source),
o as (select *, (sum(z) over () - coalesce(sum(3 * z) over (order by 3 * z / w, source rows between unbounded preceding and 1 preceding), 0)) / sum(w) over (order by 3 * z / w, source rows between current row and unbounded following) as u from s),
f as (select arg_min(u, 3 * z / w) as u from o where u <= 3 * z / w)
select doc_id::bigint as doc_id, size::bigint as size, z::bigint as source_size, round(least(3 * z, w * f.u), 3) as target from d join o on d.source is not distinct from o.source cross join f""",
}
