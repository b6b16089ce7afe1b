"""The text operators as queries over the given tables, and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_rules import quality_rules

    return quality_rules(table(spark, sf_dir, "documents"))


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii import personal_data

    return personal_data(table(spark, sf_dir, "documents"))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontam import contamination

    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_extract import extract

    return extract(table(spark, sf_dir, "pages"))


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from terrajoin import _tokenizer_assets

    from .token_files import token_round_trip

    return token_round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op6_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from terrajoin import _tokenizer_assets

    from .bpe import encode_documents

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    return encode_documents(table(spark, sf_dir, "documents"), path, _tokenizer_assets.PATTERN)


def op7_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .passages import passage_classes

    return passage_classes(table(spark, sf_dir, "documents"))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import simhash_components

    return simhash_components(table(spark, sf_dir, "documents"))


def op9_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_quality import line_quality

    return line_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_edit_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from terrajoin import _tokenizer_assets

    from .edit_counts import edit_counts

    return edit_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_personal_data, op3_decontamination, op4_html_extraction, op5_token_files, op6_bpe_codec, op7_repeated_passages, op8_simhash, op9_line_quality, op10_edit_counts, pipeline)}

ORACLES = {
    "op3_decontamination": r"""
with doc as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from documents),
item as (
  select item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from benchmark where text is not null and item_id is not null),
pat as (
  select distinct item_id, least(13, len(w)) as m, array_to_string(w[i : i + least(13, len(w)) - 1], ' ') as p
  from (select item_id, w, unnest(range(1, greatest(1, len(w) - 12) + 1)) as i from item where len(w) > 0)),
sizes as (select distinct m from pat),
win as (
  select doc_id, m, i, array_to_string(w[i : i + m - 1], ' ') as p
  from (select doc_id, w, m, unnest(range(1, len(w) - m + 2)) as i from doc, sizes where len(w) >= m)),
hit as (select win.doc_id, win.i, win.m, pat.item_id from win join pat on win.p = pat.p and win.m = pat.m),
word as (
  select doc_id, count(distinct k) as n_hit
  from (select doc_id, unnest(range(i, i + m)) as k from (select distinct doc_id, i, m from hit)) group by doc_id),
items as (
  select doc_id, count(*) as n_items, string_agg(s, ',' order by s) as names
  from (select distinct doc_id, cast(item_id as varchar) as s from hit) group by doc_id)
select doc.doc_id, cast(len(doc.w) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items,
  sha256(coalesce(names, '')) as items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(doc.w) as contaminated
from doc left join word using (doc_id) left join items using (doc_id)
""",
}
