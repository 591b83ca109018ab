"""The training-data queries and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from chroma_rounds.llm import decontaminate, line_quality, mixing, ngram_join, private_data, progressive_jpeg, sentence_spans, sharding, suffix_dedup, token_planes
from chroma_rounds.llm.common import read_table


def op1_private_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return private_data.private_spans(read_table(spark, sf_dir, "documents"))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.benchmark_overlaps(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similar_documents(read_table(spark, sf_dir, "documents"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign_shards(read_table(spark, sf_dir, "documents"))


def op5_progressive_jpeg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return progressive_jpeg.media_digest(read_table(spark, sf_dir, "documents"))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.without_repeats(read_table(spark, sf_dir, "documents")).drop("kept")


def op7_pfair_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed(read_table(spark, sf_dir, "documents"))


def op8_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_quality.quality_scores(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op9_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from chroma_rounds import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    return token_planes.token_digest(token_planes.write_token_segments(read_table(spark, sf_dir, "documents"), path))


def op10_sentence_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentence_spans.without_repeated_spans(read_table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_private_data": op1_private_data,
    "op2_decontamination": op2_decontamination,
    "op3_ngram_jaccard": op3_ngram_jaccard,
    "op4_sharding": op4_sharding,
    "op5_progressive_jpeg": op5_progressive_jpeg,
    "op6_suffix_dedup": op6_suffix_dedup,
    "op7_pfair_mixing": op7_pfair_mixing,
    "op8_line_quality": op8_line_quality,
    "op9_token_planes": op9_token_planes,
    "op10_sentence_spans": op10_sentence_spans,
}

ORACLES = {
    "op2_decontamination": r"""
with w as (
  select rowid_ as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws
  from (select row_number() over () as rowid_, doc_id, text from documents)
), b as (
  select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws
  from benchmark
), bw as (
  select distinct item_id, least(13, len(ws)) as k, array_to_string(list_slice(ws, i, i + least(13, len(ws)) - 1), ' ') as s
  from (select item_id, ws, unnest(range(1, greatest(2, len(ws) - 11))) as i from b where len(ws) > 0)
), ks as (select distinct k from bw), dw as (
  select r, k, i, array_to_string(list_slice(ws, i, i + k - 1), ' ') as s
  from (select r, ws, k, unnest(range(1, len(ws) - k + 2)) as i from w, ks where len(ws) >= k)
), m as (select r, i, dw.k, item_id from dw join bw on dw.s = bw.s and dw.k = bw.k),
h as (select r, count(distinct p) as n_hit from (select r, unnest(range(i, i + k)) as p from m) group by r),
t as (select r, count(*) as n_items, sha256(string_agg(item_id::varchar, ',' order by item_id::varchar)) as items_sha256 from (select distinct r, item_id from m) group by r)
select doc_id, len(ws)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items,
  coalesce(items_sha256, sha256('')) as items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(ws) as contaminated
from w left join h using (r) left join t using (r)
""",
}


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES["pipeline"] = pipeline
