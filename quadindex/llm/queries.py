"""Queries of the training-data operators, as the driver calls them: (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadindex.llm.common import read_table


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.simhash_dedup import near_duplicates

    out = near_duplicates(read_table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op2_hmm_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.hmm_lm import score

    return score(read_table(spark, sf_dir, "documents"))


def op3_cost_balanced_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex import _tokenizer_assets

    from quadindex.llm.packing import pack

    out = pack(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op4_two_pass_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.sharding import row_size, shard_of, shuffle_into_shards

    out = shuffle_into_shards(read_table(spark, sf_dir, "documents"), n_shards=40, seed=20)
    return out.select("doc_id", row_size(out).alias("size"), F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"), F.lit("key").alias("law"), "shard", "slot", shard_of(out["doc_id"], 41, 20).alias("grown_shard"))


def op5_edit_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.decontam import leaks

    return leaks(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def op6_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.chat_format import preference_pairs, swapped_replies

    out = preference_pairs(swapped_replies(read_table(spark, sf_dir, "conversations")))
    loss = {c: F.aggregate(f"{c}_mask", F.lit(0), lambda n, s: n + s["end"] - s["begin"]) for c in ("chosen", "rejected")}
    return out.select("pair_id", F.col("n_prompt_turns").cast("long").alias("n_prompt_turns"), "prompt", "chosen", "rejected", *[e.cast("long").alias(f"{c}_loss_chars") for c, e in loss.items()])


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex import _tokenizer_assets

    from quadindex.llm.token_counts import token_counts

    return token_counts(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op8_quality_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.quality_knn import quality

    return quality(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op9_fuzzy_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.line_dedup import dedup_lines

    out = dedup_lines(read_table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.col("n_lines").cast("long").alias("n_lines"), F.col("n_dropped").cast("long").alias("n_dropped"), "emptied", F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quadindex.llm.quality_rules import judged

    out = judged(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_simhash_near_dedup": op1_simhash_near_dedup,
    "op2_hmm_language_model": op2_hmm_language_model,
    "op3_cost_balanced_packing": op3_cost_balanced_packing,
    "op4_two_pass_shuffle": op4_two_pass_shuffle,
    "op5_edit_decontamination": op5_edit_decontamination,
    "op6_preference_format": op6_preference_format,
    "op7_token_counts": op7_token_counts,
    "op8_quality_neighbours": op8_quality_neighbours,
    "op9_fuzzy_line_dedup": op9_fuzzy_line_dedup,
    "op10_quality_rules": op10_quality_rules,
}
#: Where SQL can say the same: turn by turn instead of by arrays.
ORACLE_SQL: dict[str, str] = {
    "op6_preference_format": """with t as (select distinct conv_id, turn, replace(coalesce(role, 'user'), '<|', '<\\|') as role, replace(coalesce(text, ''), '<|', '<\\|') as text from conversations where conv_id is not null and turn is not null),
n as (select *, row_number() over (partition by conv_id order by turn, role, text) as i from t),
u as (select conv_id, max(i) as upto from n where role = 'assistant' group by 1),
c as (select n.conv_id as pair_id, i, role, text, upto from n join u on n.conv_id = u.conv_id where i <= upto),
r as (select pair_id, i, role, text from c where i < upto union all select c.pair_id, c.i, o.role, o.text from c join c o on o.pair_id = xor(c.pair_id, 1) and o.i = o.upto where c.i = c.upto),
p as (select c.pair_id, coalesce(min(c.i) filter (r.i is null or r.role <> c.role or r.text <> c.text) - 1, count(*)) as n from c left join r on c.pair_id = r.pair_id and c.i = r.i group by 1),
s as (select 'c' as side, pair_id, i, role, text from c union all select 'r', pair_id, i, role, text from r),
d as (select side, pair_id, i, role, text, i > n as later, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) as turn from s join p using (pair_id))
select p.pair_id, p.n::bigint as n_prompt_turns,
  coalesce(string_agg(turn, '' order by i) filter (side = 'c' and not later), '') as prompt,
  coalesce(string_agg(turn, '' order by i) filter (side = 'c' and later), '') as chosen,
  coalesce(string_agg(turn, '' order by i) filter (side = 'r' and later), '') as rejected,
  coalesce(sum(length(text) + 8) filter (side = 'c' and later and role = 'assistant'), 0)::bigint as chosen_loss_chars,
  coalesce(sum(length(text) + 8) filter (side = 'r' and later and role = 'assistant'), 0)::bigint as rejected_loss_chars
from p join d using (pair_id) group by 1, 2""",
}
