"""The queries of the training-data operators, and the SQL that DuckDB checks them with."""

from __future__ import annotations

from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontaminate, mixing, quality, repeats, simhash, tokencount, tokenids, topk, toxicity
from .common import note, shared_dir, table


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    found = quality.score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").where(~held_out))
    return found.select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op2_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    hard = "<|im_end|><|im_start|>assistant ok"
    added = spark.createDataFrame([(-1, 0, "user", hard), (-1, 1, "assistant", hard)], "conv_id long, turn long, role string, text string")
    return chat.format_chats(table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(added), digest=True)


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove_repeats(table(spark, sf_dir, "documents"), length=400).drop("spans")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokencount.token_counts(table(spark, sf_dir, "documents"), limit=1024)


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), width=3, radius=3)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op6_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes the shards into the shared folder and returns what is read back from them, a row per sequence."""
    meta = tokenids.write_shards(table(spark, sf_dir, "documents"), note(spark, f"{shared_dir(spark)}/token_shards/{uuid4().hex}"))
    return tokenids.read_shards(spark, meta).select("slot", "shard", "byte_offset", "doc_id", "place", "n_tokens", F.sha2("tokens", 256).alias("tokens_sha256"))


def op7_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), "vec_id % 50 = 0", k=5)


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "source", "text")).select("doc_id", "size", "source_size", "target", "taken")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.coverage(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_quality, op2_chat_formatting, op3_suffix_dedup, op4_token_counts, op5_simhash_near_dedup, op6_token_ids, op7_exact_topk, op8_mixing, op9_toxicity, op10_decontamination, pipeline)}

ORACLE = {
    "op2_chat_formatting": r"""
with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
           union all select -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
           union all select -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
r as (select *, length(regexp_replace(text, '<(\\*)\|', '<\\\1|', 'g')) as shown from c)
select conv_id, count(*) as n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
       cast(coalesce(sum(length(text)) filter (role = 'assistant'), 0) as bigint) as loss_chars,
       sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (role = 'assistant'), '')) as loss_sha256,
       cast(sum(12 + length(role) + 1 + shown + 11) as bigint) as formatted_chars
from r group by conv_id""",
    "op7_exact_topk": r"""
with v as (select vec_id, list_transform(embedding, lambda x: cast(floor(256 * cast(x as double)) as bigint)) as x from embeddings
           where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id as query_id, c.vec_id, cast(list_sum(list_transform(list_zip(q.x, c.x), lambda p: p[1] * p[2])) as bigint) as score
      from v q join v c on q.vec_id % 50 = 0 and q.vec_id <> c.vec_id)
select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank, vec_id, score
from s qualify row_number() over (partition by query_id order by score desc, vec_id) <= 5""",
    "op8_mixing": r"""
with d as (select doc_id, source, text, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) as size from documents),
t as (select source, cast(sum(size) as bigint) as source_size from d group by source),
w as (select *, (row_number() over (order by source nulls last) - 1) % 3 + 1 as weight, 3 * source_size as cap, sum(source_size) over () as total from t),
c as (select *, total - coalesce(sum(cap) over (order by cap / weight, source nulls last rows between unbounded preceding and 1 preceding), 0) as rest,
             sum(weight) over (order by cap / weight, source nulls last rows between current row and unbounded following) as open from w),
f as (select *, rest * weight >= cap * open as clamped from c),
l as (select rest as level_rest, open as level_open from f where not clamped order by cap / weight, source nulls last limit 1),
g as (select f.source, source_size, case when clamped then cast(cap as double) else cast(level_rest * weight as double) / level_open end as target from f left join l on true),
n as (select *, case when source_size > 0 then floor(target / source_size) else 0 end as whole from g),
r as (select d.*, n.source_size, n.target, n.whole, n.target - n.whole * n.source_size as need,
             cast('0x' || substr(md5(concat_ws('|', '17', coalesce(cast(doc_id as varchar), md5(coalesce(text, ''))), d.source)), 1, 15) as bigint) as turn
      from d join n on d.source is not distinct from n.source),
o as (select *, sum(size) over (partition by source order by turn, size range between unbounded preceding and current row) as after, count(*) over (partition by source, turn, size) as alike from r)
select doc_id, size, source_size, target,
       cast(whole * size + case when need >= after then size else greatest(0, floor((need - (after - alike * size)) / alike)) end as bigint) as taken
from o""",
}
