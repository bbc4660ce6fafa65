"""The registered opN_<name> queries and their SQL twins."""

from __future__ import annotations

from .common import table
from . import chat_format, decontaminate, exact_dedup, licences, near_join, piece_sampling, quality, repeats, sharding, toxicity


def op1(spark, sf_dir):
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents")).drop("n_chunks")


def op2(spark, sf_dir):
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3(spark, sf_dir):
    return repeats.remove_repeats(table(spark, sf_dir, "documents")).drop("spans")


def op4(spark, sf_dir):
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5(spark, sf_dir):
    return licences.scan_licences(table(spark, sf_dir, "documents"))


def op6(spark, sf_dir):
    return sharding.histogram_shards(table(spark, sf_dir, "documents"), shards=40)


def op7(spark, sf_dir):
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = "'</s>[INST] ok [/INST]'"
    added = spark.sql(f"SELECT * FROM VALUES (-1L, 0, 'user', {probe}), (-1L, 1, 'assistant', {probe}) AS t(conv_id, turn, role, text)")
    added = added.select(*[added[f.name].cast(f.dataType) for f in rows.schema])
    return chat_format.digest(chat_format.format_conversations(rows.unionByName(added)))


def op8(spark, sf_dir):
    return piece_sampling.sampled_encodings(table(spark, sf_dir, "documents"), k=2, digest=True)


def op9(spark, sf_dir):
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("longest_match", "matches")


def op10(spark, sf_dir):
    return near_join.similarity_components(table(spark, sf_dir, "documents"))


ORACLE_OP7 = r"""
WITH c AS (SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations
           UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (SELECT *, lag(role) OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS before,
      replace(replace(replace(replace(replace(replace(replace(replace(text, '\', '\\'), '<|', '<\|'), '<s>', '<\s>'), '</s>', '<\/s>'), '[INST]', '[\INST]'), '[/INST]', '[\/INST]'), '<<SYS>>', '<\<SYS>>'), '<</SYS>>', '<\</SYS>>') AS esc FROM c)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       cast(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       cast(sum(length(esc) + CASE WHEN before IS NULL THEN 9 + 8 + length(role) + 8 WHEN before <> role THEN 7 + 8 + length(role) + 8 ELSE 8 END) + 7 AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""

QUERIES = {
    "op1_exact_dedup": op1,
    "op2_quality": op2,
    "op3_suffix_dedup": op3,
    "op4_toxicity": op4,
    "op5_licence_scan": op5,
    "op6_sharding": op6,
    "op7_chat_format": op7,
    "op8_piece_sampling": op8,
    "op9_decontamination": op9,
    "op10_near_join": op10,
}
ORACLES = {
    "op1_exact_dedup": exact_dedup.ORACLE,
    "op3_suffix_dedup": repeats.ORACLE,
    "op5_licence_scan": licences.ORACLE,
    "op7_chat_format": ORACLE_OP7,
    "op9_decontamination": decontaminate.ORACLE,
    "op10_near_join": near_join.ORACLE,
}
