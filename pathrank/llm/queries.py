"""Queries over the given tables, one per operator, with their DuckDB equivalents where SQL can express them."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import staged_path, table


def bpe_path() -> str:
    from pathrank import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_rules import judged

    rows = judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failed_rules")


def op3_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .backoff_lm import score_documents

    return score_documents(table(spark, sf_dir, "documents"))


def op4_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secret_scan import Ledger, scan

    rows = scan(table(spark, sf_dir, "documents"), Ledger(spark, staged_path(spark, "secret-ledger")))

    def of(*kinds: str) -> Column:
        return F.filter("spans", lambda s: s["kind"].isin(*kinds))

    def said(spans: Column) -> Column:
        return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    counts = [F.size(of(k)).cast("bigint").alias(f"n_{k}") for k in ("assign", "access", "hex")]
    return rows.select("doc_id", *counts, F.sha2(said(of("assign", "access", "hex")), 256).alias("base_sha256"), said(F.col("spans")).alias("spans"))


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard_join import similar_documents

    return similar_documents(table(spark, sf_dir, "documents"))


def op6_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix

    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import scored, train

    docs = table(spark, sf_dir, "documents")
    held_out = F.pmod(F.crc32(F.col("doc_id").cast("string")), 4) == 2
    model = train(docs, table(spark, sf_dir, "labels").where(~held_out))
    return scored(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op8_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat_format import format_conversations, under_mask

    given = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(2).select(F.lit(-7).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit("</s>[INST] ok [/INST]").alias("text"))
    rows = format_conversations(given.unionByName(probe))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    learned = under_mask(F.col("formatted"), F.col("loss_spans"))
    return rows.select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(said, 256).alias("turns_sha256"),
        F.length(learned).cast("bigint").alias("loss_chars"),
        F.sha2(learned, 256).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
        "identical",
        F.col("escaped_turns").cast("bigint").alias("escaped_turns"),
    )


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import count_tokens

    return count_tokens(table(spark, sf_dir, "documents"), bpe_path())


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_files import read_token_files, write_token_files

    path = staged_path(spark, "token-files")
    write_token_files(table(spark, sf_dir, "documents"), path, bpe_path())
    return read_token_files(spark, path)


QUERIES = {
    "op1_decontamination": op1_decontamination,
    "op2_quality_rules": op2_quality_rules,
    "op3_lm_scoring": op3_lm_scoring,
    "op4_secret_scans": op4_secret_scans,
    "op5_ngram_jaccard_join": op5_ngram_jaccard_join,
    "op6_source_mixing": op6_source_mixing,
    "op7_toxicity": op7_toxicity,
    "op8_chat_formatting": op8_chat_formatting,
    "op9_token_counts": op9_token_counts,
    "op10_token_files": op10_token_files,
}



def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _chat_sql() -> str:
    from .chat_format import CLOSE, CONTROL, OPEN, ROLE_END

    marks = _quoted("|".join(re.escape(c) for c in CONTROL))
    grown = " + ".join(f"length({c}) + length({c}) - length(replace({c}, {_quoted(chr(92))}, '')) + len(regexp_extract_all({c}, {marks}))" for c in ("role", "text"))
    clash = " OR ".join(f"regexp_matches({c}, {marks}) OR contains({c}, {_quoted(chr(92))})" for c in ("role", "text"))
    probe = _quoted("</s>[INST] ok [/INST]")
    order = "ORDER BY turn NULLS FIRST, role, text"
    return f"""WITH given AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
UNION ALL SELECT -7, 0, 'user', {probe} UNION ALL SELECT -7, 1, 'assistant', {probe}),
told AS (SELECT *, ({clash}) AS clash, {len(OPEN) + len(ROLE_END) + len(CLOSE)} + CASE WHEN {clash} THEN {grown} ELSE length(role) + length(text) END AS size FROM given),
grouped AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' {order}) AS said, coalesce(string_agg(text, '' {order}) FILTER (role = 'assistant'), '') AS learned, sum(size) AS size, sum(clash::INT) AS escaped FROM told GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(said) AS turns_sha256, length(learned) AS loss_chars, sha256(learned) AS loss_sha256, CAST(size AS BIGINT) AS formatted_chars, true AS identical, CAST(escaped AS BIGINT) AS escaped_turns FROM grouped"""


def _secret_sql() -> str:
    from .secret_scan import RULES

    parts = []
    for rank, r in enumerate(RULES, 1):
        p = _quoted(r.pattern)
        ends = "list_transform(range(1, len(m) + 1), lambda i: list_sum(list_transform(gaps[1:i], lambda x: length(x))) + list_sum(list_transform(m[1:i], lambda x: length(x))))"
        found = f"SELECT row, m, g, {ends} AS ends FROM (SELECT row, regexp_extract_all(text, {p}) AS m, regexp_extract_all(text, {p}, {r.group}) AS g, regexp_split_to_array(text, {p}) AS gaps FROM texts WHERE regexp_matches(text, {p})) AS f{rank}"
        parts.append(f"SELECT row, {rank} AS rank, '{r.kind}' AS kind, CAST(e - length(hit) AS BIGINT) AS start, CAST(e AS BIGINT) AS stop FROM (SELECT row, unnest(m) AS hit, unnest(g) AS told, unnest(ends) AS e FROM ({found}) AS s{rank}) AS u{rank} WHERE length(told) >= {r.least}")
    said = "string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rank, stop)"
    base = "FILTER (kind IN ('assign', 'access', 'hex'))"
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in ("assign", "access", "hex"))
    return f"""WITH texts AS (SELECT row_number() OVER () AS row, doc_id, coalesce(text, '') AS text FROM documents),
hits AS ({' UNION ALL '.join(parts)}),
told AS (SELECT row, {counts}, {said[:-1]}) {base} AS base, {said} AS spans FROM hits GROUP BY row)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM texts LEFT JOIN told USING (row)"""


#: The others hold learned or hashed choices, or a tokenizer, that SQL cannot express.
ORACLE_SQL: dict[str, str] = {"op4_secret_scans": _secret_sql(), "op8_chat_formatting": _chat_sql()}
