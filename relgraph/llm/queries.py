"""The registered queries of the text operators: whole tables, production parameters, digest columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe_replay, chat_format, decontaminate, jaccard_join, quality_ledger, substring_dedup, suffix_dedup, token_counts, training_order, warc
from .shared import shared_folder

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(name: str, oracle: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if oracle:
            ORACLES[name] = oracle
        return fn

    return keep


@register("op1_chat_format")
def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations")
    return chat_format.digest(chat_format.parse_transcripts(chat_format.as_transcript(turns), chat_format.fit(turns)))


@register("op2_substring_dedup")
def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.digest(substring_dedup.remove_repeated_passages(table(spark, sf_dir, "documents"), 13))


@register("op3_decontaminate")
def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


@register("op4_suffix_dedup")
def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digest(suffix_dedup.remove_repeated_strings(table(spark, sf_dir, "documents"), 200))


@register("op5_training_order")
def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    from relgraph import _tokenizer_assets as tokenizers

    return training_order.materialise(table(spark, sf_dir, "documents"), shared_folder(spark, "training-order"), tokenizers.path("byte_bpe_multi_50k.tiktoken"), tokenizers.PATTERN)


@register("op6_byte_bpe")
def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    from relgraph import _tokenizer_assets as tokenizers

    return bpe_replay.digest(table(spark, sf_dir, "documents"), tokenizers.path("byte_bpe_multi_50k.tiktoken"), tokenizers.PATTERN)


QUALITY_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
grams AS (SELECT r, i, count(*) OVER (PARTITION BY r, array_to_string(ws[i:i + 4], ' ')) AS n FROM (SELECT r, ws, unnest(range(1, len(ws) - 3)) AS i FROM d WHERE len(ws) >= 5)),
covered AS (SELECT r, count(DISTINCT p) AS n FROM (SELECT r, unnest(range(i, i + 5)) AS p FROM grams WHERE n > 1) GROUP BY r),
lines AS (SELECT r, count(*) AS n, count(DISTINCT line) AS kinds FROM (SELECT r, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY r),
m AS (SELECT d.r, doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0) AS BIGINT) AS word_chars,
  CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, CAST(coalesce(lines.n - kinds, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(lines.n, 0) AS BIGINT) AS n_lines,
  CAST(coalesce(covered.n, 0) AS BIGINT) AS n_repeat_words, CAST(length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) AS BIGINT) AS n_upper, CAST(length(t) - length(replace(t, '!', '')) AS BIGINT) AS n_bangs,
  CAST(len(list_filter(range(2, len(ws) + 1), lambda i: ws[i] = ws[i - 1])) AS BIGINT) AS n_stutter
  FROM d LEFT JOIN covered ON d.r = covered.r LEFT JOIN lines ON d.r = lines.r),
f AS (SELECT *, CAST((n_words < 10)::INT + 2 * (100 * n_repeat_words > 20 * n_words)::INT + 4 * (10 * n_symbols > n_words)::INT + 8 * (10 * n_dup_lines > 3 * n_lines)::INT
  + 16 * (word_chars < 2 * n_words OR word_chars > 15 * n_words)::INT + 32 * (2 * n_upper > word_chars)::INT + 64 * (4 * n_bangs > n_words)::INT + 128 * (n_words > 1000000)::INT + 256 * (2 * n_stutter > n_words)::INT AS BIGINT) AS failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failed & 3) <> 0 AS base_failed, (failed & 375) = 0 AS kept, failed,
  (failed & 7) = 0 AND bit_count(failed & 504) <= 1 AS kept_v2, CASE WHEN bit_count(failed & 375) = 1 THEN failed & 375 ELSE 0 END AS sole_reason FROM f
"""
ABLATION_SQL = QUALITY_SQL[: QUALITY_SQL.rindex("SELECT doc_id")] + " UNION ALL ".join(
    f"SELECT '{r.name}' AS rule, CAST(count(*) FILTER (WHERE failed & {1 << r.bit} <> 0) AS BIGINT) AS fails, CAST(count(*) FILTER (WHERE failed & 375 = {1 << r.bit}) AS BIGINT) AS fails_alone,"
    f" CAST(count(*) FILTER (WHERE failed & 375 = {1 << r.bit}) AS BIGINT) AS kept_without, CAST(coalesce(sum(n_words) FILTER (WHERE failed & 375 = {1 << r.bit}), 0) AS BIGINT) AS words_without FROM f"
    for r in quality_ledger.RULES
    if r.name in quality_ledger.POLICIES[quality_ledger.PRODUCTION].reject
)


@register("op7_quality_ledger", QUALITY_SQL)
def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_ledger.verdicts(table(spark, sf_dir, "documents"))


@register("quality_ablation", ABLATION_SQL)
def quality_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each rule of the production policy does, from the stored ledger."""
    return quality_ledger.ablation(quality_ledger.stored_ledger(table(spark, sf_dir, "documents")), quality_ledger.POLICIES[quality_ledger.PRODUCTION])


@register("op8_jaccard_join")
def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.similar_documents(table(spark, sf_dir, "documents"))


@register("op9_warc_index")
def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.digest(spark, table(spark, sf_dir, "pages"), shared_folder(spark, "warc"))


@register("op10_token_counts")
def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    from relgraph import _tokenizer_assets as tokenizers

    return token_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizers.path("piece_bpe_32k.model"))
