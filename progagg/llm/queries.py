"""Registered queries of the training-data operators, and DuckDB SQL for those that SQL expresses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from progagg.llm.common import table
from progagg.session import ship_package


def tokenizer_path(name: str) -> str:
    from progagg import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_token_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.token_store import read_token_files, write_token_files

    folder, index = write_token_files(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"), end_id=2)
    return read_token_files(folder, index)


def op2_parity_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.jaccard_join import similarity_components

    return similarity_components(table(spark, sf_dir, "documents"))


def op3_window_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.decontaminate import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_cotrained_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.quality import score_documents, train

    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, train(docs, table(spark, sf_dir, "labels")))


def op5_rendezvous_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.sharding import assign_shards

    return assign_shards(table(spark, sf_dir, "documents"), 24)


def op6_chat_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.chat import chat_digests

    extra = spark.sql(r"select bigint(-7) as conv_id, turn, role, r'\### Assistant: </turn> ok' as text from values (0L, 'user'), (1L, 'assistant') as t(turn, role)")
    return chat_digests(table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra))


def op7_template_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.html_text import extract_main_text

    return extract_main_text(table(spark, sf_dir, "pages"))


def op8_warc_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.warc import read_archives, record_digests, write_archives

    folder, index = write_archives(table(spark, sf_dir, "pages"), min_bytes=0)
    return record_digests(read_archives(folder, index))


def op9_wav_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.media import media_features

    return media_features(table(spark, sf_dir, "documents"))


def op10_piece_agenda(spark: SparkSession, sf_dir: str) -> DataFrame:
    from progagg.llm.piece_bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


def _shipped(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: f(ship_package(spark), sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_token_planes, op2_parity_join, op3_window_decontamination, op4_cotrained_quality, op5_rendezvous_shards, op6_chat_turns, op7_template_text, op8_warc_chunks, op9_wav_fingerprints, op10_piece_agenda]
    return {f.__name__: _shipped(f) for f in own}


_CHAT_SQL = r"""
with t as (
    select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
    union all select -7, 0, 'user', '\### Assistant: </turn> ok'
    union all select -7, 1, 'assistant', '\### Assistant: </turn> ok'
), o as (
    select *, lag(role) over (partition by conv_id order by turn nulls first, role, text) as before,
           row_number() over (partition by conv_id order by turn nulls first, role, text) as k from t
), e as (
    select *, length(role) + length(role) - length(replace(replace(replace(role, chr(92), ''), '<', ''), '>', ''))
           + length(text) + length(text) - length(replace(replace(replace(text, chr(92), ''), '<', ''), '>', '')) + 7 as chars from o
)
select conv_id, cast(count(*) as bigint) as n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' order by k)) as turns_sha256,
       cast(coalesce(sum(length(text)) filter (role = 'assistant'), 0) as bigint) as loss_chars,
       sha256(coalesce(string_agg(text, '' order by k) filter (role = 'assistant'), '')) as loss_sha256,
       cast(sum(chars) + 8 * count(*) filter (k = 1 or role <> before) as bigint) as formatted_chars
from e group by conv_id
"""


def oracle_sql() -> dict[str, str]:
    from progagg.llm import decontaminate

    return {"op3_window_decontamination": decontaminate.ORACLE_SQL, "op6_chat_turns": _CHAT_SQL}
