"""Training-corpus pipeline: quality, near duplicates, benchmark leaks, then piece encoding of what is left."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from progagg.llm.common import bound_batches, small_batches, stored, table
from progagg.llm.decontaminate import remove_documents
from progagg.llm.jaccard_join import one_of_each
from progagg.llm.piece_bpe import encode_documents
from progagg.llm.quality import keep_good
from progagg.llm.queries import tokenizer_path
from progagg.session import ship_package


def _prepared(spark: SparkSession) -> SparkSession:
    """Ship the package; bound the session's Arrow batches, as a stage's result is computed after the stage has returned."""
    bound_batches(spark)
    return ship_package(spark)


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier rejects go."""
    return keep_good(docs, table(_prepared(spark), sf_dir, "labels"))


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the document with the smallest id stays."""
    _prepared(spark)
    return one_of_each(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark window go."""
    return remove_documents(docs, table(_prepared(spark), sf_dir, "benchmark"))


def sentencepiece_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of every document that is left."""
    _prepared(spark)
    return encode_documents(docs, tokenizer_path("piece_bpe_32k.model"))


STAGES = [
    ("quality classifier", quality_classifier),
    ("n-gram Jaccard join", ngram_jaccard_join),
    ("benchmark decontamination", benchmark_decontamination),
    ("SentencePiece encoding and decoding", sentencepiece_encoding),
]

#: SQL expresses neither the fitted classifier nor the piece merges; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents; each stage's result is written and read again."""
    docs = table(spark, sf_dir, "documents")
    with small_batches(spark):
        for name, stage in STAGES:
            docs = stored(stage(spark, docs, sf_dir), name.split()[0].lower())
    return docs
