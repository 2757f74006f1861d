"""A corpus pipeline of five stages, each on all that the one before kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the
last return the columns of ``documents``.  :func:`run` writes what a stage
returns as Parquet in the shared folder and reads it again for the next.
Every stage makes an empty table of an empty one and takes further columns of any name.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from coverspark.llm import langid, linededup, mixing, neardup, pieces
from coverspark.llm.common import few_broadcasts, small_batches, table, tidied, written
from coverspark.llm.queries import tokenizer_path


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without a known language go; the language models are fitted to ``docs``.
    Null and empty texts and those without a letter have none and go; without labelled rows all go."""
    tidied(spark)
    few_broadcasts(spark)
    small_batches(spark)
    return langid.accepted(docs, langid.train(docs))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines found in ten documents or more go; no document goes.  A null text
    stays null, one that loses all its lines becomes empty, repeated rows are one document."""
    tidied(spark)
    few_broadcasts(spark)
    return linededup.without_shared_lines(docs)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that share 0.8 or more of their five-word shingles with an earlier one go:
    SimHash groups first, then MinHash bands for what its radius does not reach.
    Of rows with the same words the smallest id stays, null ids last; texts without words are copies of each other."""
    few_broadcasts(spark)
    small_batches(spark)
    return neardup.keep_one(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, in the order of training.  A
    null source is a source, empty texts count no words, repeated rows share their copies."""
    tidied(spark)
    few_broadcasts(spark)
    return mixing.mixed(docs)


def sentencepiece_coding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each text of the mix, a
    row for each copy; a null or empty text has the end id only."""
    tidied(spark)
    small_batches(spark)
    return pieces.digests(docs, tokenizer_path("piece_bpe_32k.model"))


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("simhash_near_dedup", simhash_near_dedup),
    ("source_mixing", source_mixing),
    ("sentencepiece_coding", sentencepiece_coding),
]

#: SQL has neither the language models nor the fingerprints; tests hold run() against counts, tokens and texts worked out without the operators
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
