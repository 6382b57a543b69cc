"""A corpus pipeline of five stages, each one of the training-data operators.

Every stage takes (spark, docs, sf_dir) and returns the rows that go on, with the columns of documents; the
last returns the encoded documents. ``run`` writes nothing itself: stages are chained as DataFrames.

Defined cases, for every stage: an empty table gives an empty one; extra columns, also of clashing names, are
carried along unread up to the last stage. The stages name their own for nulls, empty texts, ties and repeated rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from driftindex.llm import bpe, mixing, quality, simhash, suffix_dedup


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail a base rule, and those of rejected hosts, go.

    Null and empty texts have no words and go. Null sources are one host. Repeated rows are judged and kept each.
    """
    return quality.keep_good(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group the smallest doc_id stays. Fingerprints link through the index on positional bytes; near copies that
    differ in more bits are linked too (five-word shingles, similarity 0.8).

    Texts without a word, null ones included, are one group. A null doc_id comes last; of rows with equal ids, repeated
    rows too, any one stays.
    """
    return simhash.keep_first(docs)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated 200-byte strings are cut out of the texts, whole characters only; all documents stay.

    Null texts stay null and empty ones empty; of equal texts each loses what they share.
    """
    return suffix_dedup.strip_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are left out or repeated so that sources come to their share of all words.

    Null sources are one source, sorted last. Documents without words, null texts too, stand for no words: they are drawn
    with the others of their source. Repeated rows are drawn each.
    """
    return mixing.mixture(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids and decoded texts of what is left, with their counts and digests; a row per row.

    Null and empty texts have no tokens. Executors have held four stages before this one, so fewer words are remembered.
    """
    return bpe.encode_documents(docs, keep=True, cache=100_000)


STAGES = [("quality_rules", quality_rules), ("near_dedup", near_dedup), ("substring_dedup", substring_dedup), ("mix_sources", mix_sources), ("encode", encode)]

#: SQL cannot express fingerprints, suffix sorting, the cube method or BPE.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
