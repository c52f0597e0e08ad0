"""A corpus pipeline of five stages: toxicity, line de-duplication, near duplicates, mixing, encoding.

Each stage takes (spark, docs, sf_dir) and all that its predecessor kept. All but the last return the
columns of documents; n_chars follows the text where a stage changes it. Empty tables pass through.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathlake.llm import jaccard_join, line_dedup, mixing, queries, toxicity
from pathlake.llm.common import materialise, read


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model accepts. The model learns from labels of the documents at hand."""
    model = toxicity.train(docs, read(spark, sf_dir, "labels"))
    return docs.where(toxicity.score_of(F.col("text"), model) < toxicity.THRESHOLD)


def drop_common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that ten or more of them hold."""
    out = line_dedup.drop_frequent_lines(docs, counts=("__n_lines", "__n_dropped"))
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates, that with the smallest id; documents without words stay."""
    return jaccard_join.one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mix(docs).select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row for each copy: doc_id, n_tokens and digests of its token ids and of the decoded bytes."""
    return queries.op7_bpe(spark, sf_dir, docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_common_lines),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("mixing", mix_sources),
    ("byte_bpe", encode),
]
ORACLE_SQL = None  # the fitted model, the join's components and the random rounding aren't SQL; tests hold each stage of run() against plain Python


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each document of the mix, a row for each copy.

    Null and empty texts pass every stage but the mix, which takes no copies of documents without words.
    Repeated rows are near duplicates of each other. An empty table gives no rows.
    """
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
