"""A corpus from raw documents to token ids: quality rules, line dedup, near-duplicate removal, mixing, encoding.

Every stage takes (spark, docs, sf_dir) and returns a frame that is written as Parquet and read again as the next
one's documents. All but the last return the columns of documents. Texts are read whole in every stage; an empty table passes through
all of them; columns beside doc_id, text, lang, source and n_chars may have any name.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from star_itemsets.llm import bpe, jaccard_join, line_dedup, mixing, quality_rules
from star_itemsets.llm.common import stage, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that fail the base rule or a certified cut-off; null and empty texts fail it. Repeated rows share a verdict."""
    return quality_rules.filter_quality(docs, table(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes repeated passages out of the texts; every row stays, also with a null or an emptied text."""
    out = line_dedup.dedup_lines(docs, long_runs=True).drop("lines_removed")
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the least id of each component; texts without a word and rows without an id are their own."""
    return jaccard_join.one_of_each(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats and selects documents until sources reach their targets; equal rows count each. A text without a word is never taken."""
    return mixing.apply_mix(docs)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every row of the mix, with digests of the ids and of what they decode to; a null text has none."""
    return bpe.encode_documents(docs, bpe.public_vocabulary())


STAGES = [("quality", quality), ("lines", lines), ("near_duplicates", near_duplicates), ("mixture", mixture), ("token_ids", token_ids)]

#: Token ids can't be expressed in SQL; the tests hold the run against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
