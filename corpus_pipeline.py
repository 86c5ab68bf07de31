"""A corpus pipeline: quality, exact duplicates, near duplicates, the mix of sources, and tokens.

Each stage takes (spark, docs, sf_dir) and returns a frame, which is written as Parquet and read again as the next one's docs.
All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tupleforge.llm.bpe import encode_documents
from tupleforge.llm.common import keep_table, table
from tupleforge.llm.exact_dedup import drop_exact_duplicates
from tupleforge.llm.jaccard_join import one_of_each_group
from tupleforge.llm.mixing import mix_sources
from tupleforge.llm.quality import held_out, keep_good
from tupleforge.llm.queries import token_digests


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier doesn't reject; it learns from the labels that aren't held out."""
    return keep_good(docs, table(spark, sf_dir, "labels"), ~held_out(F.col("doc_id")))


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_exact_duplicates(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return one_of_each_group(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mix_sources(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of every document, as their number and digest, with the digest of the text that they decode to."""
    return encode_documents(docs, token_digests, "n_tokens long, ids_sha256 string, decoded_sha256 string", carry=["doc_id", "source"])


STAGES = [("quality", quality), ("exact_duplicates", exact_duplicates), ("near_duplicates", near_duplicates), ("mix", mix), ("tokens", tokens)]

#: A trained classifier has no SQL; tests hold every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = keep_table(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
