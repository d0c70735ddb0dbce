"""A corpus pipeline of five operators: quality rules, n-gram join, substring dedup, source mixing, piece encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; `run` writes it as Parquet in the shared folder and
reads it back as the next stage's documents.  All stages but the last return the columns of `documents`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from llm import mixing, ngramjoin, phrases, quality, subword
from llm.common import keep


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the current quality policy rejects go."""
    return quality.keep_good(docs)


def one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by n-gram Jaccard similarity, copies included, that with the smallest doc_id stays.

    A stage takes the usual five-word shingles and a similarity of 0.8 or more; the query `op5_ngram_join` has a
    contract of its own (four words, 0.85).
    """
    return ngramjoin.first_of_each(docs, words=5, num=80, den=100)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words that also start in a document with a smaller doc_id are cut out of the texts.

    n_chars follows the text; a document of which nothing is left goes.
    """
    cut = phrases.drop_repeats(docs)
    new = F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.char_length("text").cast("bigint"))
    return cut.withColumn("n_chars", new).where("text is null or text <> ''").select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated or left out so that sources come near their target weights."""
    return mixing.mix(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The columns of documents and the piece ids of each text."""
    return subword.encode(docs)


STAGES = [
    ("quality rules", good_documents),
    ("n-gram Jaccard join", one_of_each_class),
    ("substring dedup", without_repeats),
    ("mixing sources to target weights", mixed),
    ("SentencePiece encoding", encoded),
]

#: Segmentation by a vocabulary can't be said in SQL; tests compare the pipeline with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = keep(docs, f"stage{i}")
    return docs
