"""A corpus pipeline of five stages over ``documents``; each stage's result is written and read again as the next one's input.

All stages but the last return the columns of their input, whatever their names (text, doc_id and source must be there). An empty
table stays empty at every stage. Rows without an id pass every stage; rows that repeat an id are documents of their own unless their
texts are near duplicates.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from proxgraph.llm import mixing, neardup, packing, quality, secret_scan
from proxgraph.llm.shared import drop_dir, fresh_dir, table


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the compression classifier rejects; null and empty texts get the score of an empty text. Without labels of both classes
    one score holds for all documents: the share of good labels."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of the least id of each group: shingles of five words, similarity 0.8 or more. Texts without words are near to nothing; of
    rows that repeat an id and its text one stays; rows without an id stay."""
    return neardup.keep_one(docs, width=5, percent=80)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Masks every secret found; all documents stay, null texts stay null, and ``n_chars`` follows the text where that column is there."""
    return secret_scan.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes each source's documents to its target, repeating whole documents where the target exceeds the source. Null sources are one source;
    documents without words are taken only with whole epochs."""
    return mixing.mixed_documents(docs)


def pack_bins(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs documents into bins of 2,048 words; one row per piece. Null and empty texts are a piece of length 0."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality classifier", keep_quality),
    ("near-duplicate removal", drop_near_duplicates),
    ("secret redaction", redact_secrets),
    ("source mixing", mix_sources),
    ("best-fit packing", pack_bins),
]
#: No SQL for a compression classifier; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    folder = fresh_dir(spark, "corpus-pipeline")
    for number, (_, stage) in enumerate(STAGES):
        out = f"{folder}/{number}"
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
        if number:
            drop_dir(spark, f"{folder}/{number - 1}")
    return docs
