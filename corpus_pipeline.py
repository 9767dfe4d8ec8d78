"""From raw documents to packed sequences: toxicity, line dedup, near-dedup, decontamination, packing.

Every stage gets what its predecessor kept, written as Parquet and read again, and all
but the last return the columns of ``documents``. The text of a document changes in
line dedup only; n_chars follows it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilereach.lineage import shared_folder
from tilereach.llm import decontaminate, line_dedup, packing, simhash, toxicity
from tilereach.llm.common import DOCUMENT_COLUMNS, table


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under one half; examples are the labelled ones among them."""
    docs = docs.select(*DOCUMENT_COLUMNS)
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs, model).filter("toxicity.score < 0.5").select(*DOCUMENT_COLUMNS)


def strip_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without cross-site boilerplate lines; those of nothing else stay whole."""
    stripped = line_dedup.strip_boilerplate(docs.select(*DOCUMENT_COLUMNS)).select("doc_id", F.col("dedup.kept").alias("text"), "lang", "source")
    return stripped.withColumn("n_chars", F.length("text").cast("long")).select(*DOCUMENT_COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of least id, of each class of near copies: SimHash first, then an exact search for what its radius leaves out."""
    return simhash.keep_one_of_each(docs).select(*DOCUMENT_COLUMNS)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that cover no benchmark item."""
    return decontaminate.find_leaks(docs.select(*DOCUMENT_COLUMNS), table(spark, sf_dir, "benchmark")).filter(~decontaminate.leaking()).select(*DOCUMENT_COLUMNS)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of every document with their sequence and offset."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", reject_toxic),
    ("line dedup", strip_lines),
    ("simhash near-dedup", drop_near_copies),
    ("benchmark decontamination", drop_leaks),
    ("packing", pack_sequences),
]

#: Nearest neighbours, tiling and byte-pair encoding have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written to the shared folder and read again."""
    folder = shared_folder(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for number, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{number}")
        docs = spark.read.parquet(f"{folder}/{number}")
    return docs
