"""The corpus pipeline: quality filter, line dedup, near-dedup, mixing, packing.

Each stage works on what the stage before it kept, and all but the last return the columns
of ``documents``. Between stages the rows are written as Parquet and read again.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structmine.llm import line_dedup, packing, quality, simhash, source_mixing


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that the quality classifier rejects; the rest is unchanged."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), quality.learn_rows())


def line_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Delete later copies of repeated line runs from the texts; every document stays."""
    done = line_dedup.drop_repeated_lines(docs)
    return done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))


def near_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document with the smallest identifier of each group of near-duplicates."""
    return simhash.near_dedup(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Store all documents in the order that mixes the sources to their target weights."""
    return source_mixing.in_mixed_order(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pack all documents into token sequences that follow the mixed order: a row for each piece."""
    return packing.pack(docs, order=source_mixing.stored_order(docs))


STAGES = [
    ("quality classifier", quality_filter),
    ("line dedup", line_filter),
    ("SimHash near-dedup", near_filter),
    ("source mixing", mix),
    ("packing", pack),
]

#: Learned scores and bit-level hashes are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, one after the other, over the whole table."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    shared = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="structmine-pipeline-")
    base = f"{shared}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
    return docs
