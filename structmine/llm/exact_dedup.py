"""Exact deduplication by a content sort, with DataFrame operations only.

Sampled splitters deal the normalised texts out by range (a bounded prefix, then a hash
of the whole text, then a salt, so that a text with very many copies spreads over many
partitions); each partition sorts externally, equal texts become neighbours, and the
window's group boundaries compare neighbours in full. Of each salted run the smallest
identifier is a candidate, and the few candidates of a text settle on one.

Defined results: null text counts as empty; a null identifier sorts last and stays only
where its text has no other; of repeated rows exactly one stays; an empty table gives an
empty result; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import ASCII_SPACE, frozen, table, width

PREFIX_CHARS = 32


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each input row: id, keep_id, group_size, kept, text_sha256."""
    spark = docs.sparkSession
    n = width(spark)
    body = F.regexp_replace(F.coalesce(F.col(text_col), F.lit("")), ASCII_SPACE, " ")
    rows = docs.select(F.col(id_col).alias("id"), body.alias("body")).select(
        "id",
        "body",
        F.substring("body", 1, PREFIX_CHARS).alias("prefix"),
        F.xxhash64("body").alias("hashed"),
        F.pmod(F.xxhash64("id"), F.lit(n)).cast("int").alias("salt"),
    )
    same = Window.partitionBy("prefix", "hashed", "salt", "body")
    ordered = same.orderBy(F.col("id").asc_nulls_last())
    runs = frozen(
        rows.repartitionByRange(n, "prefix", "hashed", "salt")
        .withColumns(
            {
                "place": F.row_number().over(ordered),
                "copies": F.count(F.lit(1)).over(same),
                "sha": F.sha2(F.col("body").cast("binary"), 256),
            }
        )
        .select("id", "salt", "place", "copies", "sha")
    )
    text = Window.partitionBy("sha")
    settled = (
        runs.filter("place = 1")
        .withColumns(
            {
                "keep_id": F.min("id").over(text),
                "group_size": F.sum("copies").over(text),
                "chosen": F.row_number().over(text.orderBy(F.col("id").asc_nulls_last(), "salt")) == 1,
            }
        )
        .select("sha", "salt", "keep_id", "group_size", "chosen")
    )
    return runs.join(settled, ["sha", "salt"]).select(
        F.col("id").alias(id_col),
        "keep_id",
        "group_size",
        (F.col("chosen") & (F.col("place") == 1)).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH n AS (
  SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS body FROM documents
)
SELECT doc_id,
       min(doc_id) OVER (PARTITION BY body) AS keep_id,
       count(*) OVER (PARTITION BY body) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY body) AS kept,
       sha256(body) AS text_sha256
FROM n
"""

QUERIES = {"op8_exact_dedup": op8_exact_dedup}
ORACLES = {"op8_exact_dedup": ORACLE}
