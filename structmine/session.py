"""Session helpers: tables, partition counts, and lineage cuts."""

from __future__ import annotations

import json
import tempfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def width(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


#: Rows of a table that is sent to every task; a table with more is joined by a shuffle.
SENT_ROWS = 100_000
#: Parts that a hot key of a shuffled join is cut into.
SALTS = 32


def join_few(rows: DataFrame, few: DataFrame, on: list[str], salt: Column) -> DataFrame:
    """Inner join of many rows with a table that is mostly small but may grow.

    Its size is checked: up to SENT_ROWS it goes to every task and ``rows`` stay where they
    are. Beyond that both are shuffled, ``rows`` salted by ``salt`` (a hash that differs within
    a hot key) and ``few`` repeated for each salt, so that no key fills a task. ``few`` should
    be frozen.
    """
    if few.limit(SENT_ROWS + 1).count() <= SENT_ROWS:
        return rows.join(F.broadcast(few), on)
    salted = rows.withColumn("_salt", F.pmod(salt, F.lit(SALTS)).cast("int"))
    every = few.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return salted.join(every, [*on, "_salt"]).drop("_salt")


def frozen(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the folder of ``spark.checkpoint.dir``; a temporary one only where that is unset."""
    spark = df.sparkSession
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="structmine-checkpoint-"))
    # What a checkpoint was made from is not read again, so its shuffle files may go. A plan
    # takes this setting when it is made, hence the new one.
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        return df.select("*").checkpoint(eager=True)
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def literal_rows(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A few driver-made rows as a plan without Python."""
    cell = F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")
    return spark.range(1).select(F.inline(cell))
