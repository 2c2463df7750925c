"""A versioned store of the mined lattice and of the trees it was mined from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import literal_rows
from .mining import MiningResult

HEAD = "version bigint, batch_id string, reading string, min_support string, max_k bigint, max_depth bigint"


class LatticeStore:
    """``<path>/lattice``, ``<path>/counts`` and ``<path>/head``, by version; all access is Spark's.

    The lattice holds frequent patterns and border, the counts all items' numbers of trees and
    the collections' sizes: what a change is folded into without reading the trees.

    A version counts once its head row is written, so a commit that dies half-way leaves the
    last version in force. A batch identifier is committed at most once: repeating it is a
    no-op, which makes a streaming sink idempotent.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def heads(self) -> DataFrame | None:
        hadoop = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/head")
        fs = hadoop.getFileSystem(self.spark._jsc.hadoopConfiguration())
        return self.spark.read.schema(HEAD).parquet(f"{self.path}/head") if fs.exists(hadoop) else None

    def latest(self):
        heads = self.heads()
        return None if heads is None else heads.orderBy(F.desc("version")).first()

    def load(self, version: int | None = None) -> MiningResult:
        head = self.latest() if version is None else self.heads().filter(F.col("version") == version).first()
        if head is None:
            raise LookupError(f"no such version in {self.path}")
        rows, counts = (self.spark.read.parquet(f"{self.path}/{part}/version={head.version}") for part in ("lattice", "counts"))
        return MiningResult(rows, head.reading, head.min_support, counts, head.max_k, head.max_depth)

    def commit(self, result: MiningResult, batch_id: str) -> int:
        """Write a new version and return its number, or the number that this batch already has.

        Reading, threshold, largest size and depth must stay those of the first version:
        stored counts say nothing about patterns that were never counted.
        """
        own = (result.reading, result.min_support, result.max_k, result.max_depth)
        heads, last = self.heads(), self.latest()
        if heads is not None and (known := heads.filter(F.col("batch_id") == batch_id).first()):
            return known.version
        if last and (last.reading, last.min_support, last.max_k, last.max_depth) != own:
            raise ValueError("reading, threshold, largest size and depth must not change between versions")
        version = (last.version if last else 0) + 1
        result.lattice.write.mode("overwrite").parquet(f"{self.path}/lattice/version={version}")
        result.counts.write.mode("overwrite").parquet(f"{self.path}/counts/version={version}")
        head = {"version": version, "batch_id": batch_id} | dict(zip(("reading", "min_support", "max_k", "max_depth"), own, strict=True))
        kinds = HEAD.replace(" bigint", ":bigint").replace(" string", ":string")
        literal_rows(self.spark, [head], kinds).coalesce(1).write.mode("append").parquet(f"{self.path}/head")
        return version


def save_forest(forest: DataFrame, name: str, mode: str = "overwrite", buckets: int | None = None) -> None:
    """The prepared forest as Parquet, partitioned by collection.

    With ``buckets``, ``name`` is a table, bucketed and sorted by tree, so that joins of two such
    tables on the tree need no shuffle; else it is a path.
    """
    writer = forest.write.mode(mode).partitionBy("collection")
    if buckets:
        writer.format("parquet").bucketBy(buckets, "tree_id").sortBy("tree_id").saveAsTable(name)
    else:
        writer.parquet(name)
