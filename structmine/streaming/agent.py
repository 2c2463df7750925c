"""The agent that keeps a lattice up to date while snapshots of the sources arrive.

Each file of the watched folder holds snapshot rows (collection, source, tree_id, tick, text,
gone): new or changed trees, and trees that are gone. A micro-batch is reduced to the last
state of each tree and compared with the stored state of those trees only; the difference is
the net change, which is folded into the lattice by ``maintain``.

What a refresh costs follows the change and the lattice, not the trees. The state of the
trees is a log of changed rows in buckets by tree, of which only the touched buckets are read;
the structures are a log of signed weights, which is added up and scanned only if a newly
frequent pattern asks for it; the numbers of trees and items lie beside the lattice. All
parts are written under the version that they make, and the version counts once the store
has its head: a batch that is replayed after a failure replaces what it left.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.window import Window

from ..plans import evolve, maintain, mining
from ..plans.store import LatticeStore
from ..session import frozen

ROW = "collection string, source string, tree_id bigint, tick bigint, text string, gone boolean"


KEYS = ["collection", "source", "tree_id"]


@dataclass
class Agent:
    """buckets: parts of the log of trees; a change of fewer trees reads as many parts at most."""

    spark: SparkSession
    path: str
    min_support: str
    reading: str = "tree"
    max_k: int | None = None
    max_depth: int | None = None
    buckets: int = 64

    @property
    def store(self) -> LatticeStore:
        return LatticeStore(self.spark, f"{self.path}/store")

    def _bucket(self):
        return F.pmod(F.xxhash64(*KEYS), F.lit(self.buckets)).cast("int")

    def _write(self, version: int, state: DataFrame, shapes: DataFrame) -> None:
        """state: KEYS, text, gone; shapes: collection, text, weight (signed)."""
        log = state.select(*KEYS, "text", "gone").withColumn("bucket", self._bucket())
        log.write.mode("overwrite").partitionBy("bucket").parquet(f"{self.path}/state/version={version}")
        shapes.write.mode("overwrite").parquet(f"{self.path}/shapes/version={version}")

    def _log(self, part: str, version: int) -> DataFrame:
        """A log up to a version in force; what a failed batch left beyond it is not seen."""
        return self.spark.read.parquet(f"{self.path}/{part}").filter(F.col("version") <= version)

    def trees(self, version: int | None = None, of: DataFrame | None = None) -> DataFrame:
        """The trees as of a version (collection, source, tree_id, text); ``of``: those with these keys only."""
        log = self._log("state", version or self.store.latest().version)
        if of is not None:
            touched = [r.bucket for r in of.select(self._bucket().alias("bucket")).distinct().collect()]
            log = log.filter(F.col("bucket").isin(touched)).join(of.select(*KEYS), KEYS, "left_semi")
        last = Window.partitionBy(*KEYS).orderBy(F.desc("version"))
        return log.withColumn("r", F.row_number().over(last)).filter("r = 1 AND NOT gone").select(*evolve.SNAPSHOT)

    def shapes(self, version: int | None = None) -> DataFrame:
        """All distinct structures as of a version, as a plan."""
        log = self._log("shapes", version or self.store.latest().version)
        sums = log.groupBy("collection", "text").agg(F.sum("weight").alias("weight")).filter("weight != 0")
        return evolve.with_seq(sums, self.reading)

    def start(self, snapshot: DataFrame) -> int:
        """Mine a first snapshot (collection, source, tree_id, text) and store it as version 1."""
        snapshot = frozen(snapshot.select(*evolve.SNAPSHOT))
        weights = frozen(evolve.weights(snapshot))
        result = mining.mine(evolve.with_seq(weights, self.reading), self.min_support, self.reading, max_k=self.max_k, max_depth=self.max_depth)
        self._write(1, snapshot.withColumn("gone", F.lit(False)), weights)
        return self.store.commit(result, "start")

    def refresh(self, rows: DataFrame, batch_id: str) -> int:
        """Fold in snapshot rows (ROW); returns the version in force afterwards."""
        heads, head = self.store.heads(), self.store.latest()
        if heads.filter(F.col("batch_id") == batch_id).count():
            return head.version
        last = Window.partitionBy(*KEYS).orderBy(F.desc("tick"), F.desc_nulls_last("text"))
        new = rows.withColumn("gone", F.coalesce("gone", F.lit(False))).withColumn("r", F.row_number().over(last))
        new = frozen(new.filter("r = 1").drop("r"))
        delta = frozen(evolve.diff(self.trees(head.version, new), new.filter("NOT gone").select(*evolve.SNAPSHOT)))
        result, version = self.store.load(head.version), head.version + 1
        changed = frozen(evolve.signed_weights(delta))
        signed = evolve.with_seq(changed, self.reading)
        after = self._log("shapes", head.version).drop("version").unionByName(changed)
        after = after.groupBy("collection", "text").agg(F.sum("weight").alias("weight")).filter("weight != 0")
        updated = result if delta.isEmpty() else maintain.apply(result, signed, evolve.with_seq(after, self.reading))
        evolve.record(delta, f"{self.path}/history", version)
        told = delta.select(*KEYS, F.col("new_text").alias("text"), (F.col("op") == "delete").alias("gone"))
        self._write(version, told, changed)
        return self.store.commit(updated, batch_id)

    def watch(self, folder: str, every: str | None = None) -> StreamingQuery:
        """Fold in the files of a folder, one a batch: at a fixed interval, or all there are and stop."""
        stream = self.spark.readStream.schema(ROW).option("maxFilesPerTrigger", 1).parquet(folder)
        writer = stream.writeStream.option("checkpointLocation", f"{self.path}/progress").foreachBatch(lambda df, i: self._batch(df, i))
        writer = writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)
        return writer.start()

    def _batch(self, df: DataFrame, batch: int) -> None:
        self.refresh(df, f"stream-{batch}")
