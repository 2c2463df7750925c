"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from contextlib import contextmanager

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .flat_text import release

#: ASCII white space as the contracts of the operators spell it.
ASCII_SPACE = r"[\x20\x09-\x0D]+"
ASCII_WORD = r"[^\x20\x09-\x0D]+"
#: Groups that are sent to every task whatever their sizes.
FEW_GROUPS = 10_000
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def width(spark: SparkSession) -> int:
    """The session's number of shuffle partitions, which operators size their buckets by."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def frozen(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder that the cluster names.

    ``spark.checkpoint.dir`` is read from the session; only where it is unset (tests) a
    temporary folder is made.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="structmine-checkpoint-"))
    # What the checkpoint was made from is not read again: its shuffle files can go at once.
    # A plan takes this setting when it is made, hence the new one.
    with setting(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true"):
        done = df.select("*").checkpoint(eager=True)
    _shrink(spark)
    _trim(spark)
    return done


def _shrink(spark: SparkSession) -> None:
    """Have the driver give memory back once its heap has grown to half of what it may take.

    Little of it lives (plans and broadcasts of jobs that are over), but between the many short
    jobs of an operator the heap would grow to its bound, on top of what the JVM takes besides.
    """
    heap = spark.sparkContext._jvm.Runtime.getRuntime()
    if 2 * heap.totalMemory() > heap.maxMemory():
        spark.sparkContext._jvm.System.gc()


def _trim(spark: SparkSession) -> bool:
    """Give the system back what the driver's two processes have freed outside the Java heap.

    The compiler and the codecs of the JVM free much of what they take, but glibc keeps it for
    each thread's arena. False where the JVM has no such command (others than HotSpot, older ones).
    """
    release()
    gateway, jvm = spark.sparkContext._gateway, spark.sparkContext._jvm
    kind = jvm.java.lang.Class.forName
    names = ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")
    kinds, values = gateway.new_array(jvm.java.lang.Class, len(names)), gateway.new_array(jvm.java.lang.Object, len(names))
    for i, name in enumerate(names):
        kinds[i] = kind(name)
    values[0], values[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
    server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
    try:  # by the interface: the server's own class is closed to callers
        kind("javax.management.MBeanServerConnection").getMethod("invoke", kinds).invoke(server, values)
    except Py4JJavaError:
        return False
    return True


@contextmanager
def setting(spark: SparkSession, key: str, value: str) -> Iterator[None]:
    """A session setting (one that may change at run time) for the length of a block."""
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def small_table(spark: SparkSession, rows_json: str, schema: str) -> DataFrame:
    """A few rows made on the driver, as a plan without Python."""
    cell = F.from_json(F.lit(rows_json), f"array<struct<{schema}>>")
    return spark.range(1).select(F.explode(cell).alias("r")).select("r.*")


def null_safe(left: Column, right: Column) -> Column:
    return left.eqNullSafe(right)


def running_total(df: DataFrame, by: list[str], order: list[str], size: str, out: str) -> DataFrame:
    """Add ``out``: the sum of ``size`` over all earlier rows of the same ``by`` group.

    A range sort deals the rows out, so one group may span any number of partitions and no
    task holds a whole group. Partition totals (at most a row for each partition and group)
    give every partition its starting value. ``by`` columns must not hold nulls.
    """
    spark = df.sparkSession
    dealt = frozen(df.repartitionByRange(width(spark), *by, *order).withColumn("_part", F.spark_partition_id()))
    totals = dealt.groupBy(*by, "_part").agg(F.sum(size).alias("_total"))
    before = Window.partitionBy(*by).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = totals.select(*by, "_part", F.coalesce(F.sum("_total").over(before), F.lit(0)).alias("_start"))
    within = Window.partitionBy(*by, "_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    joined = dealt.join(starts, [*by, "_part"])
    return joined.withColumn(out, F.col("_start") + F.coalesce(F.sum(size).over(within), F.lit(0))).drop("_part", "_start")


def join_groups(rows: DataFrame, groups: DataFrame, key: list[str], count: str) -> DataFrame:
    """Inner join of ``rows`` with ``groups``, which has a row for each key and, in ``count``,
    how many of ``rows`` have it. Both should be frozen.

    Keys with over a thousandth of the rows are at most 1,000, so they are broadcast and
    their rows stay where they are; no other key can fill a task. Groups that are FEW_GROUPS
    or fewer are all broadcast: the rows are the same, the plan is a third.
    """
    total, keys = groups.agg(F.sum(count), F.count(F.lit(1))).first()
    if keys <= FEW_GROUPS:
        return rows.join(F.broadcast(groups), key)
    most = max(1, total // 1000)
    hot = F.broadcast(groups.filter(F.col(count) > most))
    rest = rows.join(F.broadcast(hot.select(*key)), key, "left_anti")
    return rows.join(hot, key).unionByName(rest.join(groups.filter(F.col(count) <= most), key))
