"""Placement of rows and the cutting of lineage between phases."""

from __future__ import annotations

import atexit
import gc
import tempfile
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[tempfile.TemporaryDirectory] = []


def ensure_checkpoints(spark: SparkSession) -> None:
    """Checkpoints go to the shared folder of the session; to a temporary one only where none is named (tests)."""
    if spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir():
        return
    folder = tempfile.TemporaryDirectory(prefix="sparkpaths-")
    _own.append(folder)
    atexit.register(folder.cleanup)
    spark.sparkContext.setCheckpointDir(folder.name)


@contextmanager
def loop_settings(spark: SparkSession, parts: int) -> Iterator[None]:
    """Inside the loop plans keep their hash placement: adaptive re-planning off, one partition count for all exchanges."""
    wanted = {"spark.sql.adaptive.enabled": "false", "spark.sql.shuffle.partitions": str(parts), "spark.sql.requireAllClusterKeysForCoPartition": "false"}
    before = {k: spark.conf.get(k) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def owner(parts: int, *keys: str) -> Column:
    """Worker that owns a row placed by the keys: the very function that places it."""
    return F.pmod(F.hash(*keys), F.lit(parts))


def portable_owner(node: Column, parts: int, seed: int = 0) -> Column:
    """A seeded owner that any SQL engine can reproduce, uniform over workers."""
    return portable_hash(F.lit(seed), node) % parts


def portable_hash(*keys: Column) -> Column:
    """The first 32 bits of an MD5 digest: the same number in any SQL engine."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[k.cast("string") for k in keys]).cast("binary")), 1, 8), 16, 10).cast("long")


def place(df: DataFrame, parts: int, *keys: str) -> DataFrame:
    """Rows hashed by the keys, in their order, and kept so in a reliable checkpoint: no phase sorts them again."""
    return kept(df.repartition(parts, *keys).sortWithinPartitions(*keys))


def kept(df: DataFrame) -> DataFrame:
    """A reliable checkpoint with its placement and order, but without the size that the planner guessed for it.

    A guess for a join is the product of those for its sides. Carried from phase to phase its number of digits grows
    threefold each time, so that after a dozen phases the driver's heap holds little else.
    """
    spark = df.sparkSession
    plan, none = df.checkpoint()._jdf.queryExecution().analyzed(), spark._jvm.scala.Option.empty()
    bare = plan.copy(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), spark._jsparkSession, none, none)
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, bare), spark)


def release(spark: SparkSession) -> None:
    """Let the driver give back the heap, checkpoints and shuffle files of plans that nobody holds any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def split_arcs(arcs: DataFrame, delta: float) -> tuple[DataFrame, DataFrame]:
    """Light arcs (weight up to delta) and heavy ones."""
    return arcs.where(F.col("w") <= delta), arcs.where(F.col("w") > delta)


def weight_class(w: Column, unit: float = 1.0) -> Column:
    """Power-of-two class of a weight: a partition column that lets any delta at a class border prune files."""
    return F.floor(F.log2(w / F.lit(unit))).cast("int")


def prefix_positions(df: DataFrame, order: list[str]) -> DataFrame:
    """A dense position for each row without one global sort task: rows are ranged, counted by range, and offset by the counts before."""
    from pyspark.sql import Window

    ranged = df.repartitionByRange(*order).withColumn("part", F.spark_partition_id()).checkpoint()
    counts = ranged.groupBy("part").agg(F.count("*").alias("n"))
    before = counts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    return ranged.join(before, "part").withColumn("position", F.col("before") + F.row_number().over(Window.partitionBy("part").orderBy(*order)) - 1).drop("part", "before")
