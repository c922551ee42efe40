"""Buckets kept as an append-only log of moves, with gaps that are collapsed at a threshold."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints, prefix_positions


class BucketLog:
    """Rows (id, bucket, version, position); a node's highest version says where it is, a null bucket that it left all buckets.

    An append takes places behind the last one, found by counts of ranges and their running sums, so writers need no
    lock. Older rows of a node are gaps.
    """

    def __init__(self, spark: SparkSession, threshold: float = 0.5):
        ensure_checkpoints(spark)
        self.rows = spark.createDataFrame([], "id long, bucket long, version long, position long")
        self.threshold, self.version, self.n_rows, self.compactions = threshold, 0, 0, 0

    def append(self, moves: DataFrame) -> None:
        """moves: (id, bucket), a node once; the log collapses if its gaps pass the threshold."""
        self.version += 1
        new = prefix_positions(moves.select("id", "bucket"), ["bucket", "id"]).select("id", "bucket", F.lit(self.version).cast("long").alias("version"), (F.col("position") + self.n_rows).alias("position"))
        self.rows = self.rows.unionByName(new).checkpoint()
        self.n_rows = self.rows.count()
        if self.gap_ratio() > self.threshold:
            self.compact()

    def live(self) -> DataFrame:
        last = self.rows.groupBy("id").agg(F.max_by(F.struct("bucket", "version", "position"), "version").alias("x"))
        return last.select("id", "x.*").where("bucket is not null")

    def gap_ratio(self) -> float:
        return 1 - self.live().count() / self.n_rows if self.n_rows else 0.0

    def lowest(self) -> int | None:
        return self.live().agg(F.min("bucket")).first()[0]

    def compact(self) -> None:
        kept = prefix_positions(self.live().select("id", "bucket", "version"), ["bucket", "id"])
        self.rows = kept.select("id", "bucket", "version", "position").checkpoint()
        self.n_rows, self.compactions = self.rows.count(), self.compactions + 1


def gaps_by_bucket(log: DataFrame) -> DataFrame:
    """(bucket, rows, live): how full each bucket's part of the log is."""
    newest = Window.partitionBy("id").orderBy(F.desc("version"))
    marked = log.withColumn("live", (F.row_number().over(newest) == 1).cast("long"))
    return marked.where("bucket is not null").groupBy("bucket").agg(F.count("*").alias("rows"), F.sum("live").alias("live"))
