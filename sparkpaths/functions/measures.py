"""Ratios, imbalance and scaling measures of runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.engine import Result


def run_summaries(spark: SparkSession, runs: list[tuple[str, Result]]) -> DataFrame:
    rows = [{"graph": g, **r.summary()} for g, r in runs]
    return spark.createDataFrame(rows, "graph string, mode string, delta double, parts int, epochs int, light_phases int, requests long, raw_requests long, relaxed long, bucket_moves long, collisions long, imbalance double, seconds double")


def request_ratio(summaries: DataFrame, over: str = "static", under: str = "dynamic") -> DataFrame:
    """Requests of one mode by those of the other, for each graph and delta."""
    return summaries.groupBy("graph", "delta").pivot("mode", [over, under]).agg(F.first("requests")).select("graph", "delta", (F.col(over) / F.col(under)).alias("request_ratio"))


def speedup(summaries: DataFrame) -> DataFrame:
    """Speed-up against the run with fewest workers, and efficiency (speed-up by workers)."""
    base = F.first("seconds").over(Window.partitionBy("graph", "mode").orderBy("parts"))
    return summaries.withColumn("speedup", base / F.col("seconds")).withColumn("efficiency", F.col("speedup") / F.col("parts"))


def imbalance(work: DataFrame) -> DataFrame:
    """(most - least) / total of a frame (worker, work)."""
    return work.agg(((F.max("work") - F.min("work")) / F.sum("work")).alias("imbalance"))
