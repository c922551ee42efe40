"""Arcs that arrive over time: distances only fall, so each batch continues from the last state."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.engine import delta_multi
from ..plans.layout import ensure_checkpoints


def update_distances(distances: DataFrame, arcs: DataFrame, new_arcs: DataFrame) -> DataFrame:
    """Distances after new_arcs have joined arcs: relaxations spread from what the new arcs improve."""
    ensure_checkpoints(distances.sparkSession)
    every = arcs.unionByName(new_arcs)
    nodes = F.broadcast(distances.select("sid").distinct()).join(new_arcs.select(F.explode(F.array("src", "dst")).alias("id")).distinct())
    state = distances.select("sid", "id", "dist").unionByName(nodes.join(distances, ["sid", "id"], "left_anti").select("sid", "id", F.lit(None).cast(distances.schema["dist"].dataType).alias("dist")))
    sent = state.where("dist is not null").join(new_arcs.select(F.col("src").alias("id"), "dst", "w"), "id")
    while True:
        best = sent.groupBy("sid", F.col("dst").alias("id")).agg(F.min(F.col("dist") + F.col("w")).alias("cand"))
        better = F.col("cand").isNotNull() & (F.col("dist").isNull() | (F.col("cand") < F.col("dist")))
        state = state.join(best, ["sid", "id"], "left").select("sid", "id", F.when(better, F.col("cand")).otherwise(F.col("dist")).alias("dist"), better.alias("changed")).checkpoint()
        changed = state.where("changed")
        state = state.select("sid", "id", "dist")
        if changed.isEmpty():
            return state
        sent = changed.select("sid", "id", "dist").join(every.select(F.col("src").alias("id"), "dst", "w"), "id")


def arc_stream(events: DataFrame, delay: str = "10 minutes", window: str = "1 hour") -> DataFrame:
    """Windowed arcs user -> key with their least value, late events dropped by watermark."""
    k = F.get_json_object("props", "$.k").cast("long")
    return (
        events.withColumn("at", F.col("ts").cast("timestamp"))
        .withWatermark("at", delay)
        .groupBy(F.window("at", window), (2 * F.col("user_id")).alias("src"), (2 * k + 1).alias("dst"))
        .agg(F.round(F.min("value") * 100).cast("long").alias("w"))
    )


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def sliding_arcs(events: DataFrame, delay: str = "10 minutes", window: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    """As arc_stream, in windows that overlap."""
    k = F.get_json_object("props", "$.k").cast("long")
    at = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)
    return at.groupBy(F.window("at", window, slide), (2 * F.col("user_id")).alias("src"), (2 * k + 1).alias("dst")).agg(F.round(F.min("value") * 100).cast("long").alias("w"))


def session_steps(events: DataFrame, delay: str = "10 minutes", gap: str = "30 minutes") -> DataFrame:
    """Events of each user by session: a session ends when nothing comes for the gap."""
    at = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)
    return at.groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n"), F.min("value").alias("least"))


def once(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Each event id once, however often it arrives within the watermark."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"])


def recompute_after(distances: DataFrame, arcs: DataFrame, gone: DataFrame, delta: float) -> DataFrame:
    """Distances after arcs (src, dst) were taken away: a loss can raise distances, so each source is solved again on what is left."""
    sources = [r["sid"] for r in distances.select("sid").distinct().collect()]
    left = arcs.join(gone.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "w")
    return delta_multi(left, sources, delta).distances


def upsert_arcs(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """Arcs user - key with their least value, merged batch by batch. Batch b writes version b from version b - 1, so running it again changes nothing."""
    k = F.get_json_object("props", "$.k").cast("long")
    seen: list[int] = []

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.select((2 * F.col("user_id")).alias("src"), (2 * k + 1).alias("dst"), F.round(F.col("value") * 100).cast("long").alias("w"))
        every = new if number == 0 else new.unionByName(batch.sparkSession.read.parquet(f"{path}/v{number - 1}"))
        every.groupBy("src", "dst").agg(F.min("w").alias("w")).write.mode("overwrite").parquet(f"{path}/v{number}")
        seen.append(number)

    event_stream(spark, sf_dir).writeStream.foreachBatch(merge).option("checkpointLocation", f"{path}/progress").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/v{max(seen)}")
