"""Cleaning of graphs: connected components, and a shuffled numbering of nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints, portable_hash, prefix_positions


def components(arcs: DataFrame) -> DataFrame:
    """(id, component) by the smallest id that a node is connected to: labels spread along arcs, then jump to their label's label."""
    ensure_checkpoints(arcs.sparkSession)
    labels = arcs.select(F.col("src").alias("id")).unionByName(arcs.select(F.col("dst").alias("id"))).distinct().withColumn("component", F.col("id")).checkpoint()
    while True:
        near = arcs.join(labels, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.min("component").alias("low"))
        spread = labels.join(near, "id", "left").select("id", F.least("component", F.coalesce("low", "component")).alias("component"), F.col("component").alias("was"))
        label = labels.select(F.col("id").alias("component"), F.col("component").alias("next"))
        jumped = spread.join(label, "component").select("id", F.least("component", "next").alias("component"), "was").checkpoint()
        labels = jumped.select("id", "component")
        if jumped.where("component <> was").isEmpty():
            return labels


def largest_component(arcs: DataFrame) -> DataFrame:
    """The arcs of the component with most nodes, the one with the smallest label of equals."""
    found = components(arcs)
    top = found.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1).select("component")
    inside = found.join(F.broadcast(top), "component").select(F.col("id").alias("src"))
    return arcs.join(inside, "src", "left_semi").select(*arcs.columns)


def shuffle_ids(arcs: DataFrame, seed: int = 0) -> DataFrame:
    """The same arcs with nodes numbered from 0 in the order of a seeded hash, without a global sort task."""
    ensure_checkpoints(arcs.sparkSession)
    nodes = arcs.select(F.col("src").alias("id")).unionByName(arcs.select(F.col("dst").alias("id"))).distinct()
    numbered = prefix_positions(nodes.withColumn("lot", portable_hash(F.lit(seed), F.col("id"))), ["lot", "id"]).drop("lot")
    a, b = (numbered.select(F.col("id").alias(old), F.col("position").alias(new)) for old, new in (("src", "s"), ("dst", "d")))
    return arcs.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "w")
