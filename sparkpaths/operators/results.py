"""What is read off distances: parents, paths, certificates, centrality, reach."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernel
from .engine import DYNAMIC, FUSE_ARCS, Mode, check_arcs, delta_multi


def tight_arcs(distances: DataFrame, arcs: DataFrame) -> DataFrame:
    """Arcs on some shortest path: dist(dst) = dist(src) + w."""
    a = distances.select("sid", F.col("id").alias("src"), F.col("dist").alias("d_src"))
    b = distances.select("sid", F.col("id").alias("dst"), F.col("dist").alias("d_dst"))
    return arcs.join(a, "src").join(b, ["sid", "dst"]).where(F.col("d_dst") == F.col("d_src") + F.col("w")).select("sid", "src", "dst", "w", "d_src", "d_dst")


def parents(distances: DataFrame, arcs: DataFrame) -> DataFrame:
    """The parent of each reached node: the lowest sender of its tight arcs (null at the source)."""
    up = tight_arcs(distances, arcs).groupBy("sid", F.col("dst").alias("id")).agg(F.min("src").alias("parent"))
    return distances.where("dist is not null").join(up, ["sid", "id"], "left").select("sid", "id", "dist", "parent")


def extract_path(tree: DataFrame, target: int, sid: int) -> list[int]:
    """Nodes from the source to one target, a lookup for each step."""
    path, at = [], target
    while at is not None:
        path.append(at)
        row = tree.where((F.col("sid") == sid) & (F.col("id") == at)).select("parent").first()
        if row is None:
            return []
        at = row["parent"]
    return path[::-1]


def violations(distances: DataFrame, arcs: DataFrame) -> DataFrame:
    """Certificate: (violated arcs, reached nodes without a tight arc), both 0 for exact distances."""
    a = distances.select("sid", F.col("id").alias("src"), F.col("dist").alias("d_src"))
    b = distances.select("sid", F.col("id").alias("dst"), F.col("dist").alias("d_dst"))
    broken = arcs.join(a.where("d_src is not null"), "src").join(b, ["sid", "dst"]).agg(F.count_if(F.col("d_dst").isNull() | (F.col("d_dst") > F.col("d_src") + F.col("w"))).alias("violated_arcs"))
    lone = parents(distances, arcs).agg(F.count_if(F.col("parent").isNull() & (F.col("id") != F.col("sid"))).alias("without_parent"))
    return broken.join(lone)


def difference(one: DataFrame, two: DataFrame) -> DataFrame:
    """Nodes whose distances differ, null-safe."""
    other = two.select("sid", "id", F.col("dist").alias("dist_two"))
    return one.join(other, ["sid", "id"], "full").where(~F.col("dist").eqNullSafe(F.col("dist_two")))


def reach_curve(distances: DataFrame, width: float) -> DataFrame:
    """(sid, band, nodes, reached): nodes by band of distance and their running total."""
    bands = distances.where("dist is not null").groupBy("sid", F.floor(F.col("dist") / width).alias("band")).agg(F.count("*").alias("nodes"))
    return bands.withColumn("reached", F.sum("nodes").over(Window.partitionBy("sid").orderBy("band")))


def nearest(distances: DataFrame, k: int, condition=None) -> DataFrame:
    rows = distances.where("dist is not null")
    return (rows if condition is None else rows.where(condition)).orderBy("dist", "id").limit(k)


def closeness(arcs: DataFrame, sources: list[int], delta: float, mode: Mode = DYNAMIC, parts: int = 8, **more) -> DataFrame:
    """(sid, reached, total, closeness) with the correction for nodes out of reach."""
    d = delta_multi(arcs, sources, delta, mode, parts, **more).distances
    n = F.count("*")
    r, s = F.count("dist"), F.sum("dist")
    return d.groupBy("sid").agg(r.alias("reached"), s.alias("total"), F.when(s > 0, (r - 1) / (n - 1) * (r - 1) / s).alias("closeness"))


def eccentricity(distances: DataFrame) -> DataFrame:
    return distances.groupBy("sid").agg(F.max("dist").alias("eccentricity"), F.max_by("id", F.struct("dist", -F.col("id"))).alias("farthest"))


def distance_matrix(arcs: DataFrame, sources: list[int], targets: DataFrame, delta: float, mode: Mode = DYNAMIC, parts: int = 8, **more) -> DataFrame:
    """(sid, id, dist) of all pairs of a source and a target (id)."""
    return delta_multi(arcs, sources, delta, mode, parts, **more).distances.join(targets, "id", "left_semi").select("sid", "id", "dist")


def hops(arcs: DataFrame, source: int, mode: Mode = DYNAMIC, parts: int = 8) -> DataFrame:
    """(sid, id, hops) of the reached nodes: all arcs of length 1, a bucket for each step."""
    one = arcs.select("src", "dst", F.lit(1).cast("long").alias("w"))
    return delta_multi(one, [source], 1, mode, parts).distances.where("dist is not null").withColumnRenamed("dist", "hops")


def path_to(distances: DataFrame, arcs: DataFrame, target: int, sid: int) -> DataFrame:
    """(step, id) of the path to one target, by a recursive query over parents: one job however long the path."""
    tree = parents(distances, arcs).where(F.col("sid") == sid).select("id", "parent")
    return arcs.sparkSession.sql("WITH RECURSIVE walk(step, id) AS (SELECT 0, CAST(:t AS BIGINT) UNION ALL SELECT step + 1, p.parent FROM walk JOIN {tree} p USING (id) WHERE p.parent IS NOT NULL) SELECT step, id FROM walk", args={"t": target}, tree=tree)


def betweenness(arcs: DataFrame, sources: list[int]) -> DataFrame:
    """(id, betweenness) summed over the sources: path counts forward in order of distance, shares backward, a task for each source."""
    n = check_arcs(arcs, sources)
    if n > FUSE_ARCS:
        raise ValueError(f"{n} arcs exceed {FUSE_ARCS} for one task")
    starts = arcs.sparkSession.createDataFrame([(s,) for s in sources], "sid long")

    def share(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        g = kernel.Graph.of(pdf["src"].to_numpy(), pdf["dst"].to_numpy(), pdf["w"].to_numpy())
        return pd.DataFrame({"id": g.ids, "share": kernel.betweenness(g, int(key[0]))})

    shares = arcs.join(F.broadcast(starts)).groupBy("sid").applyInPandas(share, "id long, share double")
    return shares.groupBy("id").agg(F.sum("share").alias("betweenness"))


def double_sweep(arcs: DataFrame, source: int, delta: float) -> DataFrame:
    """Lower bound of the diameter: the eccentricity of the node farthest from the source."""
    far = eccentricity(delta_multi(arcs, [source], delta).distances).first()["farthest"]
    return eccentricity(delta_multi(arcs, [far], delta).distances)
