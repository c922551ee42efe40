"""Graphs on the given tables. Arcs are (src, dst, w), both directions, integer weights; bipartite keys are interleaved."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints, prefix_positions


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def symmetrise(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def simplify(edges: DataFrame) -> DataFrame:
    """No self-loops; of parallel edges the lightest."""
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    return edges.where("src <> dst").groupBy(a.alias("src"), b.alias("dst")).agg(F.min("w").alias("w"))


def reject_bad_weights(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges with positive weights, and those put aside."""
    good = F.col("w").isNotNull() & ~F.isnan(F.col("w").cast("double")) & (F.col("w") > 0)
    return edges.where(good), edges.where(~F.coalesce(good, F.lit(False)))


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    p, s = F.col("l_partkey"), F.col("l_suppkey")
    keys = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct()
    return symmetrise(keys.select((2 * p).alias("src"), (2 * s + 1).alias("dst"), (1 + (31 * p + 17 * s) % 100).cast("long").alias("w")))


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = _lines(spark, sf_dir).groupBy((2 * F.col("o_custkey")).alias("src"), (2 * F.col("l_partkey") + 1).alias("dst")).agg(F.min("l_quantity").cast("long").alias("w"))
    return symmetrise(edges)


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = table(spark, sf_dir, "lineitem").groupBy((2 * F.col("l_orderkey")).alias("src"), (2 * F.col("l_partkey") + 1).alias("dst")).agg(F.min("l_quantity").cast("long").alias("w"))
    return symmetrise(edges)


def customer_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = _lines(spark, sf_dir).groupBy((2 * F.col("o_custkey")).alias("src"), (2 * F.col("l_suppkey") + 1).alias("dst")).agg(F.min(F.ceil(F.col("l_extendedprice") / 1000)).cast("long").alias("w"))
    return symmetrise(edges)


def user_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("long")
    edges = table(spark, sf_dir, "events").groupBy((2 * F.col("user_id")).alias("src"), (2 * k + 1).alias("dst")).agg(F.round(F.min("value") * 100).cast("long").alias("w"))
    return symmetrise(edges)


def event_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: from each event's user to the next event's user, weighted by the least gap in milliseconds.

    Events get dense places in time order; an event meets the next one by its place."""
    ensure_checkpoints(spark)
    events = table(spark, sf_dir, "events").select("ts", "event_id", "user_id")
    placed = prefix_positions(events, ["ts", "event_id"]).select("position", "user_id", F.unix_millis(F.col("ts").cast("timestamp")).alias("ms"))
    after = placed.select((F.col("position") - 1).alias("position"), F.col("user_id").alias("next"), F.col("ms").alias("ms2"))
    gap = F.greatest(F.lit(1).cast("long"), F.col("ms2") - F.col("ms"))
    return placed.join(after, "position").where("next <> user_id").groupBy(F.col("user_id").alias("src"), F.col("next").alias("dst")).agg(F.min(gap).alias("w"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the hrefs in them; an href's number is its place in order."""
    ensure_checkpoints(spark)
    href = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    links = table(spark, sf_dir, "pages").select("page_id", href.alias("href")).distinct()
    ranked = prefix_positions(links.select("href").distinct(), ["href"])
    edges = links.join(ranked, "href").select((2 * F.col("page_id")).alias("src"), (2 * F.col("position") + 1).cast("long").alias("dst"), (1 + F.length("href") % 7).cast("long").alias("w"))
    return symmetrise(edges)


def embedding_knn(spark: SparkSession, sf_dir: str, k: int = 8) -> DataFrame:
    """Directed: from each vector to its k nearest of the same label, on whole-number vectors so that every engine agrees."""
    v = F.transform("embedding", lambda x: F.round(x.cast("double") * 1000).cast("long"))
    s = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("src"), "label", v.alias("v")).withColumn("nn", F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x * x))
    b = s.select(F.col("src").alias("dst"), "label", F.col("v").alias("v2"), F.col("nn").alias("nn2"))
    dot = F.aggregate(F.zip_with("v", "v2", lambda x, y: x * y), F.lit(0).cast("long"), lambda a, x: a + x)
    w = F.greatest(F.round((1 - dot / F.sqrt(F.col("nn").cast("double") * F.col("nn2").cast("double"))) * 1e6).cast("long"), F.lit(1).cast("long"))
    near = Window.partitionBy("src").orderBy("w", "dst")
    return s.join(b, "label").where("src <> dst").select("src", "dst", w.alias("w")).withColumn("r", F.row_number().over(near)).where(F.col("r") <= k).drop("r")


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Root, regions, nations, and the customers and suppliers of each nation."""
    one, root = F.lit(1).cast("long"), F.lit(0).cast("long")
    nation = (10 + F.col("n_nationkey")).cast("long")
    weight = lambda c: (1 + F.floor(F.abs(c) / 1000)).cast("long")
    parts = [
        table(spark, sf_dir, "region").select(root.alias("src"), (1 + F.col("r_regionkey")).cast("long").alias("dst"), one.alias("w")),
        table(spark, sf_dir, "nation").select((1 + F.col("n_regionkey")).cast("long").alias("src"), nation.alias("dst"), one.alias("w")),
        table(spark, sf_dir, "customer").select((10 + F.col("c_nationkey")).cast("long").alias("src"), (1000 + 2 * F.col("c_custkey")).alias("dst"), weight(F.col("c_acctbal")).alias("w")),
        table(spark, sf_dir, "supplier").select((10 + F.col("s_nationkey")).cast("long").alias("src"), (1001 + 2 * F.col("s_suppkey")).alias("dst"), weight(F.col("s_acctbal")).alias("w")),
    ]
    return symmetrise(reduce(DataFrame.unionByName, parts))


def doc_near(spark: SparkSession, sf_dir: str, chars: int = 40) -> DataFrame:
    """Documents that share a long line: each with the first document that has the line, so that a common line gives as many edges as documents."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= chars).distinct()
    first = lines.groupBy("line").agg(F.min("doc_id").alias("src"), F.max("doc_id").alias("last")).where("src < last").drop("last")
    edges = lines.join(first, "line").where("doc_id <> src").groupBy("src", F.col("doc_id").alias("dst")).agg(F.min(1 + F.length("line") % 7).cast("long").alias("w"))
    return symmetrise(edges)


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of a conversation in a chain, each also tied to the band of its text's length."""
    size, node = F.length(F.coalesce("text", F.lit(""))), (2 * (F.col("conv_id") * 1000 + F.col("turn"))).cast("long")
    turns = table(spark, sf_dir, "conversations").select("conv_id", node.alias("src"), "turn", (1 + size % 13).cast("long").alias("w"), (2 * F.floor(size / 50) + 1).cast("long").alias("band"))
    chain = turns.select("src", F.lead("src").over(Window.partitionBy("conv_id").orderBy("turn")).alias("dst"), "w").where("dst is not null")
    return symmetrise(chain.unionByName(turns.select("src", F.col("band").alias("dst"), "w")))


def part_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id): a cell for each row of part, numbered from 0 in the order of the key."""
    ensure_checkpoints(spark)
    part = table(spark, sf_dir, "part")
    key = part.columns[0]
    return prefix_positions(part.select(key), [key]).select(F.col("position").cast("long").alias("id"))


GRAPHS = {"tg1": part_supplier, "tg2": customer_part, "tg3": order_part, "tg4": customer_supplier, "tg6": user_key, "tg8": page_link}
#: Graphs that are directed, or have many components.
MORE_GRAPHS = {"tg5": event_flow, "tg7": embedding_knn, "tg9": geo_tree, "tg10": doc_near, "tg11": dialogue}
