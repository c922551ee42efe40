"""Which way of sharing, and which bucket width, suits a graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Relative bucket widths, and the density from which a skewed graph counts as dense.
SMALL_DIAMETER_DELTA, LARGE_DIAMETER_DELTA, DENSE = 0.01, 0.6, 32.0
#: Variance of degrees by their mean from which a graph counts as skewed (1 in a uniform random graph), and steps from one node
#: to the farthest, by the logarithm of the number of nodes, from which it counts as a grid.
SKEWED, LONG_HOPS = 2.0, 2.0


def graph_stats(arcs: DataFrame, *by: str) -> DataFrame:
    """(n, m, c, max_degree, mean_degree, skew[, spread]) of a symmetric arc list: m counts undirected edges, c = m / n; spread only by graph."""
    degrees = arcs.groupBy(*by, "src").agg(F.count("*").alias("degree"))
    aggs = [F.count("*").alias("n"), (F.sum("degree") / 2).cast("long").alias("m"), (F.sum("degree") / 2 / F.count("*")).alias("c"), F.max("degree").alias("max_degree"), F.avg("degree").alias("mean_degree"), (F.max("degree") / F.avg("degree")).alias("skew")]
    return degrees.groupBy(*by).agg(*aggs, (F.var_pop("degree") / F.avg("degree")).alias("spread")) if by else degrees.agg(*aggs)


def degree_gini(arcs: DataFrame) -> DataFrame:
    """Gini coefficient of degrees, from the histogram of degrees: a small table however many nodes there are."""
    hist = arcs.groupBy("src").agg(F.count("*").alias("d")).groupBy("d").agg(F.count("*").alias("k"))
    total = hist.agg(F.sum("k").alias("n"), F.sum(F.col("d") * F.col("k")).alias("s"))
    pairs = hist.alias("x").join(hist.alias("y"), F.col("x.d") > F.col("y.d")).agg(F.coalesce(F.sum((F.col("x.d") - F.col("y.d")) * F.col("x.k") * F.col("y.k")), F.lit(0)).alias("apart"))
    return total.join(pairs).select((F.col("apart") / (F.col("n") * F.col("s"))).alias("gini"))


def advise(kind: str, c: float, max_weight: float = 1.0) -> tuple[str, float]:
    """(mode, delta) for a class of graph (random, skewed, grid, real) and its density."""
    if kind == "grid":
        return "static", LARGE_DIAMETER_DELTA * max_weight
    if kind == "skewed" and c > DENSE:
        return "dynamic", SMALL_DIAMETER_DELTA * max_weight
    return "static", SMALL_DIAMETER_DELTA * max_weight


def advise_graphs(stats: DataFrame) -> DataFrame:
    """Statistics (n, m, spread, hops) with kind, mode and delta (as a share of the largest weight)."""
    kind = F.when(F.col("hops") > LONG_HOPS * F.log2("n"), "grid").when(F.col("spread") > SKEWED, "skewed").otherwise("random")
    rows = stats.withColumn("kind", kind)
    mode = F.when((F.col("kind") == "skewed") & (F.col("m") / F.col("n") > DENSE), "dynamic").otherwise("static")
    return rows.withColumn("mode", mode).withColumn("delta", F.when(F.col("kind") == "grid", LARGE_DIAMETER_DELTA).otherwise(SMALL_DIAMETER_DELTA))


def density_delta(arcs: DataFrame) -> DataFrame:
    """The rule of n over m."""
    return graph_stats(arcs).select((F.col("n") / F.col("m")).alias("delta"))
