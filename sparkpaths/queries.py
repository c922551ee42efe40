"""Registered queries of the shortest-path engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments
from . import oracles as O
from . import relational
from .operators import advisor, baselines, engine, results
from .sources import synthetic, tables
from .sources.tables import GRAPHS

#: Bucket widths (integer weights) of the table graphs: few phases for correctness runs.
DELTAS = {"tg1": 25, "tg2": 25, "tg3": 25, "tg4": 25, "tg6": 500, "tg8": 25}
PARTS = 8


def sssp(mode: engine.Mode, graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return engine.run_delta(GRAPHS[graph](spark, sf_dir), [0], DELTAS[graph], mode, PARTS).distances


def bellman_ford(frontier: bool, graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.bellman_ford(GRAPHS[graph](spark, sf_dir), 0, frontier, PARTS)[0]


def dijkstra(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.dijkstra_local(GRAPHS[graph](spark, sf_dir), [0])


def parents(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    g = GRAPHS[graph](spark, sf_dir)
    return results.parents(engine.run_delta(g, [0], DELTAS[graph], engine.DYNAMIC, PARTS).distances, g)


def certificate(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    g = GRAPHS[graph](spark, sf_dir)
    return results.violations(engine.run_delta(g, [0], DELTAS[graph], engine.DYNAMIC, PARTS).distances, g)


def nearest(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return results.nearest(engine.run_delta(GRAPHS[graph](spark, sf_dir), [0], DELTAS[graph], engine.DYNAMIC, PARTS).distances, 20).select("id", "dist")


def reach(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return results.reach_curve(engine.run_delta(GRAPHS[graph](spark, sf_dir), [0], DELTAS[graph], engine.DYNAMIC, PARTS).distances, 10.0).select(F.col("band").cast("long"), "nodes", "reached")


def closeness(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return results.closeness(GRAPHS[graph](spark, sf_dir), [0, 2], 200.0, zero=True).select("sid", "reached", "total", F.round("closeness", 9).alias("closeness"))


def stats(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return advisor.graph_stats(GRAPHS[graph](spark, sf_dir))


def arcs(graph: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return GRAPHS[graph](spark, sf_dir)


def slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A slot for each order."""
    return tables.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"))


def gnm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return synthetic.gnm(spark, 1000, 0, slots=slots(spark, sf_dir))


def rmat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return synthetic.rmat(spark, 8, 0, slots=slots(spark, sf_dir))


def grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = tables.part_cells(spark, sf_dir)
    return synthetic.grid(spark, cells.count() // 50, 50, cells=cells)


def weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return slots(spark, sf_dir).select(F.col("id").alias("slot"), F.round(synthetic.weight_uniform(F.col("id")), 6).alias("uniform"), F.round(synthetic.weight_power(F.col("id")), 6).alias("power"))


def _all() -> dict[str, tuple[Callable, str | None]]:
    out: dict[str, tuple[Callable, str | None]] = {}
    for g in ("tg1", "tg4", "tg8"):
        out[f"sssp_static_{g}"] = partial(sssp, engine.STATIC, g), O.distances(g)
        out[f"sssp_dynamic_{g}"] = partial(sssp, engine.DYNAMIC, g), O.distances(g)
    out["sssp_static_strictest_tg1"] = partial(sssp, engine.STATIC_STRICT, "tg1"), O.distances("tg1")
    out["sssp_dynamic_all_tg1"] = partial(sssp, engine.DYNAMIC_ALL, "tg1"), O.distances("tg1")
    for g in ("tg1", "tg2", "tg3"):
        out[f"bellman_ford_frontier_{g}"] = partial(bellman_ford, True, g), O.distances(g)
        out[f"dijkstra_{g}"] = partial(dijkstra, g), O.distances(g)
    out["bellman_ford_tg1"] = partial(bellman_ford, False, "tg1"), O.distances("tg1")
    out["parents_tg1"] = partial(parents, "tg1"), O.parents("tg1")
    out["certificate_tg8"] = partial(certificate, "tg8"), "SELECT CAST(0 AS BIGINT) AS violated_arcs, CAST(0 AS BIGINT) AS without_parent"
    out["nearest_tg3"] = partial(nearest, "tg3"), f"SELECT id, dist FROM ({O.distances('tg3')}) WHERE dist IS NOT NULL ORDER BY dist, id LIMIT 20"
    out["reach_curve_tg3"] = partial(reach, "tg3"), f"SELECT band, nodes, CAST(sum(nodes) OVER (ORDER BY band) AS BIGINT) AS reached FROM (SELECT CAST(floor(dist/10) AS BIGINT) AS band, count(*) AS nodes FROM ({O.distances('tg3')}) WHERE dist IS NOT NULL GROUP BY 1)"
    both = " UNION ALL ".join(f"SELECT sid, dist FROM ({O.distances('tg6', s)})" for s in (0, 2))
    out["closeness_tg6"] = partial(closeness, "tg6"), f"SELECT sid, count(dist) AS reached, CAST(sum(dist) AS BIGINT) AS total, round((count(dist)-1)/(count(*)-1)*(count(dist)-1)/sum(dist),9) AS closeness FROM ({both}) GROUP BY sid"
    for g in GRAPHS:
        out[f"arcs_{g}"] = partial(arcs, g), f"WITH {O.arcs(g)} SELECT src, dst, w FROM arcs_"
        out[f"graph_stats_{g}"] = partial(stats, g), f"WITH {O.arcs(g)} {O.STATS}"
    out |= {"gnm_edges": (gnm, O.GNM), "rmat_edges": (rmat, O.rmat()), "grid_edges": (grid, O.GRID), "weight_laws": (weights, O.WEIGHTS)}
    out |= experiments.registered()
    out |= relational.queries()
    return out


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, (f, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _all().items() if s is not None}
