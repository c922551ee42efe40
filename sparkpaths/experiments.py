"""The experiment workloads: graphs sized by the tables, walked by ``operators.sweep``; each has the SQL that gives the same rows.

Seconds are left to bench.py: the experiments return work, which is the same on every machine.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce
from math import isqrt, log2

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from . import phase_sql as P
from .operators import advisor, sweep
from .sources import draws, synthetic, tables

#: Largest weight, workers, densities, and bucket widths as shares of the largest weight.
TOP, WORKERS = 1000, 10
DENSITIES = (4, 8, 16, 32, 64, 128)
WIDTHS = (0.01, 0.05, 0.1, 0.3, 0.6, 2.0)
SMALL, LARGE = advisor.SMALL_DIAMETER_DELTA * TOP, advisor.LARGE_DIAMETER_DELTA * TOP
#: Graph classes: kind, edges a node, weight law.
CLASSES = {
    "random_dense": ("random", 128, "uniform"),
    "random_sparse": ("random", 4, "uniform"),
    "skewed_dense": ("skewed", 128, "uniform"),
    "skewed_sparse": ("skewed", 4, "uniform"),
    "grid_square": ("grid", 0, "uniform"),
    "grid_long": ("grid_long", 0, "uniform"),
    "random_256": ("random", 256, "uniform"),
    "skewed_256": ("skewed", 256, "uniform"),
} | {f"skewed_{d}_{law}": ("skewed", c, law) for d, c in (("dense", 128), ("sparse", 4)) for law in ("power", "mirror")} | {f"{k}_c{c}": (k, c, "uniform") for k in ("random", "skewed") for c in DENSITIES}
#: Table graphs that stand for a social network, with small widths for their weights.
TABLE_DELTA = {"tg1": 25, "tg4": 1}


_counted: dict[tuple[str, str], int] = {}


def table_rows(spark: SparkSession, sf_dir: str, name: str) -> int:
    if (sf_dir, name) not in _counted:
        _counted[sf_dir, name] = tables.table(spark, sf_dir, name).count()
    return _counted[sf_dir, name]


def grid_edges(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges of a grid that has a cell for each part."""
    cells = table_rows(spark, sf_dir, "part")
    rows = max(1, isqrt(cells // (125 if CLASSES[name][0] == "grid_long" else 1)))
    edges = synthetic.grid(spark, rows, max(1, cells // rows), cells=tables.part_cells(spark, sf_dir))
    return edges.withColumn("w", F.ceil(synthetic.weight_uniform(F.col("slot")) * TOP).cast("long"))


def drawn_size(name: str, spark: SparkSession, sf_dir: str) -> tuple[str, int]:
    """Random and skewed graphs draw an edge for each row of lineitem, with a node for each c of them: the number of nodes, or of levels."""
    kind, c, _ = CLASSES[name]
    n = max(2, table_rows(spark, sf_dir, "lineitem") // c)
    return kind, n if kind == "random" else max(1, round(log2(n)))


def packs_of(graphs: Sequence[str], spark: SparkSession, sf_dir: str, weighted: bool = True) -> DataFrame:
    """Edges of the graphs as sweep.edge_log takes them: those of all drawn graphs from one pass over the rows of lineitem."""
    classes, parts = {i: CLASSES[g] for i, g in enumerate(graphs) if g in CLASSES}, []
    if drawn := {i: (*drawn_size(graphs[i], spark, sf_dir), law if weighted else None) for i, (kind, _, law) in classes.items() if not kind.startswith("grid")}:
        parts.append(draws.drawn(tables.table(spark, sf_dir, "lineitem"), drawn, TOP))
    for i, g in enumerate(graphs):
        if i not in drawn:
            edges = grid_edges(g, spark, sf_dir) if g in CLASSES else tables.GRAPHS[g](spark, sf_dir).where("src < dst")
            parts.append(draws.packed(edges if weighted else edges.withColumn("w", F.lit(1).cast("long")), i))
    return reduce(DataFrame.unionByName, parts)


def generated(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arcs of a class, drawn and simplified by Spark."""
    if CLASSES[name][0].startswith("grid"):
        return tables.symmetrise(tables.simplify(grid_edges(name, spark, sf_dir)))
    (kind, size), law, m = drawn_size(name, spark, sf_dir), CLASSES[name][2], table_rows(spark, sf_dir, "lineitem")
    edges = synthetic.gnm(spark, size, m) if kind == "random" else synthetic.rmat(spark, size, m)
    w = synthetic.weight_uniform(F.col("slot")) if law == "uniform" else synthetic.weight_power(F.col("slot"), mirror=law == "mirror")
    return tables.symmetrise(tables.simplify(edges.withColumn("w", F.ceil(w * TOP).cast("long"))))


def edges_sql(name: str) -> str:
    return O.EDGES[name] if name in O.EDGES else P.edges(*CLASSES[name], TOP)


#: Name of an experiment: its runs, as (graph, widths), and numbers of workers.
Plan = dict[str, tuple[list[tuple[str, tuple[float, ...]]], tuple[int, ...]]]
_both = [("random_dense", SMALL), ("random_sparse", SMALL), ("skewed_dense", SMALL), ("skewed_sparse", SMALL), ("grid_square", LARGE)]
PLANS: Plan = {
    "exp_delta_sweep": ([(g, tuple(round(s * TOP) for s in WIDTHS)) for g in ("random_dense", "random_sparse", "skewed_sparse", "grid_square")], (WORKERS,)),
    "exp_workload": ([(g, (d,)) for g, d in [("tg1", 25), *_both, ("grid_long", 2.0 * TOP)]], (WORKERS,)),
    "exp_imbalance": ([(g, (d,)) for g, d in _both], (WORKERS,)),
    "exp_density": ([(f"{k}_c{c}", (0.1 * TOP,)) for k in ("random", "skewed") for c in DENSITIES], (WORKERS,)),
    "exp_weights": ([(f"skewed_{d}{law}", (SMALL,)) for d in ("dense", "sparse") for law in ("", "_power", "_mirror")], (WORKERS,)),
    "exp_scaling": ([("random_256", (SMALL,)), ("skewed_256", (SMALL,)), ("grid_square", (LARGE,)), ("tg4", (TABLE_DELTA["tg4"],)), ("tg1", (TABLE_DELTA["tg1"],))], (1, 2, 4, 8, 10)),
    "exp_grid_shape": ([("grid_square", (LARGE,)), ("grid_long", (LARGE,))], (WORKERS,)),
    "exp_ablation": ([(g, (d,)) for g, d in [("tg1", 25), *_both]], (WORKERS,)),
    "exp_baselines": ([("tg1", (1, 25, 1_000_000)), ("random_dense", (1, SMALL, 1_000_000)), ("skewed_dense", (1, SMALL, 1_000_000))], (WORKERS,)),
}


def log_of(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The phase log of an experiment's runs."""
    runs, parts = PLANS[name]
    return sweep.edge_log(packs_of([g for g, _ in runs], spark, sf_dir), dict(runs), parts)


def _ratio(rows: DataFrame) -> DataFrame:
    """Requests of static sharing by those of dynamic, for each run."""
    keys = ["graph", "delta", "parts"]
    pair = rows.groupBy(*keys).pivot("mode", ["static", "dynamic"]).agg(F.first("requests")).select(*keys, (F.col("static") / F.col("dynamic")).alias("request_ratio"))
    return rows.join(pair, keys)


def _summary(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep.summaries(log_of(name, spark, sf_dir))


def delta_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Epochs, phases and requests of both modes as buckets widen."""
    return _summary("exp_delta_sweep", spark, sf_dir).select("graph", "delta", "mode", "n", "arcs", "epochs", "light_phases", "requests", "relaxed", "moves")


def workload(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three counters of both modes and the ratio of their requests."""
    return _ratio(_summary("exp_workload", spark, sf_dir)).select("graph", "mode", "n", "arcs", "requests", "relaxed", "moves", F.round("request_ratio", 9).alias("request_ratio"))


def imbalance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Imbalance of relaxations over ten workers, and the collisions that stand for waiting."""
    return _summary("exp_imbalance", spark, sf_dir).select("graph", "mode", "most", "least", F.round("imbalance", 9).alias("imbalance"), "collisions")


def density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Request ratio, imbalance and slowest-worker work as density grows, edges held constant."""
    return _ratio(_summary("exp_density", spark, sf_dir)).select("graph", "mode", "n", "arcs", "requests", F.round("imbalance", 9).alias("imbalance"), "critical", F.round("request_ratio", 9).alias("request_ratio"))


def weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weight laws on dense and sparse skewed graphs: request ratio, light share, re-insertions, imbalance."""
    rows = _ratio(_summary("exp_weights", spark, sf_dir))
    return rows.select("graph", "mode", "arcs", "requests", "reinserted", F.round(F.col("light_arcs") / F.col("arcs"), 9).alias("light_share"), F.round("imbalance", 9).alias("imbalance"), F.round("request_ratio", 9).alias("request_ratio"))


def scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Speed-up and efficiency by work: all work by what the slowest worker of each phase does."""
    rows = _summary("exp_scaling", spark, sf_dir)
    return rows.select("graph", "mode", "parts", "whole", "critical", F.round(F.col("whole") / F.col("critical"), 9).alias("speedup"), F.round(F.col("whole") / F.col("critical") / F.col("parts"), 9).alias("efficiency"))


def parallelism(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests of a phase: least, mean and most (what can be done at once)."""
    runs = PLANS["exp_grid_shape"][0] + [r for r in PLANS["exp_imbalance"][0] if r[0] != "grid_square"]
    log = sweep.edge_log(packs_of([g for g, _ in runs], spark, sf_dir), dict(runs), count=False)
    return log.groupBy("graph").agg(F.count("*").alias("phases"), F.min("requests").alias("least"), F.max("requests").alias("most"), F.round(F.avg("requests"), 6).alias("mean"))


def grid_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Square against long grid with as many cells."""
    return _summary("exp_grid_shape", spark, sf_dir).select("graph", "mode", "n", "epochs", "light_phases", "requests")


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both ways of sharing, with all requests and with the best of each target: requests fall with the filter only."""
    rows = _summary("exp_ablation", spark, sf_dir).select("graph", (F.col("mode") == "dynamic").alias("strictest"), "requests", "relaxed", "moves")
    return rows.withColumn("sharing", F.explode(F.array(F.lit("static"), F.lit("dynamic"))))


def baselines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arcs scanned by Dijkstra (buckets of one distance), the bucketed loop, and Bellman-Ford (one bucket)."""
    rows = _summary("exp_baselines", spark, sf_dir).where("mode = 'static'")
    method = F.when(F.col("delta") == 1, "dijkstra").when(F.col("delta") == 1_000_000, "bellman_ford_frontier").otherwise("bucketed")
    kept = rows.select("graph", method.alias("method"), F.col("raw_requests").alias("arcs_scanned"), (F.col("light_phases") + F.col("epochs")).alias("rounds"))
    every = rows.where("delta = 1000000").select("graph", F.lit("bellman_ford").alias("method"), (F.col("arcs") * F.col("light_phases")).alias("arcs_scanned"), F.col("light_phases").alias("rounds"))
    return kept.unionByName(every)


def time_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dynamic by static work of the slowest workers, as density grows: where it falls under 1 dynamic sharing does less."""
    rows = _summary("exp_density", spark, sf_dir)
    pair = rows.groupBy("graph", "n").pivot("mode", ["static", "dynamic"]).agg(F.first("critical"))
    return pair.select("graph", "n", F.round(F.col("dynamic") / F.col("static"), 9).alias("work_ratio"))


GUIDE_GRAPHS = ("random_sparse", "random_dense", "skewed_sparse", "skewed_dense", "grid_square", "grid_long", "tg4")


def guide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the advisor reads off seven graphs, and what it advises."""
    log = sweep.edge_log(packs_of(GUIDE_GRAPHS, spark, sf_dir, weighted=False), {g: (1.0,) for g in GUIDE_GRAPHS}, (1,), count=False)
    mean = F.col("arcs") / F.col("n")
    stats = log.where("heavy = 0").groupBy("graph", "n", "arcs", "squares").agg((F.count("*") - 1).alias("hops"))
    stats = stats.select("graph", "n", (F.col("arcs") / 2).cast("long").alias("m"), "hops", ((F.col("squares") / F.col("n") - mean * mean) / mean).alias("spread"))
    return advisor.advise_graphs(stats).select("graph", "n", "m", "hops", "kind", "mode", "delta")


def _sql(name: str, select: str, ratio: bool = False, where: str = "") -> str:
    runs, parts = PLANS[name]
    rows = P.grid([(g, edges_sql(g), d, p) for g, ds in runs for d in ds for p in parts])
    more = ", max(CASE WHEN mode='static' THEN requests END) OVER run / max(CASE WHEN mode='dynamic' THEN requests END) OVER run AS request_ratio" if ratio else ""
    window = " WINDOW run AS (PARTITION BY graph, delta, parts)" if ratio else ""
    return f"SELECT {select} FROM (SELECT *, (most-least)/greatest(whole,1) AS imbalance{more} FROM ({rows}){window}) {where}"


def _phases_sql(name: str) -> str:
    return " UNION ALL ".join(f"SELECT '{g}' AS graph, requests FROM ({P.phases(edges_sql(g), d)})" for g, ds in PLANS[name][0] for d in ds)


def _guide_sql() -> str:
    one = lambda g: (
        f"SELECT * FROM (WITH RECURSIVE edges_ AS MATERIALIZED ({edges_sql(g)}), arcs_ AS MATERIALIZED (SELECT src, dst, CAST(1 AS BIGINT) AS w FROM edges_ UNION ALL SELECT dst, src, 1 FROM edges_), {O.DIST.format(s='(SELECT src FROM arcs_ GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)')}, deg AS (SELECT src, count(*) AS d FROM arcs_ GROUP BY 1)"
        f" SELECT '{g}' AS graph, (SELECT count(*) FROM deg) AS n, (SELECT CAST(sum(d)//2 AS BIGINT) FROM deg) AS m, (SELECT max(dist) FROM dist_) AS hops, (SELECT var_pop(d)/avg(d) FROM deg) AS spread)"
    )
    kind = f"CASE WHEN hops > {advisor.LONG_HOPS}*log2(n) THEN 'grid' WHEN spread > {advisor.SKEWED} THEN 'skewed' ELSE 'random' END"
    return f"SELECT graph, n, m, hops, kind, CASE WHEN kind='skewed' AND m/n > {advisor.DENSE} THEN 'dynamic' ELSE 'static' END AS mode, CASE WHEN kind='grid' THEN {advisor.LARGE_DIAMETER_DELTA} ELSE {advisor.SMALL_DIAMETER_DELTA} END::DOUBLE AS delta FROM (SELECT *, {kind} AS kind FROM ({' UNION ALL '.join(map(one, GUIDE_GRAPHS))}))"


def registered() -> dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]]:
    r = lambda c: f"round({c},9) AS {c}"
    base = _sql("exp_baselines", "graph, CASE delta WHEN 1 THEN 'dijkstra' WHEN 1000000 THEN 'bellman_ford_frontier' ELSE 'bucketed' END AS method, raw_requests AS arcs_scanned, light_phases+epochs AS rounds, arcs, light_phases, delta", where="WHERE mode='static'")
    return {
        "exp_delta_sweep": (delta_sweep, _sql("exp_delta_sweep", "graph, delta, mode, n, arcs, epochs, light_phases, requests, relaxed, moves")),
        "exp_workload": (workload, _sql("exp_workload", f"graph, mode, n, arcs, requests, relaxed, moves, {r('request_ratio')}", True)),
        "exp_imbalance": (imbalance, _sql("exp_imbalance", f"graph, mode, most, least, {r('imbalance')}, collisions")),
        "exp_density": (density, _sql("exp_density", f"graph, mode, n, arcs, requests, {r('imbalance')}, critical, {r('request_ratio')}", True)),
        "exp_weights": (weights, _sql("exp_weights", f"graph, mode, arcs, requests, reinserted, round(light_arcs/arcs,9) AS light_share, {r('imbalance')}, {r('request_ratio')}", True)),
        "exp_scaling": (scaling, _sql("exp_scaling", "graph, mode, parts, whole, critical, round(whole/critical,9) AS speedup, round(whole/critical/parts,9) AS efficiency")),
        "exp_grid_shape": (grid_shape, _sql("exp_grid_shape", "graph, mode, n, epochs, light_phases, requests")),
        "exp_ablation": (ablation, _sql("exp_ablation", "graph, mode='dynamic' AS strictest, requests, relaxed, moves, unnest(['static','dynamic']) AS sharing")),
        "exp_baselines": (baselines, f"SELECT graph, method, arcs_scanned, rounds FROM ({base}) UNION ALL SELECT graph, 'bellman_ford', arcs*light_phases, light_phases FROM ({base}) WHERE delta=1000000"),
        "exp_parallelism": (parallelism, f"SELECT graph, count(*) AS phases, min(requests) AS least, max(requests) AS most, round(avg(requests),6) AS mean FROM ({_phases_sql('exp_grid_shape')} UNION ALL SELECT * FROM ({_phases_sql('exp_imbalance')}) WHERE graph<>'grid_square') GROUP BY graph"),
        "exp_time_model": (time_model, _sql("exp_density", "DISTINCT graph, n, round(max(CASE WHEN mode='dynamic' THEN critical END) OVER (PARTITION BY graph)/max(CASE WHEN mode='static' THEN critical END) OVER (PARTITION BY graph),9) AS work_ratio")),
        "exp_guide": (guide, _guide_sql()),
    }
