"""Relational, scalar and user-function queries around distances and phase logs, each with SQL of its own."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from math import isqrt

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from . import phase_sql as P
from .operators import baselines, engine, results, sweep
from .plans import layout
from .sources import synthetic, tables

DELTAS = {"tg1": 25, "tg2": 25, "tg3": 25, "tg4": 25, "tg6": 500, "tg8": 25}
Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        REGISTRY[name or f.__name__] = f, sql
        return f

    return add


def reached(spark: SparkSession, sf_dir: str, graph: str, *sources: int) -> DataFrame:
    """(sid, id, dist) by the bucketed loop."""
    return engine.run_delta(tables.GRAPHS[graph](spark, sf_dir), list(sources or (0,)), DELTAS[graph], engine.DYNAMIC, zero=graph == "tg6").distances


def far(graph: str, source: int = 0) -> str:
    return f"({O.distances(graph, source)})"


def runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Phase log of two table graphs at two widths."""
    arcs = [tables.GRAPHS[g](spark, sf_dir).select(F.lit(g).alias("graph"), "src", "dst", "w") for g in ("tg1", "tg8")]
    return sweep.phase_log(arcs[0].unionByName(arcs[1]), {"tg1": (10, 25), "tg8": (5, 25)}, (4,), source=0)


def _runs_sql(columns: str) -> str:
    return " UNION ALL ".join(f"SELECT '{g}' AS graph, {float(d)}::DOUBLE AS delta, {columns} FROM ({P.phases(O.EDGES[g], d, '0')})" for g, ds in (("tg1", (10, 25)), ("tg8", (5, 25))) for d in ds)


def folder(spark: SparkSession, name: str) -> str:
    layout.ensure_checkpoints(spark)
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    return f"{root}/{name}-{uuid.uuid4().hex[:12]}"


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return tables.table(spark, sf_dir, name)


# --- sources and sinks


NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n FROM {n}" for n in NAMES))
def scan_parquet(spark, sf_dir):
    out = None
    for n in NAMES:
        one = t(spark, sf_dir, n).agg(F.count("*").alias("n")).select(F.lit(n).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01'")
def scan_pruned(spark, sf_dir):
    day = lambda x: F.lit(x).cast("timestamp_ntz")
    return t(spark, sf_dir, "lineitem").where((F.col("l_shipdate") >= day("1997-01-01")) & (F.col("l_shipdate") < day("1998-01-01"))).select("l_orderkey", "l_quantity")


def _text_round_trip(kind: str) -> Query:
    def run(spark, sf_dir):
        path = folder(spark, f"edges-{kind}")
        tables.part_supplier(spark, sf_dir).write.format(kind).save(path)
        return spark.read.schema("src long, dst long, w long").option("mode", "DROPMALFORMED").format(kind).load(path)

    return run


for _kind in ("csv", "json"):
    query(f"WITH {O.arcs('tg1')} SELECT src, dst, w FROM arcs_", f"edge_list_{_kind}")(_text_round_trip(_kind))


@query(O.GNM)
def graphgen_source(spark, sf_dir):
    from .sources.datasource import EdgeSource

    spark.dataSource.register(EdgeSource)
    orders = t(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("slot"))
    drawn = spark.read.format("random_edges").option("nodes", 1000).option("edges", (orders.agg(F.max("slot")).first()[0] or 0) + 1).option("parts", 8).load()
    return drawn.join(orders, "slot").select("src", "dst", "slot")


@query(f"WITH {O.arcs('tg1')} SELECT src, dst, w FROM arcs_ WHERE w >= 8 AND w < 32")
def edge_store(spark, sf_dir):
    """Arcs partitioned by power-of-two weight class: a width at a class border reads whole partitions only."""
    path = folder(spark, "edge-store")
    arcs = tables.part_supplier(spark, sf_dir).withColumn("w_class", layout.weight_class(F.col("w")))
    arcs.repartition("w_class").sortWithinPartitions("w_class", "src").write.partitionBy("w_class").parquet(path)
    return spark.read.parquet(path).where("w_class in (3, 4)").select("src", "dst", "w")


@query(f"SELECT sid, id, dist FROM {far('tg8')} UNION ALL SELECT sid, id, dist FROM {far('tg8', 2)}")
def sink_distances(spark, sf_dir):
    """Results partitioned by source; writing one source again replaces its partition only."""
    path = folder(spark, "distances")
    both = reached(spark, sf_dir, "tg8", 0, 2)
    both.write.partitionBy("sid").parquet(path)
    both.where("sid = 2").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("sid").parquet(path)
    return spark.read.schema("id long, dist long, sid long").parquet(path).select("sid", "id", "dist")


@query(_runs_sql("phase, requests, targets"))
def sink_phase_log(spark, sf_dir):
    path = folder(spark, "phase-log")
    runs(spark, sf_dir).write.json(path)
    return spark.read.schema(sweep.PHASES).json(path).select("graph", "delta", "phase", "requests", "targets")


@query("SELECT 2*user_id AS src, 2*k+1 AS dst, CAST(round(min(value)*100) AS BIGINT) AS w FROM (SELECT user_id, CAST(json_extract_string(props,'$.k') AS BIGINT) AS k, value FROM events) GROUP BY 1,2")
def sink_batch(spark, sf_dir):
    """Arcs of an event stream, upserted batch by batch into versions of a table; a batch that is run again changes nothing."""
    from .streaming.updates import upsert_arcs

    return upsert_arcs(spark, sf_dir, folder(spark, "upserts"))


# --- projection and filters


@query("SELECT l_partkey, l_suppkey, l_quantity FROM lineitem WHERE l_returnflag IN ('A','R') AND l_discount BETWEEN 0.02 AND 0.05 AND l_shipdate < TIMESTAMP '1998-01-01'")
def arcs_filter(spark, sf_dir):
    c = F.col
    rows = t(spark, sf_dir, "lineitem").where(c("l_returnflag").isin("A", "R") & c("l_discount").between(0.02, 0.05) & (c("l_shipdate") < F.lit("1998-01-01").cast("timestamp_ntz")))
    return rows.select("l_partkey", "l_suppkey", "l_quantity")


@query("SELECT CASE WHEN l_discount > 0 THEN 'good' ELSE 'put aside' END AS side, count(*) AS n FROM lineitem GROUP BY 1")
def reject_bad_weights(spark, sf_dir):
    good, bad = tables.reject_bad_weights(t(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"), F.col("l_discount").alias("w")))
    return good.select(F.lit("good").alias("side")).unionByName(bad.select(F.lit("put aside").alias("side"))).groupBy("side").agg(F.count("*").alias("n"))


# --- joins on distances


def _requests_sql(g: str) -> str:
    return f"WITH {O.arcs(g)} SELECT a.src, a.dst, d.dist + a.w AS cand FROM {far(g)} d JOIN arcs_ a ON a.src = d.id WHERE d.dist BETWEEN 20 AND 25"


def _requests(hint: str) -> Query:
    def run(spark, sf_dir):
        active = reached(spark, sf_dir, "tg1").where("dist between 20 and 25")
        return engine.make_requests(active.hint(hint), tables.part_supplier(spark, sf_dir)).select("src", "dst", "cand")

    return run


for _name, _hint in (("join_hash_requests", "shuffle_hash"), ("join_broadcast_requests", "broadcast")):
    query(_requests_sql("tg1"), _name)(_requests(_hint))


@query(f"SELECT coalesce(a.id,b.id) AS id, a.dist AS dist_a, b.dist AS dist_b FROM (SELECT * FROM {far('tg8')} WHERE dist IS NOT NULL) a FULL JOIN (SELECT * FROM {far('tg8', 2)} WHERE dist IS NOT NULL) b ON a.id=b.id")
def join_merge_state(spark, sf_dir):
    d = reached(spark, sf_dir, "tg8", 0, 2).where("dist is not null")
    one, two = (d.where(f"sid = {s}").select("id", F.col("dist").alias(f"dist_{n}")) for s, n in ((0, "a"), (2, "b")))
    return one.hint("merge").join(two, "id", "full")


@query(f"SELECT b.range AS band, count(d.id) AS nodes FROM range(0, 8) b LEFT JOIN {far('tg3')} d ON d.dist >= b.range*15 AND d.dist < b.range*15+15 GROUP BY 1")
def join_range_bucket(spark, sf_dir):
    """A range join as an equi-join on bins, then the exact bounds."""
    bands = spark.range(8).select(F.col("id").alias("band"), (F.col("id") * 15).alias("lo"), (F.col("id") * 15 + 15).alias("hi"))
    bins = bands.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / 10), F.floor((F.col("hi") - 1) / 10))))
    d = reached(spark, sf_dir, "tg3").select("dist", F.floor(F.col("dist") / 10).alias("bin"))
    met = d.join(F.broadcast(bins), "bin").where("dist >= lo and dist < hi").groupBy("band").agg(F.count("*").alias("nodes"))
    return bands.select("band").join(met, "band", "left").select("band", F.coalesce("nodes", F.lit(0)).alias("nodes"))


@query("SELECT a.event_id, b.event_id AS before_id FROM events a LEFT JOIN (SELECT event_id, user_id, ts FROM events WHERE event_type='click') b ON a.user_id=b.user_id AND (b.ts, b.event_id) < (a.ts, a.event_id) QUALIFY row_number() OVER (PARTITION BY a.event_id ORDER BY b.ts DESC NULLS LAST, b.event_id DESC NULLS LAST)=1")
def join_asof_events(spark, sf_dir):
    """The user's last click before each event: one ordered pass for each user instead of a join."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return t(spark, sf_dir, "events").select("event_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(before).alias("before_id"))


@query("SELECT a.event_id AS first_event, b.event_id AS second_event FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_id > a.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def join_interval_events(spark, sf_dir):
    """Pairs of a user within ten minutes: an equi-join on user and ten-minute slot (own and next)."""
    slot = F.floor(F.unix_millis(F.col("ts").cast("timestamp")) / 600_000)
    e = t(spark, sf_dir, "events").select("event_id", "user_id", "ts", slot.alias("slot"))
    a = e.withColumn("slot", F.explode(F.array(F.col("slot"), F.col("slot") + 1)))
    b = e.select(F.col("event_id").alias("second_event"), "user_id", F.col("ts").alias("ts_b"), "slot")
    near = (F.col("second_event") > F.col("event_id")) & (F.col("ts_b") >= F.col("ts")) & (F.col("ts_b") <= F.col("ts") + F.expr("INTERVAL 10 MINUTES"))
    return a.join(b, ["user_id", "slot"]).where(near).select(F.col("event_id").alias("first_event"), "second_event")


@query(f"WITH {O.arcs('tg2')} SELECT count(*) AS violated FROM arcs_ a JOIN {far('tg2')} x ON x.id=a.src JOIN {far('tg2')} y ON y.id=a.dst WHERE y.dist > x.dist + a.w")
def join_theta_violations(spark, sf_dir):
    g = tables.customer_part(spark, sf_dir)
    return results.violations(reached(spark, sf_dir, "tg2"), g).select(F.col("violated_arcs").alias("violated"))


_near = f"(SELECT id FROM {far('tg2')} WHERE dist <= 20)"


def _customers(kind: str) -> Query:
    def run(spark, sf_dir):
        # Nodes within the distance are settled when the loop stops; all others are farther.
        d = engine.run_delta(tables.customer_part(spark, sf_dir), [0], DELTAS["tg2"], engine.DYNAMIC, max_dist=20).distances
        near = d.where("dist <= 20 and id % 2 = 0").select((F.col("id") / 2).cast("long").alias("c_custkey"))
        return t(spark, sf_dir, "customer").join(near, "c_custkey", kind).select("c_custkey", "c_nationkey")

    return run


query(f"SELECT c_custkey, c_nationkey FROM customer WHERE 2*c_custkey IN {_near}", "join_semi_reached")(_customers("left_semi"))
query(f"SELECT c_custkey, c_nationkey FROM customer WHERE 2*c_custkey NOT IN {_near}", "join_anti_unreached")(_customers("left_anti"))


@query(f"SELECT count(*) AS different FROM {far('tg8')} a FULL JOIN {far('tg8', 2)} b ON a.id=b.id WHERE a.dist IS DISTINCT FROM b.dist")
def join_full_diff(spark, sf_dir):
    d = reached(spark, sf_dir, "tg8", 0, 2)
    return results.difference(d.where("sid = 0"), d.where("sid = 2").withColumn("sid", F.lit(0).cast("long"))).agg(F.count("*").alias("different"))


_top3 = f"WITH {O.arcs('tg1')} SELECT src, dst, w FROM arcs_ QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 3"


@query(_top3)
def topk_per_group(spark, sf_dir):
    order = Window.partitionBy("src").orderBy("w", "dst")
    return tables.part_supplier(spark, sf_dir).withColumn("r", F.row_number().over(order)).where("r <= 3").drop("r")


@query(f"WITH {O.arcs('tg8')} SELECT src, dst, w FROM arcs_ QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 3")
def join_lateral_topk(spark, sf_dir):
    arcs = tables.page_link(spark, sf_dir)
    return spark.sql("SELECT n.src, x.dst, x.w FROM (SELECT DISTINCT src FROM {a}) n, LATERAL (SELECT dst, w FROM {a} b WHERE b.src = n.src ORDER BY w, dst LIMIT 3) x", a=arcs)


@query("WITH q AS (SELECT vec_id, label, [CAST(round(CAST(x AS DOUBLE)*1000) AS BIGINT) for x in embedding] AS v FROM embeddings), s AS (SELECT *, CAST(list_sum([x*x for x in v]) AS BIGINT) AS nn FROM q) SELECT a.vec_id AS one, b.vec_id AS two FROM s a JOIN s b ON a.label=b.label AND a.vec_id<b.vec_id WHERE CAST(list_sum([p[1]*p[2] for p in list_zip(a.v,b.v)]) AS BIGINT) > 0.3*sqrt(CAST(a.nn AS DOUBLE)*CAST(b.nn AS DOUBLE))")
def join_nested_embeddings(spark, sf_dir):
    """Pairs of one label with a cosine over 0.3, on whole-number vectors so that every engine agrees."""
    v = F.transform("embedding", lambda x: F.round(x.cast("double") * 1000).cast("long"))
    s = t(spark, sf_dir, "embeddings").select("vec_id", "label", v.alias("v")).withColumn("nn", F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x * x))
    b = s.select(F.col("vec_id").alias("two"), "label", F.col("v").alias("v2"), F.col("nn").alias("nn2"))
    dot = F.aggregate(F.zip_with("v", "v2", lambda x, y: x * y), F.lit(0).cast("long"), lambda a, x: a + x)
    return s.join(b, "label").where((F.col("vec_id") < F.col("two")) & (dot > 0.3 * F.sqrt(F.col("nn").cast("double") * F.col("nn2").cast("double")))).select(F.col("vec_id").alias("one"), "two")


# --- aggregation


@query(f"SELECT dst, min(cand) AS cand, count(*) AS n FROM ({_requests_sql('tg1')}) GROUP BY 1")
def agg_min_by(spark, sf_dir):
    active = reached(spark, sf_dir, "tg1").where("dist between 20 and 25")
    return engine.strictest(engine.make_requests(active, tables.part_supplier(spark, sf_dir))).select("dst", "cand", "n")


@query("SELECT 2 AS hash_aggregates, 0 AS sort_aggregates, count(DISTINCT l_partkey) AS targets, count(*) AS requests FROM lineitem")
def agg_partial_final(spark, sf_dir):
    """The plan of the strictest filter over lineitem, hash aggregation before and after one exchange, and what it makes of the rows."""
    rows = engine.strictest(t(spark, sf_dir, "lineitem").select(F.lit(0).alias("sid"), F.col("l_partkey").alias("dst"), F.col("l_orderkey").alias("cand")))
    plan = rows._jdf.queryExecution().sparkPlan().toString() + ""
    counts = [F.lit(plan.count(f"{kind}Aggregate")).alias(f"{kind.lower()}_aggregates") for kind in ("Hash", "Sort")]
    return rows.agg(F.count("*").alias("targets"), F.coalesce(F.sum("n"), F.lit(0)).alias("requests")).select(*counts, "targets", "requests")


@query(_runs_sql("phase, targets, requests-targets AS collisions"))
def agg_distinct(spark, sf_dir):
    return runs(spark, sf_dir).select("graph", "delta", "phase", "targets", (F.col("requests") - F.col("targets")).alias("collisions"))


@query()
def agg_approx_distinct(spark, sf_dir):
    return reached(spark, sf_dir, "tg3").agg(F.approx_count_distinct("dist").alias("about"), F.count_distinct("dist").alias("exactly"))


def _grouped(kind: str) -> tuple[Query, str]:
    sql = {"rollup": "ROLLUP (graph, delta)", "cube": "CUBE (graph, delta)", "grouping_sets": "GROUPING SETS ((graph), (delta), ())"}[kind]
    select = "SELECT graph, delta, CAST(sum(requests) AS BIGINT) AS requests, CAST(sum(targets) AS BIGINT) AS best, count(*) AS phases FROM {x} GROUP BY "

    def run(spark, sf_dir):
        log = runs(spark, sf_dir)
        aggs = [F.sum("requests").alias("requests"), F.sum("targets").alias("best"), F.count("*").alias("phases")]
        if kind == "grouping_sets":
            return log.groupingSets([("graph",), ("delta",), ()], "graph", "delta").agg(*aggs)
        return getattr(log, kind)("graph", "delta").agg(*aggs)

    return run, select.format(x=f"({_runs_sql('requests, targets')})") + sql


for _kind in ("rollup", "cube", "grouping_sets"):
    _run, _sql = _grouped(_kind)
    query(_sql, f"agg_{_kind}_log")(_run)


@query(f"WITH {O.arcs('tg1')} SELECT max(d) AS most, round(avg(d),6) AS mean, round(stddev_samp(d),6) AS deviation, round(quantile_cont(d,0.5),6) AS middle FROM (SELECT src, count(*) AS d FROM arcs_ GROUP BY 1)")
def agg_degree_stats(spark, sf_dir):
    d = tables.part_supplier(spark, sf_dir).groupBy("src").agg(F.count("*").alias("d"))
    return d.agg(F.max("d").alias("most"), F.round(F.avg("d"), 6).alias("mean"), F.round(F.stddev_samp("d"), 6).alias("deviation"), F.round(F.percentile("d", 0.5), 6).alias("middle"))


@query(f"WITH {O.arcs('tg8')} SELECT src, string_agg(dst || ':' || w, ',' ORDER BY dst) AS near FROM arcs_ GROUP BY 1")
def agg_adjacency(spark, sf_dir):
    lists = tables.page_link(spark, sf_dir).groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("near"))
    return lists.select("src", F.array_join(F.transform("near", lambda x: F.concat(x["dst"].cast("string"), F.lit(":"), x["w"].cast("string"))), ",").alias("near"))


@query(f"SELECT graph, delta, CAST(sum(requests) AS BIGINT) AS static, CAST(sum(targets) AS BIGINT) AS dynamic FROM ({_runs_sql('requests, targets')}) GROUP BY 1,2")
def agg_pivot_modes(spark, sf_dir):
    return sweep.summaries(runs(spark, sf_dir)).groupBy("graph", "delta").pivot("mode", ["static", "dynamic"]).agg(F.first("requests"))


@query(f"WITH {O.arcs('tg8')} SELECT count(*) FILTER (w>3) AS heavy, (SELECT bool_or(dist IS NULL) FROM {far('tg8')}) AS any_unreached, (SELECT bool_and(dist IS NOT NULL) FROM {far('tg8')}) AS all_reached FROM arcs_")
def agg_count_if_bool(spark, sf_dir):
    heavy = tables.page_link(spark, sf_dir).agg(F.count_if(F.col("w") > 3).alias("heavy"))
    return heavy.join(reached(spark, sf_dir, "tg8").agg(F.bool_or(F.col("dist").isNull()).alias("any_unreached"), F.bool_and(F.col("dist").isNotNull()).alias("all_reached")))


@query(f"SELECT CAST(floor(dist/10) AS BIGINT) AS bucket, count(*) AS nodes FROM {far('tg3')} WHERE dist IS NOT NULL GROUP BY 1")
def agg_hist_bucket(spark, sf_dir):
    return reached(spark, sf_dir, "tg3").where("dist is not null").groupBy(F.floor(F.col("dist") / 10).alias("bucket")).agg(F.count("*").alias("nodes"))


# --- windows


@query(f"SELECT dst, src, cand, min(cand) OVER (PARTITION BY dst ORDER BY src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS least_before FROM ({_requests_sql('tg1')})")
def win_running_min(spark, sf_dir):
    active = reached(spark, sf_dir, "tg1").where("dist between 20 and 25")
    before = Window.partitionBy("dst").orderBy("src").rowsBetween(Window.unboundedPreceding, -1)
    return engine.make_requests(active, tables.part_supplier(spark, sf_dir)).select("dst", "src", "cand", F.min("cand").over(before).alias("least_before"))


_by_nation = f"SELECT c_custkey, c_nationkey, dist FROM customer JOIN {far('tg2')} d ON d.id=2*c_custkey WHERE dist IS NOT NULL"


def nation_distances(spark, sf_dir):
    d = reached(spark, sf_dir, "tg2").where("dist is not null and id % 2 = 0").select((F.col("id") / 2).cast("long").alias("c_custkey"), "dist")
    return t(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(d, "c_custkey")


def _ranking(columns: dict[str, tuple[str, Callable]], sql_window: str) -> tuple[Query, str]:
    def run(spark, sf_dir):
        tie = Window.partitionBy("c_nationkey").orderBy("dist", "c_custkey")
        plain = Window.partitionBy("c_nationkey").orderBy("dist")
        return nation_distances(spark, sf_dir).select("c_custkey", *[make(plain, tie).alias(name) for name, (_, make) in columns.items()])

    return run, f"SELECT c_custkey, {', '.join(f'{sql} AS {name}' for name, (sql, _) in columns.items())} FROM ({_by_nation}) WINDOW p AS (PARTITION BY c_nationkey ORDER BY dist), u AS (PARTITION BY c_nationkey ORDER BY dist, c_custkey)"


for _name, _cols in {
    "win_rank": {"r": ("rank() OVER p", lambda p, u: F.rank().over(p))},
    "win_dense_rank": {"r": ("dense_rank() OVER p", lambda p, u: F.dense_rank().over(p))},
    "win_row_number": {"r": ("row_number() OVER u", lambda p, u: F.row_number().over(u))},
    "win_percent_rank": {"x": ("round(percent_rank() OVER p,9)", lambda p, u: F.round(F.percent_rank().over(p), 9))},
    "win_cume_dist": {"x": ("round(cume_dist() OVER p,9)", lambda p, u: F.round(F.cume_dist().over(p), 9))},
    "win_ntile": {"slot": ("ntile(4) OVER u", lambda p, u: F.ntile(4).over(u))},
    "win_first_last_nth": {"nearest": ("first_value(c_custkey) OVER u", lambda p, u: F.first("c_custkey").over(u)), "second": ("nth_value(c_custkey, 2) OVER u", lambda p, u: F.nth_value("c_custkey", 2).over(u))},
}.items():
    _run, _sql = _ranking(_cols, "")
    query(_sql, _name)(_run)


@query("SELECT event_id, lag(event_id) OVER w AS before_id, lead(event_id) OVER w AS after_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before_id"), F.lead("event_id").over(w).alias("after_id"))


@query(f"SELECT dist, count(*) AS nodes, CAST(sum(count(*)) OVER (ORDER BY dist ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS reached FROM {far('tg3')} WHERE dist IS NOT NULL GROUP BY dist")
def win_rows_frame(spark, sf_dir):
    d = reached(spark, sf_dir, "tg3").where("dist is not null").groupBy("sid", "dist").agg(F.count("*").alias("nodes"))
    upto = Window.partitionBy("sid").orderBy("dist").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return d.select("dist", "nodes", F.sum("nodes").over(upto).alias("reached"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts)//1000 RANGE BETWEEN 3600000 PRECEDING AND CURRENT ROW) AS in_hour FROM events")
def win_range_frame(spark, sf_dir):
    hour = Window.partitionBy("user_id").orderBy("ms").rangeBetween(-3_600_000, 0)
    return t(spark, sf_dir, "events").select("event_id", "user_id", F.unix_millis(F.col("ts").cast("timestamp")).alias("ms")).select("event_id", F.count("*").over(hour).alias("in_hour"))


@query("SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) - 1 AS position FROM orders")
def win_prefix_sum(spark, sf_dir):
    """Places in one array without a global sort task: counts of ranges, then places inside each."""
    return layout.prefix_positions(t(spark, sf_dir, "orders").select("o_orderkey"), ["o_orderkey"]).select("o_orderkey", "position")


# --- order, limit, sets


@query(f"SELECT id, dist FROM {far('tg1')} WHERE dist IS NOT NULL ORDER BY dist, id LIMIT 20 OFFSET 10")
def limit_offset(spark, sf_dir):
    return reached(spark, sf_dir, "tg1").where("dist is not null").orderBy("dist", "id").offset(10).limit(20).select("id", "dist")


@query(f"SELECT id, dist FROM {far('tg1')} ORDER BY dist, id")
def sort_distances(spark, sf_dir):
    return reached(spark, sf_dir, "tg1").orderBy("dist", "id").select("id", "dist")


def _reach_sets(op: str, sql: str) -> None:
    side = lambda s: f"SELECT id FROM {far('tg6', s)} WHERE dist <= 300"

    def run(spark, sf_dir):
        d = reached(spark, sf_dir, "tg6", 0, 2).where("dist <= 300")
        one, two = (d.where(F.col("sid") == s).select("id") for s in (0, 2))
        return {"set_union_all": one.unionAll, "set_union": lambda x: one.union(x).distinct(), "set_intersect": one.intersect, "set_except": one.subtract, "set_except_all": lambda x: one.unionAll(one).exceptAll(x)}[op](two)

    left = f"({side(0)})" if op != "set_except_all" else f"({side(0)} UNION ALL {side(0)})"
    query(f"SELECT id FROM {left} {sql} {side(2)}", op)(run)


for _op, _sql in (("set_union_all", "UNION ALL"), ("set_union", "UNION"), ("set_intersect", "INTERSECT"), ("set_except", "EXCEPT"), ("set_except_all", "EXCEPT ALL")):
    _reach_sets(_op, _sql)


# --- scalar functions


@query("SELECT page_id, split_part(regexp_extract(url,'://([^/?#]*)',1),'.',1) AS first_label, len(regexp_extract_all(html,'href=\"([^\"]*)\"',1)) AS links, lpad(CAST(page_id AS VARCHAR),6,'0') AS padded FROM pages")
def fn_string(spark, sf_dir):
    host = F.regexp_extract(F.coalesce("url", F.lit("")), "://([^/?#]*)", 1)
    return t(spark, sf_dir, "pages").select("page_id", F.split_part(host, F.lit("."), F.lit(1)).alias("first_label"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded"))


@query("SELECT o_orderkey, date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS days, month(date_trunc('month', l_shipdate)) AS month FROM orders JOIN lineitem ON o_orderkey=l_orderkey")
def fn_date(spark, sf_dir):
    rows = t(spark, sf_dir, "orders").join(t(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return rows.select("o_orderkey", F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days"), F.month(F.date_trunc("month", "l_shipdate")).cast("long").alias("month"))


@query(f"SELECT id, CAST(floor(dist/7.0) AS BIGINT) AS bucket, CAST(floor(log2(dist+1)) AS INT) AS class, greatest(dist,10) AS at_least, (dist*31)%7 AS lot FROM {far('tg1')}")
def fn_math(spark, sf_dir):
    d = F.col("dist")
    return reached(spark, sf_dir, "tg1").select("id", F.floor(d / 7.0).alias("bucket"), layout.weight_class(d + 1).alias("class"), F.greatest(d, F.lit(10)).alias("at_least"), F.pmod(d * 31, F.lit(7)).alias("lot"))


@query("SELECT l_orderkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS VARCHAR) AS price FROM lineitem GROUP BY 1")
def fn_decimal(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("price"))


@query("SELECT vec_id, CAST(list_sum([CAST(round(CAST(x AS DOUBLE)*1000) AS BIGINT) for x in embedding[1:8]]) AS BIGINT) AS head, len([x for x in embedding if x > 0]) AS positive FROM embeddings")
def fn_array(spark, sf_dir):
    head = F.aggregate(F.transform(F.slice("embedding", 1, 8), lambda x: F.round(x.cast("double") * 1000).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x)
    return t(spark, sf_dir, "embeddings").select("vec_id", head.alias("head"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query(f"SELECT bucket, CAST(sum(n) AS BIGINT) AS n FROM (SELECT floor(dist/10) AS bucket, count(*) AS n FROM {far('tg8')} WHERE dist IS NOT NULL GROUP BY 1 UNION ALL SELECT floor(dist/10), count(*) FROM {far('tg8', 2)} WHERE dist IS NOT NULL GROUP BY 1) GROUP BY 1")
def fn_map(spark, sf_dir):
    """Histograms of two sources as maps, merged entry by entry."""
    hist = reached(spark, sf_dir, "tg8", 0, 2).where("dist is not null").groupBy("sid", F.floor(F.col("dist") / 10).cast("double").alias("b")).agg(F.count("*").alias("n"))
    maps = hist.groupBy("sid").agg(F.map_from_entries(F.collect_list(F.struct("b", "n"))).alias("m"))
    a, b = (maps.where(F.col("sid") == s).select(F.col("m").alias(f"m{s}")) for s in (0, 2))
    merged = a.join(b).select(F.map_filter(F.map_zip_with("m0", "m2", lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0))), lambda k, v: v > 0).alias("m"))
    return merged.select(F.explode("m").alias("bucket", "n"))


@query("SELECT CAST(json_extract_string(props,'$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))


@query(f"SELECT l_orderkey, l_linenumber, {O.hashed('0', 'l_orderkey')} % 8 AS owner FROM lineitem")
def fn_hash(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", layout.portable_owner(F.col("l_orderkey"), 8).alias("owner"))


@query(f"SELECT id, CASE WHEN dist IS NULL THEN 'out of reach' WHEN dist=0 THEN 'source' WHEN dist<15 THEN 'near' ELSE 'far' END AS kind, coalesce(nullif(dist,0),-1) AS value FROM {far('tg8')}")
def fn_cond(spark, sf_dir):
    d = F.col("dist")
    return reached(spark, sf_dir, "tg8").select("id", F.when(d.isNull(), "out of reach").when(d == 0, "source").when(d < 15, "near").otherwise("far").alias("kind"), F.coalesce(F.nullif(d, F.lit(0).cast("long")), F.lit(-1).cast("long")).alias("value"))


# --- user functions


@query("SELECT vec_id, CAST(list_sum([CAST(round(CAST(x AS DOUBLE)*1000) AS BIGINT)*CAST(round(CAST(x AS DOUBLE)*1000) AS BIGINT) for x in embedding]) AS BIGINT) AS square FROM embeddings")
def udf_cosine(spark, sf_dir):
    """Squared lengths by an Arrow function; the built-in form is in join_nested_embeddings."""

    @F.pandas_udf("long")
    def square(v: pd.Series) -> pd.Series:
        import numpy as np

        return v.map(lambda x: int((np.floor(np.abs(np.asarray(x, float)) * 1000 + 0.5).astype(np.int64) ** 2).sum()))

    return t(spark, sf_dir, "embeddings").select("vec_id", square("embedding").alias("square"))


@query(f"WITH {O.arcs('tg1')}, d AS (SELECT src, count(*) AS d FROM arcs_ GROUP BY 1) SELECT round((SELECT sum(abs(a.d-b.d)) FROM d a, d b)/(2.0*(SELECT count(*) FROM d)*(SELECT sum(d) FROM d)),9) AS gini")
def degree_gini(spark, sf_dir):
    from .operators.advisor import degree_gini as gini

    return gini(tables.part_supplier(spark, sf_dir)).select(F.round("gini", 9).alias("gini"))


@query(f"SELECT sid, CAST(max(dist)-min(dist) AS BIGINT) AS spread FROM (SELECT * FROM {far('tg8')} UNION ALL SELECT * FROM {far('tg8', 2)}) WHERE dist IS NOT NULL GROUP BY 1")
def udaf_spread(spark, sf_dir):
    @F.pandas_udf("long")
    def spread(x: pd.Series) -> int:
        return int(x.max() - x.min())

    return reached(spark, sf_dir, "tg8", 0, 2).where("dist is not null").groupBy("sid").agg(spread("dist").alias("spread"))


@query("WITH s AS (SELECT CAST(floor(sqrt(count(*))) AS BIGINT) AS side FROM part), v AS (SELECT side, unnest([1,-1,side,-side]) AS step FROM s) SELECT p_partkey AS cell, p_partkey+step AS near FROM part, v WHERE p_partkey<side*side AND p_partkey+step BETWEEN 0 AND side*side-1 AND (side=1 OR abs(step)=side OR (p_partkey+step)//side=p_partkey//side)")
def udtf_grid_neighbours(spark, sf_dir):
    @F.udtf(returnType="near: long")
    class Neighbours:
        def eval(self, cell: int, side: int):
            r, c = divmod(cell, side)
            for y, x in ((r, c + 1), (r, c - 1), (r + 1, c), (r - 1, c)):
                if 0 <= y < side and 0 <= x < side:
                    yield (y * side + x,)

    spark.udtf.register("grid_neighbours", Neighbours)
    part = t(spark, sf_dir, "part").select(F.col("p_partkey").alias("cell"))
    side = isqrt(part.count())
    return spark.sql("SELECT cell, near FROM {cells}, LATERAL grid_neighbours(cell, :side)", args={"side": side}, cells=part.where(F.col("cell") < side * side))


@query(f"SELECT {O.hashed('0', 'id')} % 8 AS owner, CAST(sum(dist) AS BIGINT) AS total FROM {far('tg1')} GROUP BY 1")
def kernel_owner(spark, sf_dir):
    """Sums of each owner, made inside its own partition."""
    placed = reached(spark, sf_dir, "tg1").withColumn("owner", layout.portable_owner(F.col("id"), 8))
    return placed.groupBy("owner").applyInPandas(lambda pdf: pd.DataFrame({"owner": [pdf["owner"].iloc[0]], "total": [int(pdf["dist"].sum())]}), "owner long, total long")


# --- SQL


@query(f"SELECT count(*) AS n, CAST(sum(dist) AS BIGINT) AS total FROM {far('tg1')} WHERE dist BETWEEN 10 AND 40")
def sql_params(spark, sf_dir):
    reached(spark, sf_dir, "tg1").createOrReplaceTempView("distances_view")
    return spark.sql("SELECT count(*) AS n, sum(dist) AS total FROM distances_view WHERE dist BETWEEN :lo AND :hi", args={"lo": 10, "hi": 40})


@query(f"WITH RECURSIVE {O.arcs('tg8')}, walk(id, hops, dist) AS (SELECT 0::BIGINT, 0, 0::BIGINT UNION ALL SELECT a.dst, hops+1, walk.dist+a.w FROM walk JOIN arcs_ a ON a.src=walk.id WHERE hops<3) SELECT 0::BIGINT AS sid, id, min(hops) AS hops, min(dist) AS dist FROM walk GROUP BY id")
def sql_recursive_hops(spark, sf_dir):
    return baselines.bounded_hops(tables.page_link(spark, sf_dir), 0, 3)


@query(f"SELECT id, dist FROM {far('tg1')} WHERE dist > (SELECT avg(dist) FROM {far('tg1')})")
def sql_subqueries(spark, sf_dir):
    return spark.sql("SELECT id, dist FROM {d} WHERE dist > (SELECT avg(dist) FROM {d})", d=reached(spark, sf_dir, "tg1"))


# --- graphs, preparation, variants, results


@query(f"WITH RECURSIVE {O.arcs('tg8')}, low_(id, c) USING KEY (id) AS (SELECT DISTINCT src, src FROM arcs_ UNION SELECT a.dst, min(l.c) FROM low_ l JOIN arcs_ a ON a.src=l.id JOIN recurring.low_ r ON r.id=a.dst WHERE l.c<r.c GROUP BY a.dst), size_ AS (SELECT c, count(*) AS n FROM low_ GROUP BY 1 ORDER BY n DESC, c LIMIT 1) SELECT a.src, a.dst, a.w FROM arcs_ a JOIN low_ l ON l.id=a.src JOIN size_ USING (c)")
def largest_component_tg8(spark, sf_dir):
    from .operators.components import largest_component

    return largest_component(tables.page_link(spark, sf_dir))


@query(f"WITH {O.arcs('tg8')}, v AS (SELECT id, row_number() OVER (ORDER BY {O.hashed('5', 'id')}, id)-1 AS new_id FROM (SELECT DISTINCT src AS id FROM arcs_)) SELECT a.new_id AS src, b.new_id AS dst, w FROM arcs_ JOIN v a ON a.id=src JOIN v b ON b.id=dst")
def shuffle_ids_tg8(spark, sf_dir):
    from .operators.components import shuffle_ids

    return shuffle_ids(tables.page_link(spark, sf_dir), 5)


@query(O.distances("tg1"))
def dijkstra_rounds_tg1(spark, sf_dir):
    return baselines.dijkstra_rounds(tables.part_supplier(spark, sf_dir), 0).distances


@query(O.distances("tg4"))
def density_fed_tg4(spark, sf_dir):
    return baselines.density_fed(tables.customer_supplier(spark, sf_dir), 0).distances


@query(O.distances("tg6"))
def one_worker_tg6(spark, sf_dir):
    return baselines.one_worker(tables.user_key(spark, sf_dir), 0, 500, zero=True).distances


@query(O.distances("tg8"))
def unsplit_tg8(spark, sf_dir):
    """One list of arcs, without a heavy pass."""
    return engine.run_delta(tables.page_link(spark, sf_dir), [0], 5, engine.DYNAMIC, split_edges=False).distances


@query(O.distances("tg8"))
def distributed_static_tg8(spark, sf_dir):
    """The distributed loop, whatever the size of the graph."""
    return engine.run_delta(tables.page_link(spark, sf_dir), [0], 25, engine.STATIC, 4, fuse_below=0).distances


@query(O.distances("tg8"))
def distributed_dynamic_tg8(spark, sf_dir):
    return engine.run_delta(tables.page_link(spark, sf_dir), [0], 25, engine.DYNAMIC, 4, fuse_below=0).distances


for _g, _d in (("tg1", 10), ("tg2", 25), ("tg3", 25), ("tg4", 10), ("tg6", 500), ("tg8", 5)):

    def _log(spark, sf_dir, g=_g, d=_d):
        arcs = tables.GRAPHS[g](spark, sf_dir).select(F.lit(g).alias("graph"), "src", "dst", "w")
        return sweep.phase_log(arcs, {g: (d,)}, (4,), source=0).select("epoch", "phase", "bucket", "active", "requests", "targets", "relaxed", "moves", "best_relaxed", "best_moves", "again")

    query(P.phases(O.EDGES[_g], _d, "0"), f"phase_log_{_g}")(_log)


@query(f"SELECT id, dist FROM {far('tg3')} WHERE dist <= 25")
def bounded_radius_tg3(spark, sf_dir):
    """Only nodes within a radius are settled; the loop stops behind it."""
    return engine.run_delta(tables.order_part(spark, sf_dir), [0], 25, engine.DYNAMIC, max_dist=25).distances.where("dist <= 25").select("id", "dist")


@query(f"WITH {O.arcs('tg8')} SELECT a.src, a.dst, a.w FROM arcs_ a JOIN {far('tg8')} x ON x.id=a.src JOIN {far('tg8')} y ON y.id=a.dst WHERE y.dist=x.dist+a.w")
def tight_arcs_tg8(spark, sf_dir):
    return results.tight_arcs(reached(spark, sf_dir, "tg8"), tables.page_link(spark, sf_dir)).select("src", "dst", "w")


@query(f"SELECT sid, id, dist FROM (SELECT * FROM {far('tg6')} UNION ALL SELECT * FROM {far('tg6', 2)}) WHERE id % 2 = 1")
def distance_matrix_tg6(spark, sf_dir):
    g = tables.user_key(spark, sf_dir)
    return results.distance_matrix(g, [0, 2], g.where("src % 2 = 1").select(F.col("src").alias("id")).distinct(), 500, zero=True)


@query(f"WITH RECURSIVE {O.arcs('tg8')}, one AS (SELECT src, dst, 1 AS w FROM arcs_), {O.DIST.format(s=0).replace('arcs_', 'one')} SELECT id, CAST(dist AS BIGINT) AS hops FROM dist_")
def hops_tg8(spark, sf_dir):
    return results.hops(tables.page_link(spark, sf_dir), 0).select("id", "hops")


@query(f"SELECT sid, max(dist) AS eccentricity, min(id) AS farthest FROM (SELECT *, max(dist) OVER (PARTITION BY sid) AS top FROM (SELECT * FROM {far('tg1')} UNION ALL SELECT * FROM {far('tg1', 2)})) WHERE dist=top GROUP BY sid")
def eccentricity_tg1(spark, sf_dir):
    return results.eccentricity(reached(spark, sf_dir, "tg1", 0, 2))


@query()
def betweenness_tg8(spark, sf_dir):
    return results.betweenness(tables.page_link(spark, sf_dir), [0, 2, 4])


for _g in ("tg5", "tg7", "tg9", "tg10", "tg11"):

    def _arcs(spark, sf_dir, g=_g):
        return tables.MORE_GRAPHS[g](spark, sf_dir).select("src", "dst", "w")

    query(O.MORE_ARCS[_g], f"arcs_{_g}")(_arcs)


def queries() -> dict[str, tuple[Query, str | None]]:
    return dict(REGISTRY)
