"""The bucketed shortest-path loop in its two ways of sharing a bucket's work.

``static``: nodes have fixed owners; every request travels, raw, to the owner
of its target, who relaxes requests one after the other (in order of the sender).
``dynamic``: requests are reduced to the best one for each target before and
after the exchange, and the survivors are dealt out evenly: arc lists of hubs
are cut in chunks before they are sent along, and requests, with the distance they
meet, are dealt row by row to the tasks that relax them. A phase counts what each of these tasks got.

A phase reads distances as of its start. State holds one row for each source
and node; a phase is one job that rewrites the state (reliably checkpointed)
with its counters, and one small aggregation for the driver.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints, kept, loop_settings, owner, place, release, split_arcs
from . import kernel

#: Arcs up to which the phases of a run are fused in one task.
FUSE_ARCS = 5_000_000


@dataclass(frozen=True)
class Mode:
    """How requests are shared. strictest: none, or the reduction to the best request for each target."""

    name: str
    strictest: bool
    even: bool


STATIC = Mode("static", strictest=False, even=False)
STATIC_STRICT = Mode("static_strictest", strictest=True, even=False)
DYNAMIC = Mode("dynamic", strictest=True, even=True)
DYNAMIC_ALL = Mode("dynamic_all", strictest=False, even=True)
MODES = {m.name: m for m in (STATIC, STATIC_STRICT, DYNAMIC, DYNAMIC_ALL)}


@dataclass
class Phase:
    epoch: int
    phase: int
    kind: str
    bucket: float
    active: int
    requests: int
    kept: int
    relaxed: int
    bucket_moves: int
    collisions: int
    work: list[int] | None
    seconds: float


@dataclass
class Result:
    """Distances (sid, id, dist; null where unreached) and the log of phases."""

    distances: DataFrame
    log: list[Phase]
    mode: Mode
    delta: float
    parts: int
    arcs: DataFrame = field(repr=False, default=None)

    def phase_log(self, spark: SparkSession) -> DataFrame:
        rows = [(self.mode.name, float(self.delta), p.epoch, p.phase, p.kind, p.bucket, p.active, p.requests, p.kept, p.relaxed, p.bucket_moves, p.collisions, p.work, p.seconds) for p in self.log]
        return spark.createDataFrame(rows, "mode string, delta double, epoch int, phase int, kind string, bucket double, active long, requests long, kept long, relaxed long, bucket_moves long, collisions long, work array<long>, seconds double")

    def summary(self) -> dict:
        total = lambda k: sum(getattr(p, k) for p in self.log)
        counted = [p.work for p in self.log if p.work is not None]
        work = [sum(x) for x in zip(*counted, strict=True)] if counted else [0] * self.parts
        spread = (max(work) - min(work)) / max(1, sum(work))
        return {"mode": self.mode.name, "delta": float(self.delta), "parts": self.parts, "epochs": len({p.epoch for p in self.log}), "light_phases": sum(p.kind == "light" for p in self.log), "requests": total("kept"), "raw_requests": total("requests"), "relaxed": total("relaxed"), "bucket_moves": total("bucket_moves"), "collisions": total("collisions"), "imbalance": spread, "seconds": total("seconds")}


def check_arcs(arcs: DataFrame, sources: list[int] = (), zero: bool = False) -> int:
    """Number of arcs. Weights have to be positive numbers (with zero: not negative), and sources nodes of the graph; one pass tells all three."""
    return measure_arcs(arcs, sources, zero)["n"]


def measure_arcs(arcs: DataFrame, sources: list[int] = (), zero: bool = False) -> Row:
    """Number of arcs (n), least and highest end (low, top) and heaviest weight of arcs that pass check_arcs, in the same pass."""
    low = F.col("w") < 0 if zero else F.col("w") <= 0
    bad = F.col("src").isNull() | F.col("dst").isNull() | F.col("w").isNull() | F.isnan(F.col("w").cast("double")) | low
    met = [F.count_if((F.col("src") == s) | (F.col("dst") == s)).alias(f"s{i}") for i, s in enumerate(sources)]
    bounds = [F.min(F.least("src", "dst")).alias("low"), F.max(F.greatest("src", "dst")).alias("top"), F.max("w").alias("heaviest")]
    row = arcs.agg(F.count("*").alias("n"), F.count_if(bad).alias("bad"), *bounds, *met).first()
    if row["bad"]:
        raise ValueError("arcs need non-null ends and positive weights; see sources.reject_bad_weights")
    if missing := [s for i, s in enumerate(sources) if not row[f"s{i}"]]:
        raise ValueError(f"sources {missing} are not nodes of the graph")
    return row


def run_fused(arcs: DataFrame, sources: list[int], width: float, mode: Mode, parts: int, targets: list[int] | None, max_dist: float | None, split: bool) -> Result:
    """All phases of a source in one task; the arcs are packed once and reach each source's task as a few binary rows."""
    spark, kind = arcs.sparkSession, arcs.schema["w"].dataType.simpleString()
    whole = kind in ("bigint", "int")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = [np.ascontiguousarray(b.column(i).to_numpy(zero_copy_only=False), np.int64 if i < 2 or whole else np.float64).tobytes() for i in range(3)]
            yield pa.RecordBatch.from_arrays([pa.array([c], pa.binary()) for c in cols], names=["src", "dst", "w"])

    def solve(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        src, dst, w = (np.concatenate([np.frombuffer(x, np.float64 if c == "w" and not whole else np.int64) for x in pdf[c]]) for c in ("src", "dst", "w"))
        g = kernel.Graph.of(src, dst, w)
        goal = None if targets is None else np.searchsorted(g.ids, targets)
        dist, log = kernel.solve(g, int(key[0]), width, fixed_owners(g.ids, key[0], parts), parts, split, goal, max_dist)
        far = np.iinfo(np.int64).max // 4 if whole else np.inf
        d = pd.array(dist, dtype="Int64" if whole else "Float64")
        d[dist == far] = pd.NA
        nodes = pd.DataFrame({"sid": int(key[0]), "id": g.ids, "dist": d, "record": None})
        phases = pd.DataFrame({"sid": int(key[0]), "id": None, "dist": pd.array([pd.NA] * len(log), dtype=d.dtype), "record": list(log)})
        return pd.concat([nodes, phases])

    began = time.time()
    starts = spark.createDataFrame([(s,) for s in sources], "sid long")
    packed = arcs.mapInArrow(pack, "src binary, dst binary, w binary").join(F.broadcast(starts))
    out = packed.groupBy("sid").applyInPandas(solve, f"sid long, id long, dist {kind}, record array<double>").checkpoint()
    took, names, log = time.time() - began, kernel.RECORD, []
    for row in out.where("record is not null").orderBy("sid", F.col("record")[1]).select("record").collect():
        r, work = dict(zip(names, row["record"], strict=False)), [int(x) for x in row["record"][len(names) :]]
        best, shared = mode.strictest, work[:parts] if not mode.even else work[parts:]
        if mode.strictest != mode.even:  # the crossings: owners of best requests, even slices of raw ones
            shared = _even(int(r["requests"]), parts, int(r["phase"])) if mode.even else None
        log.append(Phase(int(r["epoch"]), int(r["phase"]), "heavy" if r["heavy"] else "light", r["bucket"], int(r["active"]), int(r["requests"]), int(r["targets"] if best else r["requests"]), int(r["best_relaxed"] if best else r["relaxed"]), int(r["best_moves"] if best else r["moves"]), int(r["requests"] - r["targets"]), shared, 0.0))
    for p in log:
        p.seconds = took / len(log)
    return Result(out.where("record is null").select("sid", "id", "dist"), log, mode, width, parts, arcs)


def _even(n: int, parts: int, turn: int) -> list[int]:
    return np.roll(np.diff(np.arange(parts + 1) * n // parts), turn).tolist()


def fixed_owners(ids: np.ndarray, sid: int, parts: int) -> np.ndarray:
    """Owners of nodes inside a task, uniform by a mixing hash."""
    x = ids.astype(np.uint64) + np.uint64(int(sid) % 2**64) * np.uint64(0x9E3779B97F4A7C15)
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(by)
    return ((x ^ (x >> np.uint64(31))) % np.uint64(parts)).astype(np.int64)


def initial_state(arcs: DataFrame, sources: list[int]) -> DataFrame:
    """Every node of the graph for every source: the source queued at 0, the others unreached."""
    spark = arcs.sparkSession
    zero = F.lit(0).cast(arcs.schema["w"].dataType)
    nodes = arcs.select(F.col("src").alias("id")).unionByName(arcs.select(F.col("dst").alias("id"))).distinct()
    starts = spark.createDataFrame([(s,) for s in sources], "sid long")
    own = F.col("id") == F.col("sid")
    return nodes.join(F.broadcast(starts)).select("sid", "id", F.when(own, zero).alias("dist"), F.when(own, F.lit(0.0)).alias("bucket"), F.lit(False).alias("heavy"), *[F.lit(0).cast("long").alias(c) for c in ("c_active", "c_requests", "c_kept", "c_relaxed", "c_moves")], F.lit(None).cast("array<long>").alias("c_work"))


def bucket_of(dist: Column, delta: float) -> Column:
    """Bucket number; with delta 0 every distance is a bucket of its own."""
    return F.floor(dist / F.lit(delta)).cast("double") if delta else dist.cast("double")


def in_bucket(k: float) -> Column:
    """Whether a node is queued in bucket k. An array literal is handed to the generated code and no part of it: all phases share one compilation."""
    return F.array_contains(F.lit([k]), F.col("bucket"))


def hub_chunks(arcs: DataFrame, parts: int) -> tuple[DataFrame, DataFrame]:
    """The arcs with a chunk number, and (src, chunks) of the few nodes whose arc list has several chunks.

    A chunk holds about a sixteenth of a task's even share of all arcs, so there are at most 16 * parts hubs.
    """
    size = max(1, -(-arcs.count() // (16 * parts)))
    hubs = arcs.groupBy("src").count().where(F.col("count") > size).select("src", F.ceil(F.col("count") / size).cast("long").alias("chunks")).checkpoint()
    chunk = F.pmod(F.xxhash64("dst"), F.coalesce("chunks", F.lit(1).cast("long")))
    return arcs.join(F.broadcast(hubs), "src", "left").select("src", "dst", "w", chunk.alias("chunk")), hubs


def make_requests(active: DataFrame, arcs: DataFrame, hubs: DataFrame | None = None, parts: int = 8) -> DataFrame:
    """One request for each arc that leaves an active node; an active hub goes to each chunk of its arcs, which stay where they are."""
    sent, on = active.select("sid", F.col("id").alias("src"), "dist"), ["src"]
    if hubs is not None:
        chunks = F.sequence(F.lit(0).cast("long"), F.coalesce("chunks", F.lit(1).cast("long")) - 1)
        sent, on = sent.join(F.broadcast(hubs), "src", "left").select("sid", "src", "dist", F.explode(chunks).alias("chunk")).repartition(parts, "src", "chunk"), ["src", "chunk"]
    return sent.join(arcs, on).select("sid", "src", "dst", (F.col("dist") + F.col("w")).alias("cand"))


def strictest(requests: DataFrame) -> DataFrame:
    """The lowest request of each target; the hash aggregation also runs before the exchange."""
    return requests.groupBy("sid", "dst").agg(F.min("cand").alias("cand"), F.count("*").alias("n"))


def deal_evenly(requests: DataFrame, slots: int) -> DataFrame:
    """Equal slices of the requests whatever their targets."""
    return requests.repartition(slots)


def relax(state: DataFrame, requests: DataFrame, mode: Mode, delta: float, parts: int) -> DataFrame:
    """Updates by target: (sid, dst, cand, n_requests, n_kept, n_relaxed, n_moves, n_work); n_work: requests by the task they were dealt to, in even modes."""
    now = state.select("sid", F.col("id").alias("dst"), F.col("dist").alias("old"), F.col("bucket").alias("queued_in"))
    target = bucket_of(F.col("cand"), delta)
    if mode.strictest:
        best = strictest(requests)
        better = F.col("old").isNull() | (F.col("cand") < F.col("old"))
        moved = better & (F.col("queued_in").isNull() | (F.col("queued_in") != target))
        joined = now.join(best, ["sid", "dst"])
        work = F.lit(None).cast("array<long>")
        if mode.even:
            joined = deal_evenly(joined, parts).withColumn("task", F.spark_partition_id())
            work = F.array(*[(F.col("task") == i).cast("long") for i in range(parts)])
        return joined.select("sid", "dst", "cand", F.col("n").alias("n_requests"), F.lit(1).cast("long").alias("n_kept"), better.cast("long").alias("n_relaxed"), moved.cast("long").alias("n_moves"), work.alias("n_work"))
    # Raw requests travel to the target's owner, who takes them in order of the sender.
    sent = requests.repartition(parts, "sid", "dst")
    earlier = Window.partitionBy("sid", "dst").orderBy("src", "cand").rowsBetween(Window.unboundedPreceding, -1)
    seen = now.join(sent, ["sid", "dst"]).withColumn("lowest", F.min("cand").over(earlier))
    again = F.col("lowest").isNotNull() & (F.col("old").isNull() | (F.col("lowest") < F.col("old")))
    work = F.first(F.lit(None).cast("array<long>"))
    if mode.even:
        seen = deal_evenly(seen, parts).withColumn("task", F.spark_partition_id())
        work = F.array(*[F.count_if(F.col("task") == i) for i in range(parts)])
    current = F.when(again, F.col("lowest")).otherwise(F.col("old"))
    success = current.isNull() | (F.col("cand") < current)
    place_ = F.when(again, bucket_of(F.col("lowest"), delta)).otherwise(F.col("queued_in"))
    moved = success & (place_.isNull() | (place_ != target))
    return seen.groupBy("sid", "dst").agg(F.min("cand").alias("cand"), F.count("*").alias("n_requests"), F.count("*").alias("n_kept"), F.sum(success.cast("long")).alias("n_relaxed"), F.sum(moved.cast("long")).alias("n_moves"), work.alias("n_work"))


def step(state: DataFrame, slice_: DataFrame, active: Column, heavy_after: Column, mode: Mode, delta: float, parts: int, hubs: DataFrame | None = None) -> DataFrame:
    """One phase: active nodes leave their bucket and send along the slice; targets take what improves them."""
    left = state.select("sid", "id", "dist", F.when(~active | F.col("bucket").isNull(), F.col("bucket")).alias("bucket"), heavy_after.alias("heavy"), active.cast("long").alias("c_active"))
    updates = relax(left, make_requests(state.where(active), slice_, hubs, parts), mode, delta, parts).withColumnRenamed("dst", "id")
    better = F.col("cand").isNotNull() & (F.col("dist").isNull() | (F.col("cand") < F.col("dist")))
    zero = F.lit(0).cast("long")
    return left.join(updates, ["sid", "id"], "left").select(
        "sid",
        "id",
        F.when(better, F.col("cand")).otherwise(F.col("dist")).alias("dist"),
        F.when(better, bucket_of(F.col("cand"), delta)).otherwise(F.col("bucket")).alias("bucket"),
        "heavy",
        "c_active",
        *[F.coalesce(f"n_{c}", zero).alias(f"c_{c}") for c in ("requests", "kept", "relaxed", "moves")],
        F.col("n_work").alias("c_work"),
    )


def run_delta(arcs: DataFrame, sources: list[int], delta: float, mode: Mode = STATIC, parts: int = 8, targets: list[int] | None = None, max_dist: float | None = None, split_edges: bool = True, fuse_below: int = FUSE_ARCS, zero: bool = False) -> Result:
    """Distances from each source. Stops early once all targets, or all nodes within max_dist, are settled.

    delta: width of a bucket; infinite for one bucket, 0 for a bucket of each distance (arcs are then not split).
    split_edges=False keeps one arc list (no heavy pass). A graph of at most fuse_below arcs is solved with fused phases, a
    task for each source; the phases, counters and distances are those of the distributed loop.
    zero: arcs may weigh 0; what they reach stays in the bucket that is worked on.
    """
    if not delta >= 0:
        raise ValueError("delta must not be negative")
    split_edges = split_edges and delta > 0
    spark = arcs.sparkSession
    ensure_checkpoints(spark)
    arcs = arcs.select("src", "dst", "w")
    width = delta if delta != float("inf") else 2.0**60
    if check_arcs(arcs, sources, zero) <= fuse_below:
        return run_fused(arcs, sources, width, mode, parts, targets, max_dist, split_edges)
    with loop_settings(spark, parts):
        if mode.even:
            chunked, hubs = hub_chunks(arcs, parts)
            placed = place(chunked, parts, "src", "chunk")
        else:
            placed, hubs = place(arcs.select("src", "dst", "w"), parts, "src"), None
        light, heavy = split_arcs(placed, width) if split_edges else (placed, None)
        state = place(initial_state(placed, sources), parts, "sid", "id")
        log: list[Phase] = []
        epoch = phase = 0
        k = 0
        while k is not None:
            epoch += 1
            settled_floor = k
            while True:
                phase += 1
                release(spark)
                now = in_bucket(float(k))
                state, nxt = _phase(state, light, F.coalesce(now, F.lit(False)), F.col("heavy") | F.coalesce(now, F.lit(False)), mode, width, parts, log, epoch, phase, "light", k, hubs)
                if nxt != k:
                    break
            if heavy is not None:
                phase += 1
                state, nxt = _phase(state, heavy, F.col("heavy"), F.lit(False), mode, width, parts, log, epoch, phase, "heavy", k, hubs)
            k = nxt
            floor = None if k is None else k * width if width else k
            if k is not None and max_dist is not None and floor > max_dist:
                break
            if k is not None and targets is not None and settled_floor is not None:
                open_ = state.where(F.col("id").isin(targets) & (F.col("dist").isNull() | (F.col("dist") >= floor)))
                if open_.isEmpty():
                    break
        return Result(state.select("sid", "id", "dist"), log, mode, delta, parts, arcs)


def _phase(state, slice_, active, heavy_after, mode, delta, parts, log, epoch, phase, kind, k, hubs=None):
    began = time.time()
    state = kept(step(state, slice_, active, heavy_after, mode, delta, parts, hubs))
    sums = [F.sum(f"c_{c}").alias(c) for c in ("active", "requests", "kept", "relaxed", "moves")]
    dealt = [F.coalesce(F.sum(F.get("c_work", F.lit(i))), F.lit(0)).alias(f"dealt_{i}") for i in range(parts)] if mode.even else []
    distinct = F.count_if(F.col("c_requests") > 0).alias("targets")
    rows = state.groupBy(owner(parts, "sid", "id").alias("o")).agg(*sums, *dealt, distinct, F.min("bucket").alias("next")).collect()
    total = {c: sum(r[c] for r in rows) for c in ("active", "requests", "kept", "relaxed", "moves", "targets")}
    if mode.even:
        work = [sum(r[f"dealt_{i}"] for r in rows) for i in range(parts)]
    else:
        work = [0] * parts
        for r in rows:
            work[r["o"]] += r["kept"]
    nxt = min((r["next"] for r in rows if r["next"] is not None), default=None)
    log.append(Phase(epoch, phase, kind, k, total["active"], total["requests"], total["kept"], total["relaxed"], total["moves"], total["requests"] - total["targets"], work, time.time() - began))
    return state, nxt


def delta_static(arcs: DataFrame, source: int, delta: float, parts: int = 8, strict: bool = False, **more) -> Result:
    return run_delta(arcs, [source], delta, STATIC_STRICT if strict else STATIC, parts, **more)


def delta_dynamic(arcs: DataFrame, source: int, delta: float, parts: int = 8, strict: bool = True, **more) -> Result:
    return run_delta(arcs, [source], delta, DYNAMIC if strict else DYNAMIC_ALL, parts, **more)


def delta_multi(arcs: DataFrame, sources: list[int], delta: float, mode: Mode = DYNAMIC, parts: int = 8, **more) -> Result:
    return run_delta(arcs, sources, delta, mode, parts, **more)
