"""Dijkstra and Bellman-Ford, the two ends between which the bucketed loop stands."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints, kept, loop_settings, place
from . import kernel, packed
from .advisor import density_delta
from .engine import DYNAMIC, Mode, Result, check_arcs, initial_state, make_requests, measure_arcs, run_delta, strictest

#: Arcs that one task may hold for the sequential baseline: as lists, and as numbers of 8 bytes.
LOCAL_LIMIT, PACKED_LIMIT = 5_000_000, 100_000_000
#: Rows that leave a task at once.
OUT_ROWS = 65_536


def dijkstra_local(arcs: DataFrame, sources: list[int], limit: int = LOCAL_LIMIT, packed_limit: int = PACKED_LIMIT) -> DataFrame:
    """Sequential Dijkstra with a heap, one task for each source.

    Above limit, arcs of whole numbers are packed in 8 bytes each; a graph beyond packed_limit, or whose arcs don't fit 8 bytes,
    is settled in rounds.
    """
    arcs = arcs.select("src", "dst", "w")
    row = measure_arcs(arcs, sources)
    if row["n"] > limit:
        if row["n"] <= packed_limit and (bits := arc_bits(arcs, row)):
            return dijkstra_packed(arcs, sources, row["n"], *bits)
        return run_delta(arcs, sources, 0.0, DYNAMIC, split_edges=False).distances
    spark, kind = arcs.sparkSession, arcs.schema["w"].dataType.simpleString()
    starts = spark.createDataFrame([(s,) for s in sources], "sid long")

    def solve(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        g = kernel.Graph.of(pdf["src"].to_numpy(), pdf["dst"].to_numpy(), pdf["w"].to_numpy())
        first, dst, w = g.first.tolist(), g.dst.tolist(), g.w.tolist()
        start = int(np.searchsorted(g.ids, key[0]))
        best, heap = {start: 0}, [(0, start)]
        while heap:
            at, u = heapq.heappop(heap)
            if at > best[u]:
                continue
            for j in range(first[u], first[u + 1]):
                v, far = dst[j], at + w[j]
                if v not in best or far < best[v]:
                    best[v] = far
                    heapq.heappush(heap, (far, v))
        return pd.DataFrame({"sid": key[0], "id": g.ids, "dist": pd.array([best.get(i) for i in range(len(g.ids))], dtype="Int64" if kind == "bigint" else "Float64")})

    return arcs.join(F.broadcast(starts)).groupBy("sid").applyInPandas(solve, f"sid long, id long, dist {kind}")


def arc_bits(arcs: DataFrame, measured: Row) -> tuple[int, int] | None:
    """Bits of an id and of a weight where all arcs are whole numbers that fit in 64 bits, else nothing."""
    if measured["low"] < 0 or any(kind not in ("bigint", "int") for _, kind in arcs.dtypes):
        return None
    ids, weights = measured["top"].bit_length(), measured["heaviest"].bit_length()
    return (ids, weights) if 2 * ids + weights <= 64 else None


def dijkstra_packed(arcs: DataFrame, sources: list[int], n: int, ids: int, weights: int) -> DataFrame:
    """Dijkstra on packed arcs, a task for each source. Arcs become numbers where they are made, are sent once and read by every source's task."""
    src, dst, w = (F.col(c).cast("long") for c in ("src", "dst", "w"))
    sent = arcs.select(F.shiftleft(src, ids + weights).bitwiseOR(F.shiftleft(dst, weights)).bitwiseOR(w).alias("arc")).repartition(1)
    whole = arcs.schema["w"].dataType.simpleString()

    def solved(source: int) -> DataFrame:
        def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, used = np.empty(n, np.uint64), 0
            for b in batches:
                held[used : used + len(b)] = b.column(0).to_numpy().view(np.uint64)
                used += len(b)
            g = packed.Packed.directed(held[:used], ids, weights)
            del held
            dist = packed.dijkstra(g, int(np.searchsorted(g.ids, source)))
            nodes, g, kind = g.ids, None, pa.int64() if whole == "bigint" else pa.int32()
            for lo in range(0, len(nodes), OUT_ROWS):
                far = dist[lo : lo + OUT_ROWS]
                cols = pa.array(np.full(len(far), source)), pa.array(nodes[lo : lo + OUT_ROWS].astype(np.int64)), pa.array(far, kind, mask=far == np.iinfo(np.int64).max)
                yield pa.RecordBatch.from_arrays(list(cols), names=["sid", "id", "dist"])

        return sent.mapInArrow(solve, f"sid long, id long, dist {whole}")

    return reduce(DataFrame.unionByName, [solved(s) for s in sources])


def dijkstra_rounds(arcs: DataFrame, source: int, parts: int = 8, **more) -> Result:
    """Set-oriented Dijkstra: each round settles all nodes at the lowest queued distance, whatever the type of the weights."""
    return run_delta(arcs, [source], 0.0, DYNAMIC, parts, split_edges=False, **more)


def one_worker(arcs: DataFrame, source: int, delta: float, mode: Mode = DYNAMIC, **more) -> Result:
    """The loop with a single worker: the denominator of a speed-up."""
    return run_delta(arcs, [source], delta, mode, parts=1, **more)


def density_fed(arcs: DataFrame, source: int, parts: int = 8, **more) -> Result:
    """Dynamic sharing with the width of the density rule (nodes by edges, times the largest weight)."""
    rule = density_delta(arcs).join(arcs.agg(F.max("w").alias("top"))).first()
    return run_delta(arcs, [source], float(rule["delta"] * rule["top"]), DYNAMIC, parts, **more)


def bounded_hops(arcs: DataFrame, source: int, hops: int) -> DataFrame:
    """(sid, id, hops, dist): least hops, and the least length of walks of at most so many hops; a recursive query."""
    arcs.createOrReplaceTempView("hop_arcs")
    walks = arcs.sparkSession.sql(
        "WITH RECURSIVE walk(id, hops, dist) AS (SELECT CAST(:s AS BIGINT), 0, CAST(0 AS BIGINT) UNION ALL SELECT a.dst, w.hops + 1, w.dist + a.w FROM walk w JOIN hop_arcs a ON a.src = w.id WHERE w.hops < :h) SELECT id, hops, dist FROM walk",
        args={"s": source, "h": hops},
    )
    return walks.groupBy("id").agg(F.min("hops").alias("hops"), F.min("dist").alias("dist")).select(F.lit(source).cast("long").alias("sid"), "id", "hops", "dist")


def bellman_ford(arcs: DataFrame, source: int, frontier_only: bool = False, parts: int = 8) -> tuple[DataFrame, list[dict]]:
    """Relax all arcs in each round (or those that leave nodes changed in the last one) until nothing changes."""
    spark = arcs.sparkSession
    ensure_checkpoints(spark)
    check_arcs(arcs, [source])
    log = []
    with loop_settings(spark, parts):
        placed = place(arcs.select("src", "dst", "w"), parts, "src")
        state = place(initial_state(placed, [source]).select("sid", "id", "dist", F.col("bucket").isNotNull().alias("changed")), parts, "sid", "id")
        while True:
            sent = state.where(F.col("dist").isNotNull() & (F.col("changed") if frontier_only else F.lit(True)))
            best = strictest(make_requests(sent, placed)).withColumnRenamed("dst", "id")
            better = F.col("cand").isNotNull() & (F.col("dist").isNull() | (F.col("cand") < F.col("dist")))
            state = kept(state.join(best, ["sid", "id"], "left").select("sid", "id", F.when(better, F.col("cand")).otherwise(F.col("dist")).alias("dist"), better.alias("changed"), F.coalesce("n", F.lit(0)).alias("n")))
            row = state.agg(F.count_if("changed").alias("changed"), F.sum("n").alias("requests")).first()
            log.append(row.asDict())
            state = state.drop("n")
            if not row["changed"]:
                return state.select("sid", "id", "dist"), log
