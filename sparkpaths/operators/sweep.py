"""Many runs of the bucketed loop side by side: a task holds one graph and walks its widths.

Arcs of any kind have to fit in a task as they are (``phase_log``, ``LOCAL_ARCS``); larger ones go through ``engine.run_delta``, whose phases and
counters are the same. Undirected edges travel as arrays and cost 8 bytes an arc in the task (``edge_log``); no number of them is refused.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.layout import ensure_checkpoints
from ..sources import draws
from . import kernel, packed

#: Arcs that one task holds at most.
LOCAL_ARCS = 20_000_000

PHASES = "graph string, delta double, parts int, n long, arcs long, source long, " + ", ".join(f"{c} long" for c in kernel.RECORD) + ", owned array<long>, dealt array<long>"


def portable_owner(ids: np.ndarray, parts: int, seed: int = 0) -> np.ndarray:
    """The worker of each node by the hash of plans.layout.owner."""
    if not len(ids) or ids.min() < 0:
        return np.array([int(hashlib.md5(f"{seed}|{i}".encode()).hexdigest()[:8], 16) % parts for i in ids.tolist()], np.int64)
    return np.concatenate([draws.hashes(seed, ids[lo : lo + 10_000])[0] % parts for lo in range(0, len(ids), 10_000)]).astype(np.int64)


def busiest(g: kernel.Graph) -> int:
    """The node with most arcs, the lowest of equals: a source inside the large component."""
    return int(g.ids[np.argmax(np.diff(g.first))])


def phase_log(arcs: DataFrame, deltas: dict[str, Sequence[float]], parts: Sequence[int] = (10,), source: int | None = None, split: bool = True) -> DataFrame:
    """Phase records of every (graph, delta, parts) for arcs (graph, src, dst, w); delta 0 settles equal distances, one after another."""
    spark, whole = arcs.sparkSession, dict(arcs.dtypes)["w"] in ("bigint", "int")
    ensure_checkpoints(spark)
    arcs = arcs.checkpoint()  # made once, counted and walked
    if (most := arcs.groupBy("graph").count().agg(F.max("count")).first()[0] or 0) > LOCAL_ARCS:
        raise ValueError(f"{most} arcs exceed {LOCAL_ARCS} for one task; use engine.run_delta")

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        name = pdf["graph"].iloc[0]
        g = kernel.Graph.of(pdf["src"].to_numpy(np.int64), pdf["dst"].to_numpy(np.int64), pdf["w"].to_numpy(np.int64 if whole else float))
        start, out = busiest(g) if source is None else source, []
        for p in parts:
            owner = portable_owner(g.ids, p)
            for delta in deltas[name]:
                _, log = kernel.solve(g, start, float(delta), owner, p, split=split)
                k = len(kernel.RECORD)
                for row in log.astype(np.int64):
                    out.append((name, float(delta), p, len(g.ids), len(pdf), start, *row[:k].tolist(), row[k : k + p].tolist(), row[k + p :].tolist()))
        return pd.DataFrame(out, columns=[c.split()[0] for c in PHASES.split(", ")])

    lanes = spark.createDataFrame([(g,) for g in sorted(deltas)], "graph string")
    return arcs.join(F.broadcast(lanes), "graph", "left_semi").groupBy("graph").applyInPandas(solve, PHASES)


def lanes(spark: SparkSession, n: int) -> list[int]:
    """n numbers that a shuffle by number into n partitions puts into one each."""
    found: dict[int, int] = {}
    while len(found) < n:
        tried = spark.range(len(found) * 1000, (len(found) + 1) * 1000).select("id", F.pmod(F.hash("id"), F.lit(n)).alias("part"))
        found |= {r["part"]: r["id"] for r in tried.collect()}
    return [found[i] for i in range(n)]


def edge_log(packs: DataFrame, deltas: dict[str, Sequence[float]], parts: Sequence[int] = (10,), count: bool = True) -> DataFrame:
    """phase_log of simple graphs from their busiest nodes, and the sum of squared degrees; packs: rows of draws.PACK, whose lane is a graph's place in deltas.

    A graph goes to a task of its own and is solved once, before this returns. Without count nothing is known of workers, relaxations and moves of static sharing.
    """
    spark, names, columns = packs.sparkSession, list(deltas), [c.split()[0] for c in PHASES.split(", ")]
    ensure_checkpoints(spark)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        edges, lane = packed.Edges(), None
        for batch in batches:
            for row in range(batch.num_rows):
                lane, n = batch.column(0)[row].as_py(), batch.column(1)[row].as_py()
                raw = [batch.column(i)[row].as_buffer() for i in (2, 3, 4)]
                edges.add(*(np.frombuffer(x, np.uint32 if x.size == 4 * n else np.int64) for x in raw))
        batch = raw = None
        if lane is None:
            return
        g = packed.Packed.of(edges.chunks())
        if not len(g.ids):
            return
        degree = np.diff(g.first)
        start, squares, k = int(np.argmax(degree)), int(np.square(degree).sum()), len(kernel.RECORD)
        del degree
        for p in parts:
            owner = portable_owner(g.ids, p).astype(np.int16) if count else None
            for delta in deltas[names[lane]]:
                _, log = packed.solve(g, start, float(delta), owner, p, count)
                same = [names[lane], float(delta), p, len(g.ids), len(g.arcs), int(g.ids[start])]
                lists = [pa.array(x.tolist(), pa.list_(pa.int64())) for x in (log[:, k : k + p], log[:, k + p :])]
                cols = [pa.array([x] * len(log), t) for x, t in zip(same, (pa.string(), pa.float64(), pa.int32(), *[pa.int64()] * 3), strict=True)]
                cols += [pa.array(log[:, i]) for i in range(k)] + lists + [pa.array([squares] * len(log), pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, names=[*columns, "squares"])

    keys = lanes(spark, len(names))
    placed = packs.repartition(len(names), F.element_at(F.array(*[F.lit(k).cast("long") for k in keys]), F.col("lane") + 1))
    return placed.mapInArrow(run, PHASES + ", squares long").checkpoint()  # the summaries read it many times


def summaries(log: DataFrame) -> DataFrame:
    """One row for each (graph, delta, parts, mode): epochs, phases, requests, relaxations, moves, collisions, imbalance, the slowest worker's work."""
    keys = ["graph", "delta", "parts"]
    shared = [F.max("n").alias("n"), F.max("arcs").alias("arcs"), F.max("epoch").alias("epochs"), F.count_if(F.col("heavy") == 0).alias("light_phases"), F.sum("requests").alias("raw_requests"), F.sum(F.col("requests") - F.col("targets")).alias("collisions"), F.sum("again").alias("reinserted"), F.max("light_arcs").alias("light_arcs")]
    sides = {"static": ("requests", "relaxed", "moves", "owned"), "dynamic": ("targets", "best_relaxed", "best_moves", "dealt")}
    out = None
    for mode, (kept, relaxed, moves, work) in sides.items():
        own = log.select(*keys, "phase", F.posexplode(work).alias("worker", "work"))
        total = own.groupBy(*keys, "worker").agg(F.sum("work").alias("work")).groupBy(*keys).agg(F.max("work").alias("most"), F.min("work").alias("least"), F.sum("work").alias("whole"))
        slowest = own.groupBy(*keys, "phase").agg(F.max("work").alias("work")).groupBy(*keys).agg(F.sum("work").alias("critical"))
        part = log.groupBy(*keys).agg(*shared, F.sum(kept).alias("requests"), F.sum(relaxed).alias("relaxed"), F.sum(moves).alias("moves"))
        part = part.join(total, keys).join(slowest, keys).select("*", F.lit(mode).alias("mode"), ((F.col("most") - F.col("least")) / F.greatest("whole", F.lit(1))).alias("imbalance"))
        out = part if out is None else out.unionByName(part)
    return out
