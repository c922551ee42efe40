"""Repeated word passages by De Bruijn compaction.

Nodes are runs of 12 words, edges are windows of 13: an edge is named by the
128 bits of its two nodes. Only edges that can be shared reach the graph: each window owns an anchor, its
smallest 5-word hash, and equal windows own equal anchors, so a window whose
anchor occurs in one text only is unique. Texts with the same word sequence
are one entry from the start.

An edge's source is its first coordinate (smallest document, smallest place).
Repeated edges are compacted: a node with one repeated edge in and one out
continues a path, joined on the node and checked on coordinates (same source,
next place). Occurrences in later documents are laid on the paths; runs whose
distance to their source coordinates stays constant are the verified spans,
and every word of a span goes.

Rows: null texts have no words; a null id is returned with nothing removed and
is no source; rows that repeat an id are each judged by their own text, and none of them removes words of
the others; empty tables give no rows; texts below 13 words keep all words; a very long text is a slice of
its own; ids have to be numbers of 64 bits; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import textkernel as K
from .common import Scratch, ship
from .near_dedup import sequence_hashes

WINDOW, ANCHOR = 13, 5


def window_anchors(words: np.ndarray) -> np.ndarray:
    """The anchor of each window of the flat word list: the smallest hash of its 5-word runs."""
    low, width, want = K.gram_hashes(words, ANCHOR, 91), 1, WINDOW - ANCHOR + 1
    while width < want:
        step = min(width, want - width)
        low = np.minimum(low[:-step], low[step:]) if len(low) > step else low[:0]
        width += step
    return low.view(np.int64)


def _words(part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    b, off = K.flat(part.column(1))
    s, e, first = K.word_spans(b, off)
    return b, s, e, first, K.word_hashes(b, s, e)


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("key"))


def anchors_of(docs: DataFrame) -> DataFrame:
    """(doc_id, key, h1, h2, anchors) of each row; key, a hash of the text, tells rows of one id apart."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                _, _, _, first, words = _words(part)
                h1, h2 = sequence_hashes(words, first)
                anchors = window_anchors(words)
                ok = K.valid_starts(first, WINDOW)[: len(anchors)]
                row, anchors = K.row_of(first)[: len(anchors)][ok], anchors[ok]
                new = np.ones(len(row), bool)
                new[1:] = (row[1:] != row[:-1]) | (anchors[1:] != anchors[:-1])
                offsets = np.searchsorted(row[new], np.arange(part.num_rows + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(h1), pa.array(h2), pa.ListArray.from_arrays(pa.array(offsets), pa.array(anchors[new]))], names=["doc_id", "key", "h1", "h2", "anchors"])

    return keyed(docs).where("doc_id is not null").mapInArrow(run, "doc_id long, key long, h1 long, h2 long, anchors array<long>")


def shared_edges(docs: DataFrame, candidates: DataFrame) -> DataFrame:
    """(src, dst, doc, key, pos) of the windows whose anchor is among the candidates (doc_id, key, anchors) of their row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                _, _, _, first, words = _words(part)
                anchors = window_anchors(words)
                ok = K.valid_starts(first, WINDOW)[: len(anchors)]
                row = K.row_of(first)[: len(anchors)]
                wanted = part.column(2)
                flat, off = wanted.values.to_numpy(zero_copy_only=False), wanted.offsets.to_numpy()
                for r in range(part.num_rows):
                    a, z = first[r], min(first[r + 1], len(anchors))
                    if z > a:
                        ok[a:z] &= np.isin(anchors[a:z], flat[off[r] : off[r + 1]])
                nodes = K.gram_hashes(words, WINDOW - 1, 92).view(np.int64)
                at = np.flatnonzero(ok)
                doc, key = (part.column(i).to_numpy(zero_copy_only=False)[row[at]] for i in (0, 3))
                yield pa.RecordBatch.from_arrays([pa.array(nodes[at]), pa.array(nodes[at + 1]), pa.array(doc), pa.array(key), pa.array((at - first[row[at]]).astype(np.int32))], names=["src", "dst", "doc", "key", "pos"])

    joined = keyed(docs).dropDuplicates(["doc_id", "key"]) if _repeats(docs) else keyed(docs)
    return joined.join(candidates, ["doc_id", "key"]).select("doc_id", "text", "anchors", "key").mapInArrow(run, "src long, dst long, doc long, key long, pos int")


def _repeats(docs: DataFrame) -> bool:
    """Whether an id repeats; a count of ids only."""
    return not docs.groupBy("doc_id").count().where("count > 1").isEmpty()


def compact(repeated: DataFrame) -> DataFrame:
    """Repeated edges (src, dst, source, place) with the path they are on: path is the place of its first edge in the source."""
    ends = repeated.select(F.col("src").alias("node"), F.lit(1).alias("out"), F.lit(0).alias("in")).unionByName(repeated.select(F.col("dst").alias("node"), F.lit(0).alias("out"), F.lit(1).alias("in")))
    inner = ends.groupBy("node").agg(F.sum("out").alias("outs"), F.sum("in").alias("ins")).where("outs = 1 and ins = 1").select("node")
    through = repeated.join(inner, repeated.src == inner.node, "left").withColumn("inner", F.col("node").isNotNull())
    order = Window.partitionBy("source").orderBy("place")
    starts = ~F.col("inner") | F.coalesce(F.lag("place").over(order) != F.col("place") - 1, F.lit(True)) | F.coalesce(F.lag("dst").over(order) != F.col("src"), F.lit(True))
    return through.withColumn("head", F.when(starts, F.col("place"))).withColumn("path", F.last("head", ignorenulls=True).over(order)).select("src", "dst", "source", "place", "path")


def repeated_spans(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """Spans (doc_id, key, start, n_windows, source, source_start, path) of windows that an earlier document has, and exact copies (doc_id, key)."""
    entries = scratch.store(anchors_of(docs), "entries")
    first = scratch.store(entries.groupBy("h1", "h2").agg(F.min("doc_id").alias("doc_id"), F.max("doc_id").alias("last")), "first")
    copies = entries.select("doc_id", "key", "h1", "h2").join(first.where("doc_id < last").select("h1", "h2", F.col("doc_id").alias("own")), ["h1", "h2"]).where("doc_id > own").select("doc_id", "key").distinct()
    copies = scratch.store(copies, "copies")
    flat = entries.select(F.explode("anchors").alias("anchor"), "doc_id", "key", "h1")
    spread = scratch.store(flat.groupBy("anchor").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi")).where("lo < hi").select("anchor"), "anchors")
    mine = flat.join(spread, "anchor").groupBy("doc_id", "key").agg(F.collect_set("anchor").alias("anchors"))
    candidates = scratch.store(mine.join(copies, ["doc_id", "key"], "left_anti"), "candidates")
    scratch.drop("entries", "anchors", "first")
    edges = scratch.store(shared_edges(docs, candidates), "edges")
    scratch.drop("candidates")
    repeated = edges.groupBy("src", "dst").agg(F.min(F.struct("doc", "pos")).alias("at"), F.max("doc").alias("last")).where("at.doc < last").select("src", "dst", F.col("at.doc").alias("source"), F.col("at.pos").alias("place"))
    paths = scratch.store(compact(scratch.store(repeated, "repeated")), "paths")
    scratch.drop("repeated")
    laid = edges.join(paths, ["src", "dst"]).where("doc > source").select("doc", "key", "pos", "source", "place", "path")
    order = Window.partitionBy("doc", "key").orderBy("pos")
    breaks = F.coalesce((F.lag("pos").over(order) != F.col("pos") - 1) | (F.lag("place").over(order) != F.col("place") - 1) | (F.lag("source").over(order) != F.col("source")) | (F.lag("path").over(order) != F.col("path")), F.lit(True))
    runs = laid.withColumn("run", F.sum(breaks.cast("int")).over(order))
    spans = runs.groupBy("doc", "key", "run").agg(F.min("pos").alias("start"), F.count("*").cast("int").alias("n_windows"), F.first("source").alias("source"), F.min("place").alias("source_start"), F.first("path").alias("path"))
    spans = scratch.store(spans.select(F.col("doc").alias("doc_id"), "key", "start", "n_windows", "source", "source_start", "path"), "spans")
    scratch.drop("edges", "paths")
    return spans, copies


def remove_repeats(docs: DataFrame, scratch: Scratch, with_text: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256, n_spans[, kept]) for every document."""
    ship(docs.sparkSession)
    spans, copies = repeated_spans(docs, scratch)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                b, off = K.flat(part.column(1))
                s, e, first = K.word_spans(b, off)
                turn, n = np.zeros(len(s) + 1, np.int32), np.diff(first)
                lists, whole = part.column(2), part.column(3).to_numpy(zero_copy_only=False)
                count = np.zeros(part.num_rows, np.int64)
                flat, lo = lists.values, lists.offsets.to_numpy()
                starts, sizes = (flat.field(k).to_numpy(zero_copy_only=False) for k in (0, 1))
                for r in range(part.num_rows):
                    a, z = lo[r], lo[r + 1]
                    count[r] = z - a
                    if whole[r] and n[r] >= WINDOW:
                        turn[first[r]] += 1
                        turn[first[r + 1]] -= 1
                        count[r] = 1
                    elif z > a:
                        np.add.at(turn, first[r] + starts[a:z], 1)
                        np.add.at(turn, first[r] + starts[a:z] + sizes[a:z] + WINDOW - 1, -1)
                keep = np.cumsum(turn[:-1]) == 0
                # kept words, each with a blank after it, as one buffer
                size = (e - s + 1)[keep]
                end = np.cumsum(size)
                where = np.repeat(s[keep] - (end - size), size) + np.arange(int(end[-1]) if len(end) else 0)
                out = np.append(b, np.uint8(32))[where]
                out[end - 1] = 32
                per = np.concatenate([[0], np.cumsum(keep)])[first]
                edge = np.concatenate([[0], end])[per]
                raw = out.tobytes()
                texts = [raw[a : max(a, z - 1)] for a, z in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)]
                cols = [part.column(0), pa.array(n), pa.array(n - np.diff(per)), pa.array([hashlib.sha256(x).hexdigest() for x in texts], pa.string()), pa.array(count)]
                if with_text:
                    cols.append(pa.array([x.decode("utf-8") for x in texts], pa.string()))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_words", "n_removed", "kept_sha256", "n_spans", "kept"][: len(cols)])

    cut = spans.groupBy("doc_id", "key").agg(F.collect_list(F.struct("start", "n_windows")).alias("cut"))
    whole = copies.select("doc_id", "key", F.lit(True).alias("whole"))
    plan = cut.join(whole, ["doc_id", "key"], "full")
    joined = keyed(docs).join(scratch.store(plan, "plan"), ["doc_id", "key"], "left")
    none = F.array().cast("array<struct<start:int,n_windows:int>>")
    ready = joined.select("doc_id", "text", F.coalesce("cut", none).alias("cut"), F.coalesce("whole", F.lit(False)).alias("whole"))
    return ready.mapInArrow(run, "doc_id long, n_words long, n_removed long, kept_sha256 string, n_spans long" + ", kept string" * with_text)
