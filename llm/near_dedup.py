"""Near-duplicate documents by ProbMinHash, banding and exact verification.

Elements are the five-word shingles of a whole text (a text of one to four
words is one shingle), weighted 1 + ln(occurrences). Each element sends
arrivals of a Poisson process at a rate of its weight, each to a register
drawn by hash; a register keeps the element that arrives first. An element
stops as soon as its next arrival is later than every register's first, which
ends most elements after one draw. Two texts agree in a register with the
probability Jaccard similarity of their weighted shingles. Bands of registers
give candidates; exact Jaccard similarity of the shingle sets verifies them.
As a text that repeats passages may have a low weighted similarity to its near
copies, a text with repeated shingles is also banded by the signature of the
same process with equal weights, whose similarity is the verified one. Where
no shingle repeats both signatures are the same.

Texts with the same word sequence are one entry from the start. Rows: texts
without words and null texts are grouped with each other only; a null id
gets its own row with a null class and takes no part; ids are identities, so
rows that repeat an id are one document; an empty table gives no rows; a very long text is a slice of its
own; ids have to be numbers of 64 bits; other columns are not read by near_duplicates and kept by
keep_representatives, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .cluster import cluster
from .common import Scratch, free_names, ship

SHINGLE, THRESHOLD = 5, 0.8
#: 24 bands of 5 registers find a pair of similarity 0.8 of its shingle sets with probability 0.9999.
BANDS, ROWS = 24, 5


def shingles(words: np.ndarray, first: np.ndarray, n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, hash and count of the distinct shingles of each row, ordered by row and hash."""
    grams = K.gram_hashes(words, n, 5)
    row = K.row_of(first)
    ok = K.valid_starts(first, n)[: len(grams)]
    rows, values = row[: len(grams)][ok], grams[ok]
    size = np.diff(first)
    for short in range(1, n):
        at = np.flatnonzero(size == short)
        if len(at):
            rows = np.concatenate([rows, at])
            values = np.concatenate([values, K.gram_hashes(words, short, 50 + short)[first[at]]])
    order = np.lexsort((values, rows))
    rows, values = rows[order], values[order]
    new = np.ones(len(rows), bool)
    new[1:] = (rows[1:] != rows[:-1]) | (values[1:] != values[:-1])
    at = np.flatnonzero(new)
    return rows[at], values[at], np.diff(np.append(at, len(rows)))


def prob_minhash(rows: np.ndarray, items: np.ndarray, weights: np.ndarray, n_rows: int, registers: int) -> np.ndarray:
    """Signature (n_rows x registers) of weighted items; rows without items keep zeros."""
    first = np.full(n_rows * registers, np.inf)
    sign = np.zeros(n_rows * registers, np.uint64)
    x, turn = np.zeros(len(items)), 0
    filled = np.full(n_rows, np.inf)
    while len(items):
        turn += 1
        h = K.mix(items + np.uint64(turn * 0x9E3779B97F4A7C15 % 2**64))
        x = x - np.log(((h >> np.uint64(12)).astype(np.float64) + 0.5) / 2.0**52) / weights
        alive = x < filled[rows]
        rows, items, weights, x = rows[alive], items[alive], weights[alive], x[alive]
        h = h[alive]
        slot = rows * registers + (K.mix(h) % np.uint64(registers)).astype(np.int64)
        np.minimum.at(first, slot, x)
        won = first[slot] == x
        sign[slot[won]] = items[won]
        filled = first.reshape(n_rows, registers).max(axis=1)
    return sign.reshape(n_rows, registers)


def band_keys(sign: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One 64-bit key for each band of a signature matrix."""
    parts = sign[:, : bands * rows].reshape(len(sign), bands, rows)
    r = K.stream(rows, 71)
    out = np.zeros((len(sign), bands), np.uint64)
    for j in range(rows):
        out += parts[:, :, j] * r[j]
    return K.mix(out + K.stream(bands, 72)[None, :]).view(np.int64)


def document_bands(rows: np.ndarray, items: np.ndarray, counts: np.ndarray, n_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Row and key of every text's bands, ordered by row: BANDS for a text, up to twice as many if a shingle of it repeats."""
    weighted = band_keys(prob_minhash(rows, items, 1.0 + np.log(counts), n_rows, BANDS * ROWS), BANDS, ROWS)
    has = np.flatnonzero(np.bincount(rows, minlength=n_rows))
    repeats = np.zeros(n_rows, bool)
    repeats[rows[counts > 1]] = True
    again = np.flatnonzero(repeats)
    of = repeats[rows]
    local = np.searchsorted(again, rows[of])
    equal = band_keys(prob_minhash(local, items[of], np.ones(len(local)), len(again), BANDS * ROWS), BANDS, ROWS)
    new = equal != weighted[again]
    row = np.concatenate([np.repeat(has, BANDS), np.repeat(again, new.sum(axis=1))])
    keys = np.concatenate([weighted[has].ravel(), equal[new]])
    order = np.argsort(row, kind="stable")
    return row[order], keys[order]


def sequence_hashes(words: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of each row's whole word sequence."""
    size = np.diff(first)
    place = np.arange(len(words)) - np.repeat(first[:-1], size)
    out = []
    for seed in (0x2545F4914F6CDD1D, 0x5851F42D4C957F2D):
        part = K.mix(words + K.mix(place.astype(np.uint64) * np.uint64(seed)))
        total = np.concatenate([[np.uint64(0)], np.cumsum(part, dtype=np.uint64)])
        out.append(K.mix(total[first[1:]] - total[first[:-1]] + size.astype(np.uint64)).view(np.int64))
    return out[0], out[1]


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, h1, h2, bands) of each row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                b, off = K.flat(part.column(1))
                s, e, first = K.word_spans(b, off)
                words = K.word_hashes(b, s, e)
                h1, h2 = sequence_hashes(words, first)
                rows, items, counts = shingles(words, first)
                row, keys = document_bands(rows, items, counts, part.num_rows)
                offsets = np.searchsorted(row, np.arange(part.num_rows + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(h1), pa.array(h2), pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys))], names=["doc_id", "h1", "h2", "bands"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, h1 long, h2 long, bands array<long>")


def shingle_sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, grams) of the documents named by ids; one row for an id."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                b, off = K.flat(part.column(1))
                s, e, first = K.word_spans(b, off)
                rows, items, _ = shingles(K.word_hashes(b, s, e), first)
                ends = np.searchsorted(rows, np.arange(part.num_rows + 1))
                grams = [items[a:z].tobytes() for a, z in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(grams, pa.binary())], names=["id", "grams"])

    wanted = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(ids, "id")
    return wanted.mapInArrow(run, "id long, grams binary")


def near_duplicates(docs: DataFrame, scratch: Scratch, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, class_id, exact_id) for every document; a class is named by its smallest id."""
    signed = scratch.store(signatures(docs), "signed")
    entries = scratch.store(signed.where("doc_id is not null").groupBy("h1", "h2").agg(F.min("doc_id").alias("id"), F.any_value("bands").alias("bands")), "entries")
    bands = entries.select(F.explode("bands").alias("key"), "id")
    found = cluster(bands, lambda ids: shingle_sets(docs, ids), scratch, threshold)
    classes = entries.select("h1", "h2", "id").join(found, "id", "left").select("h1", "h2", F.col("id").alias("exact_id"), F.coalesce("component", "id").alias("class_id"))
    classes = scratch.store(classes, "classes")
    return signed.select("doc_id", "h1", "h2").join(classes, ["h1", "h2"], "left").select("doc_id", F.when(F.col("doc_id").isNotNull(), F.col("class_id")).alias("class_id"), F.when(F.col("doc_id").isNotNull(), F.col("exact_id")).alias("exact_id"))


def keep_representatives(docs: DataFrame, scratch: Scratch, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, with all columns, without those whose class has a smaller id; rows with a null id stay."""
    (gone,) = free_names(docs, "gone_id")
    losers = near_duplicates(docs, scratch, threshold).where("doc_id <> class_id").select(F.col("doc_id").alias(gone)).distinct()
    losers = scratch.store(losers, "losers")
    scratch.drop("sets", "members", "scored", "signed", "entries")
    return docs.join(losers, F.col("doc_id") == F.col(gone), "left_anti")
