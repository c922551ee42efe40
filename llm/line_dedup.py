"""Fuzzy line deduplication by MinHash, exact verification and distributed union-find.

Items are the distinct lines that hold a word. A line's set is its runs of
five characters (a shorter line is one run). One pass of one-permutation MinHash
(empty bins are filled from full ones by a fixed hash sequence) gives the
signature; 20 bands of 5 find lines of similarity 0.8 with probability 0.9996.
Band keys travel packed, many to a row. What shares a key in a small bucket becomes pairs at once; of larger buckets the
members become rows. Links are verified by exact Jaccard similarity, and of each component the
first line by (document, line number) stays, in the whole corpus.
Texts are not shuffled as a whole: the lines to compare, and the documents that lose lines, are picked
by a table of bits in a pass over the texts; every other document is hashed in the first pass.

Lines without a word always stay. Rows: null texts have one empty line; a null
id is returned unchanged; rows that repeat an id with other text are cut each by its own lines, and a line at the same
place of equal rows is one line; ids have to be numbers of 64 bits; a very long text is a slice of its own; other columns are not read;
empty tables give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .cluster import cluster
from .common import Scratch, ship, small_batches
from .near_dedup import band_keys

CHARS, THRESHOLD = 5, 0.8
BINS, BANDS, ROWS = 128, 20, 5
#: Lines of which runs are sorted at once, text bytes for each part of the band keys, and the lines of a bucket that meet pairwise.
LINES, PART_BYTES, SMALL = 4096, 30_000_000, 8
#: Band keys that a task holds before it drops repeats and hands on large buckets, and bits for each marked row.
HELD, BITS = 3_000_000, 8
#: Rows of the met lines: a pair, a line met twice, a member of a large bucket, a document.
PAIR, TWICE, MEMBER, DOCUMENT = range(4)
_VALUE = np.uint64(2**46 - 1)


def line_table(part: pa.RecordBatch) -> tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]:
    """Lines of a slice: texts, row, number in the row, and whether a line holds a word."""
    texts = pc.fill_null(part.column(1), "").cast(pa.large_string())
    lists = pc.split_pattern(texts, "\n")
    off = lists.offsets.to_numpy()
    row = K.row_of(off - off[0])
    number = np.arange(len(row)) - np.repeat(off[:-1] - off[0], np.diff(off))
    lines = lists.values.slice(off[0], off[-1] - off[0])
    b, at = K.flat(lines)
    ink = np.concatenate([[0], np.cumsum(~K.is_space(b))])
    return lines, row, number, ink[at[1:]] > ink[at[:-1]]


def line_ids(lines: pa.Array) -> np.ndarray:
    """64-bit content hash of each line (0 for empty ones)."""
    b, off = K.flat(lines)
    out = np.zeros(len(lines), np.int64)
    has = off[1:] > off[:-1]
    out[has] = K.word_hashes(b, off[:-1][has], off[1:][has]).view(np.int64)
    return out


def char_grams(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Line index and hash of every run of five characters."""
    utf32 = np.frombuffer("".join(lines.to_pylist()).encode("utf-32-le"), np.uint32).astype(np.uint64)
    size = pc.utf8_length(lines).to_numpy(zero_copy_only=False).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(size)])
    grams = K.gram_hashes(utf32 + np.uint64(1), CHARS, 61)
    ok = K.valid_starts(first, CHARS)[: len(grams)]
    row, values = K.row_of(first)[: len(grams)][ok], grams[ok]
    for short in range(1, CHARS):
        at = np.flatnonzero(size == short)
        if len(at):
            row = np.concatenate([row, at])
            values = np.concatenate([values, K.gram_hashes(utf32 + np.uint64(1), short, 610 + short)[first[at]]])
    return row, values


def profile(row: np.ndarray, grams: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct runs of n lines, ordered by line and bin: line, bin, and the run's value in the bin (46 bits of its hash)."""
    parts = []
    order = np.argsort(row, kind="stable") if len(row) and (row[1:] < row[:-1]).any() else None
    if order is not None:
        row, grams = row[order], grams[order]
    for lo in range(0, n, LINES):  # a block's lines and bins fit in 18 bits beside the value: one sort of plain numbers
        a, z = np.searchsorted(row, (lo, lo + LINES))
        slot = (row[a:z] - lo).astype(np.uint64) << np.uint64(6) | grams[a:z] >> np.uint64(58)
        key = K.distinct(slot << np.uint64(46) | grams[a:z] & _VALUE)
        parts.append(((key >> np.uint64(52)).astype(np.int64) + lo, (key >> np.uint64(46) & np.uint64(63)).astype(np.int64), key & _VALUE))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64))


def run_hashes(chars: np.ndarray) -> np.ndarray:
    """32-bit hashes of all runs of five characters, made block by block, inside the cache; only signatures are made of them."""
    r = (K.stream(CHARS, 63) >> np.uint64(31)).astype(np.uint32) | np.uint32(1)
    out = np.empty(max(0, len(chars) - CHARS + 1), np.uint32)
    for lo in range(0, len(out), 1 << 15):
        h = out[lo : lo + (1 << 15)]
        np.multiply(chars[lo : lo + len(h)], r[0], out=h)
        for j in range(1, CHARS):
            h += chars[lo + j : lo + j + len(h)] * r[j]
        h ^= h >> np.uint32(16)
        h *= np.uint32(0x85EBCA6B)
        h ^= h >> np.uint32(13)
        h *= np.uint32(0xC2B2AE35)
        h ^= h >> np.uint32(16)
    return out


def signatures(lines: pa.Array, ids: np.ndarray) -> np.ndarray:
    """MinHash signatures (n x BINS) of lines with their ids; an empty bin takes the value of a full bin, chosen by a fixed sequence for each bin."""
    none, n = np.uint32(2**32 - 1), len(lines)
    size = pc.utf8_length(lines).to_numpy(zero_copy_only=False).astype(np.int64)
    chars = np.frombuffer("".join(lines.to_pylist()).encode("utf-32-le"), np.uint32) + np.uint32(1)
    row = np.repeat(np.arange(n, dtype=np.int32), size)
    hashes = run_hashes(chars)
    slot = row[: len(hashes)].astype(np.int64) * BINS + (hashes >> np.uint32(25))
    slot[row[: len(hashes)] != row[CHARS - 1 :][: len(hashes)]] = n * BINS  # runs over the end of a line
    sign = np.full((n + 1) * BINS, none)
    np.minimum.at(sign, slot, np.minimum(hashes, none - np.uint32(1)))
    sign = sign[: n * BINS].reshape(n, BINS)
    short = np.flatnonzero(size < CHARS)
    sign[short] = (ids[short].view(np.uint64) >> np.uint64(33)).astype(np.uint32)[:, None]
    r, c = np.nonzero(sign == none)
    own, turn = sign.copy(), 0
    while len(r):
        turn += 1
        source = (K.mix(c.astype(np.uint64) * np.uint64(1000) + np.uint64(turn)) % np.uint64(BINS)).astype(np.int64)
        found = own[r, source]
        sign[r, c] = found
        open_ = found == none
        r, c = r[open_], c[open_]
    return sign


def parities(row: np.ndarray, value: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Sketches of n lines from profiles, flat, and where each begins: its number of distinct runs, then parities of hashed runs.

    The number of bits is the power of two from twice to four times that of runs, within 128 and 8,192.
    """
    count = np.bincount(row, minlength=n)
    width = 2 ** np.clip(np.ceil(np.log2(np.maximum(count, 1))).astype(np.int64) + 1, 7, 13)
    first = np.concatenate([[0], np.cumsum(width)])
    at = first[row] + (value & (width[row] - 1).astype(np.uint64)).astype(np.int64)
    bits = (np.bincount(at, minlength=first[-1]) & 1).astype(np.uint8)
    offsets = np.concatenate([[0], np.cumsum(width // 64 + 1)])
    out = np.zeros(offsets[-1], np.int64)
    heads = np.zeros(len(out), bool)
    heads[offsets[:-1]] = True
    out[heads], out[~heads] = count, np.packbits(bits).view(np.int64)
    return out, offsets


def keyed(docs: DataFrame) -> DataFrame:
    """Rows of one id are told apart by a hash of their text."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("key"))


def part_names(n: int) -> np.ndarray:
    """For each of n partitions a number that Spark's hash deals to it (balance alone hangs on that)."""
    k = np.arange(40 * n, dtype=np.uint32)

    def turned(x: np.ndarray, bits: int) -> np.ndarray:
        return x << np.uint32(bits) | x >> np.uint32(32 - bits)

    h = turned(np.uint32(42) ^ turned(k * np.uint32(0xCC9E2D51), 15) * np.uint32(0x1B873593), 13) * np.uint32(5) + np.uint32(0xE6546B64) ^ np.uint32(4)
    h = (h ^ h >> np.uint32(16)) * np.uint32(0x85EBCA6B)
    h = (h ^ h >> np.uint32(13)) * np.uint32(0xC2B2AE35)
    place = (h ^ h >> np.uint32(16)).view(np.int32) % n
    names = np.arange(n, dtype=np.int32)
    held, at = np.unique(place, return_index=True)
    if len(held) == n:
        names[held] = at
    return names


def scan_lines(docs: DataFrame, parts: int) -> DataFrame:
    """Two kinds of rows, packed so that a line costs bytes and no rows; part is one of part_names.

    total not null: a document (doc_id, key) with the number and the hash of its lines, and in one and two the numbers (int32) and ids (int64)
    of its lines that hold a word. total null: the band keys (uint32) of the part, with the ids of their lines. A slice names a line once,
    but twice by its first band if it holds it more than once. The top bit of a key tells the first band.
    """
    ship(docs.sparkSession)
    part_of = part_names(parts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "key", "part", "total", "digest", "one", "two"]
        for batch in batches:
            for part in K.slices(batch, limit=2_000_000):
                lines, row, number, inked = line_table(part)
                n = part.num_rows
                inked &= pc.is_valid(part.column(0)).to_numpy(zero_copy_only=False)[row]
                at = np.flatnonzero(inked)
                ids = line_ids(lines)[at]
                cuts = np.searchsorted(row[at], np.arange(n + 1)).tolist()
                number = number[at].astype(np.int32)
                pack = lambda x: pa.array([x[a:z].tobytes() for a, z in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())
                b, off = K.flat(part.column(1))
                raw, off = memoryview(b), off.tolist()
                digest = [hashlib.sha256(raw[a:z]).hexdigest() for a, z in zip(off[:-1], off[1:], strict=True)]
                total = np.bincount(row, minlength=n).astype(np.int64)
                spread = pa.array(part_of[np.arange(n) % parts])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), spread, pa.array(total), pa.array(digest), pack(number), pack(ids)], names=names)
                own, one, met = np.unique(ids, return_index=True, return_counts=True)
                if not len(own):
                    continue
                keys = band_keys(signatures(lines.take(pa.array(at[one])), own), BANDS, ROWS).view(np.uint64)
                again = np.flatnonzero(met > 1)
                first = np.uint64(2**31)
                short = keys & np.uint64(2**31 - 1)
                short[:, 0] |= first
                short = np.concatenate([short.ravel(), short[again, 0]]).astype(np.uint32)
                of = np.concatenate([np.repeat(own, BANDS), own[again]])
                place = np.concatenate([keys.ravel(), keys[again, 0]]) >> np.uint64(32)
                place = (place % np.uint64(parts)).astype(np.uint16 if parts < 2**16 else np.int64)
                order = np.argsort(place, kind="stable")
                ends = np.searchsorted(place[order], np.arange(parts + 1)).tolist()
                held = [p for p in range(parts) if ends[p] < ends[p + 1]]
                short, of = short[order], of[order]
                cut = lambda x: pa.array([x[ends[p] : ends[p + 1]].tobytes() for p in held], pa.binary())
                k, none = len(held), pa.nulls
                yield pa.RecordBatch.from_arrays([none(k, pa.int64()), none(k, pa.int64()), pa.array(part_of[held]), none(k, pa.int64()), none(k, pa.string()), cut(short), cut(of)], names=names)

    return keyed(docs).mapInArrow(run, "doc_id long, key long, part int, total long, digest string, one binary, two binary")


class Buckets:
    """The lines of band keys, as they come. Large buckets are handed on early, so what is held doesn't grow with them."""

    def __init__(self, small: int = SMALL, held: int = HELD):
        self.small, self.limit = small, held
        self.keys, self.ids, self.large = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
        self.new: list[tuple[np.ndarray, np.ndarray]] = []
        self.waiting = 0

    def add(self, keys: np.ndarray, ids: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        self.new.append((keys, ids))
        self.waiting += len(keys)
        if self.waiting >= self.limit:
            yield from self.settle()

    def settle(self) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """Takes up what came; (TWICE, ids, ids) and (MEMBER, keys, ids)."""
        keys, ids = (np.concatenate(x) for x in zip((self.keys, self.ids), *self.new, strict=True))
        self.new, self.waiting = [], 0
        order = np.argsort(keys, kind="stable")
        keys, ids = keys[order], ids[order]
        same = np.zeros(len(keys) + 1, bool)
        same[1:-1] = keys[1:] == keys[:-1]
        shared = np.flatnonzero(same[1:] | same[:-1])
        inner = np.lexsort((ids[shared], keys[shared]))
        ids[shared] = ids[shared[inner]]  # equal keys stand together, now with their ids ascending
        repeat = np.zeros(len(keys), bool)
        repeat[1:] = same[1:-1] & (ids[1:] == ids[:-1])
        met = np.unique(ids[repeat & (keys >> np.uint64(31) & np.uint64(1) == 1)])
        if len(met):
            yield TWICE, met, met
        keys, ids = keys[~repeat], ids[~repeat]
        begin = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
        count = np.diff(np.append(begin, len(keys)))
        big = (count > self.small) | np.isin(keys[begin], self.large)
        gone = np.repeat(big, count)
        if gone.any():
            self.large = np.union1d(self.large, keys[begin[big]])
            met = np.unique(ids[gone & (keys >> np.uint64(31) & np.uint64(1) == 1)])  # of these no repeat is seen later: they count as met twice
            yield TWICE, met, met
            yield MEMBER, keys[gone].view(np.int64), ids[gone]
        self.keys, self.ids = keys[~gone], ids[~gone]

    def pairs(self) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(PAIR, smaller ids, larger ids) of the small buckets, each pair once."""
        keys, ids = self.keys, self.ids
        left, right = [], []
        for step in range(1, self.small):
            at = np.flatnonzero(keys[step:] == keys[: len(keys) - step])
            if not len(at):
                break
            left.append(ids[at])
            right.append(ids[at + step])
        if left:
            both = np.unique(np.stack([np.concatenate(left), np.concatenate(right)], axis=1), axis=0)
            yield PAIR, both[:, 0], both[:, 1]


def met_lines(scanned: DataFrame, parts: int) -> DataFrame:
    """Rows by kind: PAIR (a, b) of lines in a small bucket; TWICE (a) of a line in several places; MEMBER (a, b), bucket and line; DOCUMENT (a, b) with doc_id and key."""
    ship(scanned.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, none = ["kind", "a", "b", "total", "digest", "numbers", "ids"], pa.nulls
        buckets = Buckets()

        def told(rows: Iterator[tuple[int, np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
            for kind, a, b in rows:
                k = len(a)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(k, kind, np.int32)), pa.array(a), pa.array(b), none(k, pa.int64()), none(k, pa.string()), none(k, pa.binary()), none(k, pa.binary())], names=names)

        for batch in batches:
            whole = pc.is_valid(batch.column(3))
            docs = batch.filter(whole)
            if docs.num_rows:
                yield pa.RecordBatch.from_arrays([pa.array(np.full(docs.num_rows, DOCUMENT, np.int32)), *(docs.column(i) for i in (0, 1, 3, 4, 5, 6))], names=names)
            rest = batch.filter(pc.invert(whole))
            if rest.num_rows:
                keys = [np.frombuffer(x.as_buffer(), np.uint32) for x in rest.column(5)]
                part = np.repeat(rest.column(2).to_numpy().astype(np.uint64), [len(x) for x in keys])
                keys = part << np.uint64(32) | np.concatenate(keys).astype(np.uint64)
                yield from told(buckets.add(keys, np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x in rest.column(6)])))
        yield from told(buckets.settle())
        yield from told(buckets.pairs())

    return scanned.repartition(parts, "part").mapInArrow(run, "kind int, a long, b long, total long, digest string, numbers binary, ids binary")


class Marks:
    """A table of bits, sent to all workers: says of a number whether it may be one of those marked."""

    def __init__(self, numbers: DataFrame, number: Column):
        ship(numbers.sparkSession)
        self.bits = bits = max(16, (BITS * numbers.count()).bit_length())
        top, size = 4, 1 << (bits - 4)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict[int, np.ndarray] = {}
            for batch in batches:
                x = batch.column(0).to_numpy().view(np.uint64)
                at = (x >> np.uint64(64 - bits)).astype(np.int64)
                for k in np.unique(at // size).tolist():
                    held.setdefault(k, np.zeros(size, bool))[at[at // size == k] % size] = True
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([np.packbits(x).tobytes() for x in held.values()], pa.binary())], names=["at", "bits"])

        table = np.zeros((1 << top, size // 8), np.uint8)
        spread = numbers.select(number.alias("x")).distinct().repartition(1 << top, F.shiftrightunsigned("x", 64 - top))
        for r in spread.mapInArrow(run, "at int, bits binary").collect():
            table[r["at"]] |= np.frombuffer(r["bits"], np.uint8)
        self.table = numbers.sparkSession.sparkContext.broadcast(table.ravel().tobytes())

    def has(self, x: np.ndarray) -> np.ndarray:
        at = (x.view(np.uint64) >> np.uint64(64 - self.bits)).astype(np.int64)
        return (np.frombuffer(self.table.value, np.uint8)[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)


def sketches_of(sets: DataFrame) -> DataFrame:
    """(id, sketch) of lines (id, grams), as cluster.may_link takes them."""
    ship(sets.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch, "grams", limit=1_000_000):
                row, _, value = profile(*char_grams(part.column(1).cast(pa.large_string())), part.num_rows)
                sketch, begins = parities(row, value, part.num_rows)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(begins.astype(np.int32)), pa.array(sketch))], names=["id", "sketch"])

    return sets.select("id", "grams").mapInArrow(run, "id long, sketch array<long>")


def runs_of(lines: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Line and 32-bit hash of every run of lines, and the number of runs of each line; short lines have none here."""
    size = pc.utf8_length(lines).to_numpy(zero_copy_only=False).astype(np.int64)
    hashes = run_hashes(np.frombuffer("".join(lines.to_pylist()).encode("utf-32-le"), np.uint32) + np.uint32(1))
    row = np.repeat(np.arange(len(size), dtype=np.int32), size)
    ok = row[: len(hashes)] == row[CHARS - 1 :][: len(hashes)]
    return row[: len(hashes)][ok], hashes[ok], np.maximum(size - CHARS + 1, 0)


def too_far(left: pa.Array, right: pa.Array, threshold: float) -> np.ndarray:
    """True only where two lines are less similar than the threshold, row by row.

    Of two tables of bits, set by the runs of each line, those that differ are at most the runs in which the lines differ,
    and a similarity of t allows (1 - t) / (1 + t) of both numbers of runs of those.
    """
    bits, n = 2048, len(left)
    x, y = (np.zeros(n * bits, bool) for _ in range(2))
    runs = []
    for table, lines in ((x, left), (y, right)):
        row, hashes, number = runs_of(lines)
        table[row.astype(np.int64) * bits + (hashes & np.uint32(bits - 1))] = True
        runs.append(number)
    apart = np.count_nonzero((x ^ y).reshape(n, bits), axis=1)
    return (np.minimum(*runs) > 0) & (apart > (runs[0] + runs[1]) * ((1 - threshold) / (1 + threshold)) + 1e-6)


def line_similarities(left: pa.Array, right: pa.Array, wanted: np.ndarray | None = None, threshold: float = THRESHOLD) -> np.ndarray:
    """Exact Jaccard similarity of two columns of lines, row by row; a slice holds a few MB of text or one row.

    Where wanted is false, rows that are surely below the threshold give NaN.

    Runs are told apart by their hashes, of which a batch of 500 rows leaves 54 bits.
    """
    size = (pc.binary_length(left).to_numpy(zero_copy_only=False) + pc.binary_length(right).to_numpy(zero_copy_only=False)).astype(np.int64)
    block = np.cumsum(size) // 1_000_000
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(block)) + 1, [len(size)]]) if len(size) else np.zeros(1, np.int64)
    out = np.full(len(size), np.nan)
    for a, z in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        x, y = left.slice(a, z - a), right.slice(a, z - a)
        near = np.arange(z - a) if wanted is None else np.flatnonzero(wanted[a:z] | ~too_far(x, y, threshold))
        if not len(near):
            continue
        # A number for each run: its row on top, its hash, and the side as last bit. One sort puts equal runs of a row side by side.
        n = len(near)
        top = max(1, (n - 1).bit_length())
        keys = []
        for side, lines in enumerate((x, y)):
            row, gram = char_grams(lines.take(pa.array(near)))
            keys.append(row.astype(np.uint64) << np.uint64(64 - top) | gram >> np.uint64(top + 1) << np.uint64(1) | np.uint64(side))
        runs = K.distinct(np.concatenate(keys))
        row = (runs >> np.uint64(64 - top)).astype(np.int64)
        shared = np.bincount(row[1:][runs[1:] ^ runs[:-1] == 1], minlength=n)
        out[a + near] = shared / np.maximum(np.bincount(row, minlength=n) - shared, 1)
    return out


def line_texts(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, grams) of the lines named by ids, each the line itself: its runs are made where it is compared."""
    ship(docs.sparkSession)
    marks = Marks(ids, F.col("id"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                lines, _, _, inked = line_table(part)
                own = line_ids(lines)
                at = np.flatnonzero(inked & marks.has(own))
                own, one = np.unique(own[at], return_index=True)
                yield pa.RecordBatch.from_arrays([pa.array(own), lines.take(pa.array(at[one])).cast(pa.string())], names=["id", "grams"])

    found = docs.where("doc_id is not null").select("doc_id", "text").mapInArrow(run, "id long, grams string")
    return found.join(ids, "id", "left_semi").dropDuplicates(["id"])


def unpacked(documents: DataFrame, marks: Marks) -> DataFrame:
    """(doc_id, key, line_no, id) of the lines in the documents' rows of met_lines whose ids may be marked."""
    ship(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            numbers = [np.frombuffer(x.as_buffer(), np.int32) for x in batch.column(2)]
            ids = [np.frombuffer(x.as_buffer(), np.int64) for x in batch.column(3)]
            at = np.repeat(np.arange(batch.num_rows), [len(x) for x in ids])
            if len(at):
                ids = np.concatenate(ids)
                ok = marks.has(ids)
                at = pa.array(at[ok])
                yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.array(np.concatenate(numbers)[ok]), pa.array(ids[ok])], names=["doc_id", "key", "line_no", "id"])

    return documents.where("a is not null").select(F.col("a").alias("doc_id"), F.col("b").alias("key"), "numbers", "ids").mapInArrow(run, "doc_id long, key long, line_no int, id long")


def marked(docs: DataFrame, marks: Marks) -> DataFrame:
    """The rows (doc_id, text, key) of keyed documents whose keys may be marked."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(marks.has(batch.column(2).to_numpy())))

    return docs.mapInArrow(run, docs.schema)


def dedup_lines(docs: DataFrame, scratch: Scratch, threshold: float = THRESHOLD, with_text: bool = False) -> DataFrame:
    """(doc_id, n_lines, n_removed, kept_sha256[, kept]) for every document."""
    ship(docs.sparkSession)
    n_bytes = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(12, -(-n_bytes // PART_BYTES))
    with small_batches(docs.sparkSession, 500):
        met = scratch.store(met_lines(scan_lines(docs, parts), parts), "lines")
    kind = lambda k: met.where(F.col("kind") == k)
    bands = kind(MEMBER).select(F.col("a").alias("key"), F.col("b").alias("id"))
    found = cluster(bands, lambda ids: line_texts(docs, ids), scratch, threshold, partial(line_similarities, threshold=threshold), sketches_of, direct=kind(PAIR).select("a", "b"))
    scratch.drop("sets", "more_sets", "scored", "sketches")
    # A line goes if its component, or the line itself, has an earlier place. Lines met once and linked to none become no rows.
    several = scratch.store(found.select("id").unionByName(kind(TWICE).select(F.col("a").alias("id"))).distinct(), "several")
    lines = unpacked(kind(DOCUMENT), Marks(several, F.col("id")))
    grouped = scratch.store(lines.join(found, "id", "left").select("doc_id", "key", "line_no", F.coalesce("component", "id").alias("component")), "grouped")
    heads = grouped.groupBy("component").agg(F.min(F.struct("doc_id", "line_no", "key")).alias("head"), F.count("*").alias("n")).where("n > 1").select("component", "head")
    place = F.struct("doc_id", "line_no", "key")
    later = (F.col("doc_id") != F.col("head.doc_id")) | (F.col("line_no") != F.col("head.line_no"))
    gone = grouped.join(heads, "component").where(later & (place != F.col("head"))).groupBy("doc_id", "key").agg(F.collect_set("line_no").alias("gone"))
    gone = scratch.store(gone, "gone")
    scratch.drop("several", "grouped")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch):
                texts, cut = part.column(1).to_pylist(), part.column(2).to_pylist()
                total, removed, digest, kept = [], [], [], []
                for text, out in zip(texts, cut, strict=True):
                    rows = (text or "").split("\n")
                    total.append(len(rows))
                    if out:
                        out = {x for x in out if x < len(rows)}
                        rows = [x for i, x in enumerate(rows) if i not in out]
                    removed.append(total[-1] - len(rows))
                    kept.append("\n".join(rows))
                    digest.append(hashlib.sha256(kept[-1].encode("utf-8")).hexdigest())
                cols = [part.column(0), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(digest, pa.string()), pa.array(kept, pa.string())]
                yield pa.RecordBatch.from_arrays(cols[: 4 + with_text], names=["doc_id", "n_lines", "n_removed", "kept_sha256", "kept"][: 4 + with_text])

    ready = "doc_id long, n_lines long, n_removed long, kept_sha256 string" + ", kept string" * with_text
    if with_text:
        return keyed(docs).join(gone, ["doc_id", "key"], "left").select("doc_id", "text", "gone").mapInArrow(run, ready)
    cut = marked(keyed(docs), Marks(gone, F.col("key"))).join(gone, ["doc_id", "key"]).select("doc_id", "text", "gone").mapInArrow(run, ready)
    whole = kind(DOCUMENT).select(F.col("a").alias("doc_id"), F.col("b").alias("key"), "total", "digest").join(gone.select("doc_id", "key"), ["doc_id", "key"], "left_anti")
    return cut.unionByName(whole.select("doc_id", F.col("total").alias("n_lines"), F.lit(0).cast("long").alias("n_removed"), F.col("digest").alias("kept_sha256")))
