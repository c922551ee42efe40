"""Vectorised text kernels shared by the operators of this subpackage.

Everything works on Arrow string columns as flat byte buffers, so that no
Python object is made for a word.  Words are maximal runs of characters other
than blank, tab, line feed, vertical tab, form feed and carriage return
(``[^\\x20\\x09-\\x0D]+``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
#: Text bytes that a kernel handles at once; bounds its scratch memory to about 40 times this.
SLICE_BYTES = 2_000_000


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift-multiply rounds)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def stream(n: int, seed: int) -> np.ndarray:
    """The first n odd numbers of the pseudo-random stream named by seed."""
    i = np.arange(1, n + 1, dtype=U) + U(seed * 0x9E3779B97F4A7C15 % 2**64)
    return mix(i * U(0x9E3779B97F4A7C15)) | U(1)


#: Base of the rolling hash and its inverse modulo 2^64, and the bytes that are hashed in one block.
BASE, BLOCK = 0x9E3779B97F4A7C15, 1 << 18
_powers: list[np.ndarray] = []


def powers() -> list[np.ndarray]:
    """The powers of BASE and those of its inverse, for one block."""
    if not _powers:
        for x in (BASE, pow(BASE, -1, 2**64)):
            p = np.full(BLOCK, U(x))
            p[0] = 1
            _powers.append(np.multiply.accumulate(p))
    return _powers


def is_space(b: np.ndarray) -> np.ndarray:
    return (b == 32) | ((b >= 9) & (b <= 13))


def flat(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets (from 0) of a string column; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
    col = pc.fill_null(col, "")
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    off = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset : col.offset + len(col) + 1]
    data = col.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def word_spans(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte starts and ends of all words, and for each row the index of its first word (one more entry than rows)."""
    inside = np.zeros(len(b) + 2, dtype=bool)
    inside[1:-1] = ~is_space(b)
    turn = inside[1:] != inside[:-1]
    # a row border inside a run of word bytes ends one word and starts another
    edges = off[1:-1][(off[1:-1] > 0) & (off[1:-1] < len(b))]
    edges = np.unique(edges)
    edges = edges[inside[edges] & inside[edges + 1]] if len(edges) else edges
    starts = np.flatnonzero(turn[:-1] & inside[1:-1]) if len(b) else np.zeros(0, np.int64)
    ends = np.flatnonzero(turn[1:] & inside[1:-1]) + 1 if len(b) else np.zeros(0, np.int64)
    if len(edges):
        starts, ends = np.sort(np.concatenate([starts, edges])), np.sort(np.concatenate([ends, edges]))
    return starts, ends, np.searchsorted(starts, off)


def word_hashes(b: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """One 64-bit hash for each word: its polynomial modulo 2^64, read off running sums of the bytes, then a finaliser.

    Words are in ascending order and don't overlap; one longer than a block is folded block by block.
    """
    up, down = powers()
    out = np.empty(len(starts), U)
    total = np.zeros(BLOCK + 1, U)
    at = 0
    while at < len(starts):
        lo = int(starts[at])
        z = int(np.searchsorted(ends, lo + BLOCK, side="right"))
        if z <= at:
            h = U(0)
            for k in range(lo, int(ends[at]), BLOCK):
                piece = b[k : min(k + BLOCK, int(ends[at]))].astype(U) + U(1)
                h = mix(np.array([h + (piece * up[: len(piece)]).sum(dtype=U)]))[0]
            out[at] = h
            at += 1
            continue
        hi = int(ends[z - 1])
        np.cumsum((b[lo:hi].astype(U) + U(1)) * up[: hi - lo], out=total[1 : hi - lo + 1])
        s, e = starts[at:z] - lo, ends[at:z] - lo
        out[at:z] = (total[e] - total[s]) * down[np.minimum(s, BLOCK - 1)]
        at = z
    return mix(out + U(0x1F83D9ABFB41BD6B) * (ends - starts).astype(U))


def gram_hashes(words: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Hashes of all runs of n words of the flat word list (rows are not told apart here); made block by block, inside the cache."""
    if len(words) < n:
        return np.zeros(0, U)
    r, out = stream(n, seed), np.empty(len(words) - n + 1, U)
    for lo in range(0, len(out), 1 << 15):
        part = out[lo : lo + (1 << 15)]
        np.multiply(words[lo : lo + len(part)], r[0], out=part)
        for j in range(1, n):
            part += words[lo + j : lo + j + len(part)] * r[j]
        part[:] = mix(part)
    return out


def valid_starts(first: np.ndarray, n: int) -> np.ndarray:
    """Mask over the flat word list: a run of n words starts here and ends in the same row."""
    total = int(first[-1])
    mask = np.zeros(total + 1, np.int32)
    lo, hi = first[:-1], np.maximum(first[:-1], first[1:] - n + 1)
    np.add.at(mask, lo, 1)
    np.add.at(mask, hi, -1)
    return np.cumsum(mask[:-1]) > 0


def distinct(x: np.ndarray) -> np.ndarray:
    """The distinct numbers, ascending."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


def distinct_rows(row: np.ndarray, keys: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, with the row of each; a key belongs to one row."""
    order = np.argsort(keys)
    keys, row = keys[order], row[order]
    new = np.concatenate([[True], keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, bool)
    return keys[new], row[new]


def row_of(first: np.ndarray) -> np.ndarray:
    """The row of each item of a flat list."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def slices(batch: pa.RecordBatch, text: str = "text", limit: int = SLICE_BYTES, rows: int = 4000) -> Iterator[pa.RecordBatch]:
    """The batch in pieces of about limit text bytes and at most so many rows; a longer row stands alone."""
    col = batch.column(batch.schema.get_field_index(text))
    size = np.concatenate([[0], np.cumsum(pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False).astype(np.int64))])
    at, n = 0, batch.num_rows
    while at < n:
        end = max(at + 1, min(at + rows, int(np.searchsorted(size, size[at] + limit, side="right")) - 1))
        yield batch.slice(at, end - at)
        at = end
