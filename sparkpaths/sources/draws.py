"""Draws of generated graphs in numpy: the hashes of plans.layout.portable_hash for whole arrays, and edges of many graphs from one draw.

Every graph of an experiment draws for the same slots with the same seeds. A slot is hashed once, and each graph takes its
nodes from those hashes; a skewed graph of fewer levels takes the leading draws of a larger one.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from math import floor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of edges in arrays: the number of the graph, how many edges, and their ends and weights.
PACK = "lane int, n int, a binary, b binary, w binary"

_SINES = [floor(abs(float(np.sin(i + 1))) * 2**32) for i in range(64)]
_TURNS = [(7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


def _first_word(words: list, n: int) -> np.ndarray:
    """The first 32 bits of the MD5 digests of n messages of one block: 16 words, each an array or a number for all. The last three steps don't touch them."""
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(61):
        turn = i // 16
        if turn == 0:
            np.bitwise_xor(c, d, out=f), np.bitwise_and(f, b, out=f), np.bitwise_xor(f, d, out=f)
        elif turn == 1:
            np.bitwise_xor(b, c, out=f), np.bitwise_and(f, d, out=f), np.bitwise_xor(f, c, out=f)
        elif turn == 2:
            np.bitwise_xor(b, c, out=f), np.bitwise_xor(f, d, out=f)
        else:
            np.bitwise_not(d, out=f), np.bitwise_or(f, b, out=f), np.bitwise_xor(f, c, out=f)
        word = words[(i, 5 * i + 1, 3 * i + 5, 7 * i)[turn] % 16]
        np.add(f, a, out=f)
        if isinstance(word, np.ndarray):
            np.add(f, word, out=f)
            word = 0
        np.add(f, np.uint32((_SINES[i] + word) % 2**32), out=f)
        left = np.uint32(_TURNS[turn][i % 4])
        np.left_shift(f, left, out=t), np.right_shift(f, np.uint32(32) - left, out=f), np.bitwise_or(f, t, out=f)
        np.add(f, b, out=a)
        a, b, c, d = d, a, b, c
    return (b + np.uint32(_START[0])).byteswap()


def hashes(seed: int, ids: np.ndarray, ends: Sequence[str] = ("",)) -> list[np.ndarray]:
    """portable_hash of (seed, id[, end]) for ids from 0 on, an array (uint32) for each end."""
    head = f"{seed}|".encode()
    ends = [f"|{e}".encode() if e else b"" for e in ends]
    out = [np.empty(len(ids), np.uint32) for _ in ends]
    digits = np.ones(len(ids), np.int64)
    for p in range(1, 19):
        digits += ids >= 10**p
    for size in np.unique(digits).tolist():
        every = digits == size
        at = slice(None) if every.all() else np.flatnonzero(every)
        rest, base = ids[at].astype(np.int64), [0] * 16
        for p in range(len(head) + size - 1, len(head) - 1, -1):
            rest, digit = np.divmod(rest, 10)
            base[p // 4] = base[p // 4] + ((digit + 48).astype(np.uint32) << np.uint32(8 * (p % 4)))
        for store, end in zip(out, ends, strict=True):
            words, length = list(base), len(head) + size + len(end)
            if length > 55:
                raise ValueError("a key exceeds one block")
            fixed = [(p, c) for p, c in enumerate(head)] + [(len(head) + size + p, c) for p, c in enumerate(end + b"\x80")]
            for p, c in fixed:
                add = c << 8 * (p % 4)
                words[p // 4] = words[p // 4] + (np.uint32(add) if isinstance(words[p // 4], np.ndarray) else add)
            words[14] = words[14] + 8 * length
            store[at] = _first_word(words, len(rest))
    return out


def weights(drawn: np.ndarray, law: str, top: int, alpha: float = 1.287, w_min: float = 0.005) -> np.ndarray:
    """Whole weights from 1 to top of drawn hashes, by the laws of synthetic.weight_uniform and weight_power."""
    u = (drawn.astype(np.float64) + 1) / (2.0**32 + 1)
    if law != "uniform":
        e = 1 - alpha
        u = np.power(w_min**e + u * (1 - w_min**e), 1 / e)
        if law == "mirror":
            u = np.maximum(1 - u, 1e-9)
    return np.ceil(u * top).astype(np.int64)


def narrow(x: np.ndarray) -> np.ndarray:
    """The same numbers in four bytes each, where they fit."""
    return x.astype(np.uint32) if not len(x) or (x.min() >= 0 and x.max() < 2**32) else x.astype(np.int64)


def packed(edges: DataFrame, lane: int) -> DataFrame:
    """PACK rows of edges (src, dst, w)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                cols = [narrow(batch.column(i).to_numpy()).tobytes() for i in range(3)]
                yield pa.RecordBatch.from_pylist([dict(zip(("lane", "n", "a", "b", "w"), (lane, batch.num_rows, *cols), strict=True))], pa.schema([("lane", pa.int32()), ("n", pa.int32()), ("a", pa.binary()), ("b", pa.binary()), ("w", pa.binary())]))

    return edges.select(*[F.col(c).cast("long").alias(c) for c in ("src", "dst", "w")]).mapInArrow(run, PACK)


def drawn(rows: DataFrame, graphs: dict[int, tuple[str, int, str | None]], top: int, seed: int = 1, weight_seed: int = 7, shares: tuple[float, float, float] = (0.45, 0.22, 0.22)) -> DataFrame:
    """PACK rows of graphs that draw an edge for each of the rows, which are numbered from 0 in any order.

    graphs: (kind, size, law) of each lane: "random" with the number of nodes, or "skewed" with the number of levels; without a law all weights are 1.
    """
    key = rows.columns[0]
    numbered = rows.select(F.monotonically_increasing_id().alias("at"), key)
    counts = dict(numbered.groupBy(F.shiftright("at", 33).alias("part")).count().collect())
    before, total = {}, 0
    for part in sorted(counts):
        before[part], total = total, total + counts[part]
    levels = max([size for kind, size, _ in graphs.values() if kind == "skewed"], default=0)
    hashed = max(levels, 2)
    (one, two, three), laws = shares, {law for _, _, law in graphs.values() if law}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(0).to_numpy()
            if not len(at):
                continue
            slot = np.array([before[p] for p in np.unique(at >> 33).tolist()])[np.unique(at >> 33, return_inverse=True)[1]] + (at & (2**33 - 1))
            draws = hashes(seed, slot, [str(k) for k in range(hashed)])
            src, dst = np.zeros(len(slot), np.uint32), np.zeros(len(slot), np.uint32)
            for h in draws[:levels]:
                u = h / 2.0**32
                src = src * np.uint32(2) + (u >= one + two)
                dst = dst * np.uint32(2) + (((u >= one) & (u < one + two)) | (u >= one + two + three))
            drawn_w = hashes(weight_seed, slot)[0] if laws else None
            w = {law: weights(drawn_w, law, top).astype(np.uint32).tobytes() for law in laws} | {None: np.ones(len(slot), np.uint32).tobytes()}
            ends = {}
            for lane, (kind, size, law) in graphs.items():
                if (kind, size) not in ends:
                    a, b = (src >> np.uint32(levels - size), dst >> np.uint32(levels - size)) if kind == "skewed" else (draws[0] % np.uint32(size), draws[1] % np.uint32(size))
                    ends[kind, size] = a.astype(np.uint32).tobytes(), b.astype(np.uint32).tobytes()
                a, b = ends[kind, size]
                yield pa.RecordBatch.from_arrays([pa.array([lane], pa.int32()), pa.array([len(slot)], pa.int32()), *(pa.array([x], pa.binary()) for x in (a, b, w[law]))], names=["lane", "n", "a", "b", "w"])

    return numbered.mapInArrow(run, PACK)
