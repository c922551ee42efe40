"""Token counts: batch encoding in Arrow functions that return lengths only.

A text is cut at safe boundaries: before a run of white space that follows a
visible character. The byte-level pre-tokenizer never joins characters across
such a place, so the counts of the pieces add up to the count of the text.
Batches are cut by bytes, a long text is spread over its pieces, and each
worker encodes a piece once and keeps its length in a bounded cache.

Rows: null texts count as empty (0 bytes, 0 tokens); ids are passed through
as they are, null and repeated ones too; an empty table gives no rows.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import textkernel as K
from .common import ship

#: Piece lengths that a worker keeps; at this many it starts anew.
CACHE_ENTRIES = 1_500_000
#: White space beyond blank and 9..13, as UTF-8; rows that hold it are encoded whole.
RARE_SPACE = re.compile(rb"[\x1c-\x1f]|\xc2[\x85\xa0]|\xe1\x9a\x80|\xe1\xa0\x8e|\xe2\x80[\x80-\x8f\xa8\xa9\xaf]|\xe2\x81[\x9f\xa0]|\xe3\x80\x80")


class LengthCache:
    """Sorted piece hashes and their token counts."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.keys, self.lengths = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def encode(self, texts: list[str]) -> np.ndarray:
        out = np.empty(len(texts), np.int64)
        for at in range(0, len(texts), 5000):
            part = self.tokenizer.encode_batch_fast(texts[at : at + 5000], add_special_tokens=False)
            out[at : at + len(part)] = [len(x) for x in part]
        return out

    def lookup(self, keys: np.ndarray, raw: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Token counts of distinct pieces, given by their sorted hashes and byte spans."""
        at = np.searchsorted(self.keys, keys)
        known = np.zeros(len(keys), bool)
        inside = at < len(self.keys)
        known[inside] = self.keys[at[inside]] == keys[inside]
        out = np.zeros(len(keys), np.int64)
        out[known] = self.lengths[at[known]]
        new = np.flatnonzero(~known)
        if len(new):
            out[new] = self.encode([raw[s:e].decode("utf-8") for s, e in zip(starts[new].tolist(), ends[new].tolist(), strict=True)])
            if len(self.keys) + len(new) > CACHE_ENTRIES:
                self.keys, self.lengths = self.keys[:0], self.lengths[:0]
            both = np.concatenate([self.keys, keys[new]])
            order = np.argsort(both, kind="stable")
            self.keys, self.lengths = both[order], np.concatenate([self.lengths, out[new]])[order]
        return out


def piece_spans(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte spans of white space plus the word after it, white space at a row's end, and each piece's row."""
    starts, ends, first = K.word_spans(b, off)
    row = K.row_of(first)
    begin = np.concatenate([[0], ends[:-1]]) if len(ends) else np.zeros(0, np.int64)
    begin = np.maximum(begin, off[row]) if len(ends) else begin
    last = off[:-1].copy()
    has = np.diff(first) > 0
    last[has] = ends[first[1:][has] - 1]
    tail = np.flatnonzero(last < off[1:])
    return np.concatenate([begin, last[tail]]), np.concatenate([ends, off[1:][tail]]), np.concatenate([row, tail])


def count_slice(col: pa.Array, cache: LengthCache) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and tokens of each text of one slice."""
    b, off = K.flat(col)
    tokens = np.zeros(len(off) - 1, np.int64)
    raw = b.tobytes()
    s, e, row = piece_spans(b, off)
    odd = np.unique(np.searchsorted(off, [m.start() for m in RARE_SPACE.finditer(raw)], side="right") - 1)
    if len(odd):
        tokens[odd] = cache.encode([raw[off[r] : off[r + 1]].decode("utf-8") for r in odd])
        keep = ~np.isin(row, odd)
        s, e, row = s[keep], e[keep], row[keep]
    if len(s):
        keys, at, back = np.unique(K.word_hashes(b, s, e), return_index=True, return_inverse=True)
        np.add.at(tokens, row, cache.lookup(keys, raw, s[at], e[at])[back])
    return np.diff(off), tokens


def count_tokens(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 1024) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every whole text. Only the two columns are read; extra columns don't clash."""
    ship(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _cache(tokenizer_path)
        for batch in batches:
            for part in K.slices(batch, text_col):
                size, tokens = count_slice(part.column(1), cache)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(size, pa.int64()), pa.array(tokens, pa.int64()), pa.array(tokens > limit)], names=[id_col, "n_bytes", "n_tokens", "over_limit"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")


_caches: dict[str, LengthCache] = {}


def _cache(path: str) -> LengthCache:
    """One cache for each worker process, kept between tasks."""
    if path not in _caches:
        _caches[path] = LengthCache(path)
    return _caches[path]
