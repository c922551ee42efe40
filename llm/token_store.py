"""Token-id output: ORC stripes with integer run-length encoding, row indexes and Bloom filters on document ids.

Texts are range-sorted by document id, encoded in Arrow batches and written as
one sorted ORC file for each range, so that files, stripes and row groups carry
narrow id statistics: a reader prunes by metadata, and stripes are read in
parallel. The integer run-length code is ORC's own (version 2).

Rows: null texts are empty documents (the end id alone); null ids come first;
rows with equal ids follow each other in the order of their ordinals; an empty table writes no
rows and reads back empty; a very long text is one slice of its own. Extra columns are not read.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import textkernel as K
from .common import Scratch, ship, small_batches

#: Distinct words and token ids that a worker keeps; at either it starts anew.
CACHE_WORDS, CACHE_IDS = 1_500_000, 12_000_000
#: ORC layout: bytes of a stripe, rows of an index entry.
STRIPE_BYTES, INDEX_ROWS = 64 << 20, 1000
#: Words that are encoded as one text.
TOGETHER = 50
#: Rows that Python gets at once: a batch lies in the executor and in its worker, as texts and as ids.
BATCH_ROWS = 500

#: Bytes of lower-case Latin-1 letters after 0xC3, as UTF-8.
_AFTER_C3 = np.zeros(256, bool)
_AFTER_C3[0x9F:0xB7] = _AFTER_C3[0xB8:0xC0] = True


class WordTable:
    """Entry numbers of 64-bit hashes, by open addressing in flat arrays."""

    def __init__(self, bits: int):
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.entry = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Entry of each key, -1 where there is none."""
        slot = (keys >> self.shift).astype(np.int64)
        out = self.entry[slot]
        open_ = np.flatnonzero((out >= 0) & (self.keys[slot] != keys))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & self.mask
            here = slot[open_]
            out[open_] = self.entry[here]
            open_ = open_[(out[open_] >= 0) & (self.keys[here] != keys[open_])]
        return out

    def add(self, keys: np.ndarray, first: int) -> None:
        """Distinct new keys as entries first, first + 1 and so on."""
        slot, entry, todo = (keys >> self.shift).astype(np.int64), np.arange(first, first + len(keys), dtype=np.int32), np.arange(len(keys))
        while len(todo):
            free = todo[self.entry[slot[todo]] < 0]
            self.entry[slot[free]] = entry[free]  # of those that want one slot, one gets it
            won = self.entry[slot[todo]] == entry[todo]
            self.keys[slot[todo[won]]] = keys[todo[won]]
            todo = todo[~won]
            slot[todo] = (slot[todo] + 1) & self.mask


class Growing:
    """An array that grows by doubling."""

    def __init__(self, kind: type):
        self.data, self.n = np.empty(1024, kind), 0

    def extend(self, values: np.ndarray) -> None:
        if self.n + len(values) > len(self.data):
            data = np.empty(max(2 * len(self.data), self.n + len(values)), self.data.dtype)
            data[: self.n] = self.data[: self.n]
            self.data = data
        self.data[self.n : self.n + len(values)] = values
        self.n += len(values)


class IdCache:
    """Token ids of distinct words, in one flat pool."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.tokenizer, self.direct = Tokenizer.from_file(path), Tokenizer.from_file(path)
        # Plain words are single pre-tokens already: the library's model reads them without the general pre-tokenizer.
        self.direct.normalizer = normalizers.Sequence([])
        self.direct.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.checked = False
        vocabulary = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends_word[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True
        self.clear(0)

    def clear(self, room: int) -> None:
        self.table = WordTable(max(22, (2 * room).bit_length()))
        self.pool, self.begin, self.length = Growing(np.int32), Growing(np.int64), Growing(np.int32)

    def encode_plain(self, texts: list[str], n: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids of n words of plain letters, many to a text, and their numbers: the last id of a word carries the word-end mark."""
        with_all = None
        if not self.checked:  # once in a worker: the direct way equals the whole tokenizer
            with_all = [x.ids for x in self.tokenizer.encode_batch_fast(texts[:20], add_special_tokens=False)]
        found = [x.ids for x in self.direct.encode_batch_fast(texts, add_special_tokens=False)]
        if with_all is not None:
            if with_all != found[:20]:
                self.direct = self.tokenizer
                return self.encode_plain(texts, n)
            self.checked = True
        ids = np.fromiter(chain.from_iterable(found), np.int32)
        last = np.flatnonzero(self.ends_word[ids])
        if len(last) != n:
            raise RuntimeError("a word of plain letters is not one pre-token of this tokenizer")
        return ids, np.diff(last, prepend=-1)

    def encode(self, keys: np.ndarray, b: np.ndarray, s: np.ndarray, e: np.ndarray) -> None:
        """Keep new words, given by distinct hashes and byte spans.

        A word of lower-case letters of ASCII or Latin-1 is exactly one pre-token that no rule changes; such words are encoded many to a
        text. Other words are encoded each for itself.
        """
        size = e - s
        first = np.cumsum(size + 1) - (size + 1)
        joined = np.full(int((size + 1).sum()), 32, np.uint8)
        inside = np.ones(len(joined), bool)
        inside[first + size] = False
        joined[inside] = b[np.repeat(s - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))]
        after = np.concatenate([[0], joined[:-1]]) == 0xC3
        letter = ((joined >= 97) & (joined <= 122)) | (after & _AFTER_C3[joined])
        letter[:-1] |= (joined[:-1] == 0xC3) & _AFTER_C3[joined[1:]]
        plain = np.add.reduceat((~letter & inside).astype(np.int32), first) == 0
        order = np.concatenate([np.flatnonzero(plain), np.flatnonzero(~plain)])
        pools, sizes = [], []
        if plain.any():
            raw = joined[np.repeat(plain, size + 1)].tobytes()
            ends = np.cumsum(size[plain] + 1)
            cuts = [0, *ends[TOGETHER - 1 :: TOGETHER].tolist()]
            if cuts[-1] != len(raw):
                cuts.append(len(raw))
            for k in range(0, len(cuts) - 1, 400):
                texts = [raw[a:z].decode("utf-8") for a, z in zip(cuts[k : k + 400], cuts[k + 1 : k + 401], strict=False)]
                ids, n = self.encode_plain(texts, min(int(plain.sum()), (k + len(texts)) * TOGETHER) - k * TOGETHER)
                pools.append(ids)
                sizes.append(n)
        raw = joined.tobytes()
        others = [raw[a : a + n].decode("utf-8") for a, n in zip(first[~plain].tolist(), size[~plain].tolist(), strict=True)]
        for k in range(0, len(others), 5000):
            found = [x.ids for x in self.tokenizer.encode_batch_fast(others[k : k + 5000], add_special_tokens=False)]
            sizes.append(np.fromiter(map(len, found), np.int64, len(found)))
            pools.append(np.fromiter(chain.from_iterable(found), np.int32, int(sizes[-1].sum())))
        lengths = np.concatenate(sizes)
        self.table.add(keys[order], self.length.n)
        self.begin.extend(self.pool.n + np.cumsum(lengths) - lengths)
        self.length.extend(lengths)
        for x in pools:
            self.pool.extend(x)

    def entries(self, keys: np.ndarray, b: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
        """The entry of each word, given by hashes and byte spans; new words are encoded."""
        out = self.table.find(keys)
        lacking = np.flatnonzero(out < 0)
        if not len(lacking):
            return out
        new, at = np.unique(keys[lacking], return_index=True)
        if self.length.n and (self.length.n + len(new) > CACHE_WORDS or self.pool.n > CACHE_IDS):
            self.clear(len(keys))
            return self.entries(keys, b, s, e)
        if not self.length.n and 2 * len(new) > len(self.table.keys):  # a single text of very many words
            self.clear(len(new))
        at = lacking[at]
        self.encode(new, b, s[at], e[at])
        out[lacking] = self.table.find(keys[lacking])
        return out


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_ALNUM = np.zeros(256, bool)
for _a, _z in ((48, 57), (65, 90), (97, 122)):
    _ALNUM[_a : _z + 1] = True
#: ASCII marks, and second bytes of capital Latin-1 letters after 0xC3.
_MARK = np.zeros(256, bool)
_MARK[33:127] = ~_ALNUM[33:127]
_CAPITAL = np.zeros(256, bool)
_CAPITAL[0x80:0x97] = _CAPITAL[0x98:0x9F] = True


def tails(b: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """The number of ASCII marks that end each word, 0 where no ASCII letter, digit or Latin-1 letter of lower case stands before them."""
    run = np.flatnonzero(_MARK[b[e - 1]])
    out = np.zeros(len(s), np.int64)
    at, left = e[run] - 1, s[run]
    while len(run):
        out[run] += 1
        at = at - 1
        more = (at >= left) & _MARK[b[np.maximum(at, 0)]]
        ended = run[~more]
        before = e[ended] - out[ended] - 1
        letter = _ALNUM[b[np.maximum(before, 0)]] | (before > s[ended]) & (b[np.maximum(before - 1, 0)] == 0xC3) & _AFTER_C3[b[np.maximum(before, 0)]]
        out[ended[(before < s[ended]) | ~letter]] = 0
        run, at, left = run[more], at[more], left[more]
    return out


def encode_slice(col: pa.Array, cache: IdCache, end_id: int) -> pa.Array:
    """List column of token ids, the end id appended to each text.

    The tokenizer drops white space, lowers case and never joins an ASCII letter or digit, or a Latin-1 letter, with an ASCII mark
    after it, so words are encoded apart, and the marks that end a word apart from it. Texts with what may be a special string, which
    case tells apart, or with a dot that makes one letter of a capital I, keep their case; of their words a last comma or stop is cut.
    """
    b, off = K.flat(col)
    rows, raw = len(off) - 1, b.tobytes()
    plain = b"<|" not in raw and b"\xcc\x87" not in raw
    if plain:
        b = _LOWER[b]
        capital = np.flatnonzero((b[:-1] == 0xC3) & _CAPITAL[b[1:]]) + 1
        b[capital] += 32
    s, e, first = K.word_spans(b, off)
    row = K.row_of(first)
    if plain or not len(s):
        tail = tails(b, s, e)
    else:
        tail = ((e - s > 1) & ((b[e - 1] == 44) | (b[e - 1] == 46)) & _ALNUM[b[np.maximum(e - 2, 0)]]).astype(np.int64)
    cut = tail > 0
    place = np.arange(len(s)) + np.cumsum(cut) - cut
    total = len(s) + int(cut.sum())
    ss, ee, rr = np.empty(total, np.int64), np.empty(total, np.int64), np.empty(total, np.int64)
    ss[place], ee[place], rr[place] = s, e - tail, row
    ss[place[cut] + 1], ee[place[cut] + 1], rr[place[cut] + 1] = (e - tail)[cut], e[cut], row[cut]
    if total:
        entry = cache.entries(K.word_hashes(b, ss, ee), b, ss, ee)
        begin, length = cache.begin.data[entry], cache.length.data[entry].astype(np.int64)
    else:
        begin = length = np.zeros(0, np.int64)
    per_row = np.bincount(rr, weights=length, minlength=rows).astype(np.int64) + 1
    offsets = np.concatenate([[0], np.cumsum(per_row)])
    out = np.full(int(offsets[-1]), end_id, np.int32)
    if total:
        inside = np.ones(len(out), bool)
        inside[offsets[1:] - 1] = False
        source = np.repeat((begin - (np.cumsum(length) - length)).astype(np.int32), length)  # pool and slice hold fewer than 2^31 ids
        source += np.arange(len(source), dtype=np.int32)
        out[inside] = cache.pool.data[source]
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(out, pa.int32()))


_caches: dict[str, IdCache] = {}


def write_ids(docs: DataFrame, path: str, tokenizer_path: str, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode every whole text and write (id, ordinal, ids array<int>) as ORC in ascending id order; ordinal is the row's place in its file."""
    ship(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if tokenizer_path not in _caches:
            _caches[tokenizer_path] = IdCache(tokenizer_path)
        place = 0
        for batch in batches:
            for part in K.slices(batch, text_col):
                ordinal = pa.array(np.arange(place, place + part.num_rows))
                place += part.num_rows
                yield pa.RecordBatch.from_arrays([part.column(0), ordinal, encode_slice(part.column(1), _caches[tokenizer_path], end_id)], names=[id_col, "ordinal", "ids"])

    order = [F.col(id_col).asc_nulls_first(), F.xxhash64(text_col)]
    ranged = docs.select(id_col, text_col).repartitionByRange(*order).sortWithinPartitions(*order)
    with small_batches(docs.sparkSession, BATCH_ROWS):
        (
            ranged.mapInArrow(run, f"`{id_col}` {kind}, ordinal long, ids array<int>")
            .write.mode("overwrite")
            .option("compression", "zstd")
            .option("maxRecordsPerFile", 0)  # one file for each range: ordinals count in it
            .option("orc.stripe.size", STRIPE_BYTES)
            .option("orc.create.index", "true")
            .option("orc.row.index.stride", INDEX_ROWS)
            .option("orc.bloom.filter.columns", id_col)
            .option("orc.bloom.filter.fpp", "0.01")
            .orc(path)
        )


def read_index(spark: SparkSession, path: str, scratch: Scratch, id_col: str = "doc_id") -> DataFrame:
    """From the written files, read once: (id, start, n_tokens, ids_crc32), start being the ids of all documents before it in the files."""
    ship(spark)
    stored = spark.read.orc(path)
    if id_col not in stored.columns:
        raise ValueError(f"{path} holds no {id_col}")
    kind = stored.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(3)
            off = ids.offsets.to_numpy()
            flat = ids.values.to_numpy(zero_copy_only=False).astype("<u4", copy=False)
            crc = [zlib.crc32(flat[a:z].data) for a, z in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(np.diff(off), pa.int64()), pa.array(crc, pa.int64())], names=[id_col, "part", "ordinal", "n_tokens", "ids_crc32"])

    part = F.regexp_extract(F.input_file_name(), r"part-(\d+)", 1).cast("int").alias("part")
    with small_batches(spark, BATCH_ROWS):
        sized = scratch.store(stored.select(id_col, part, "ordinal", "ids").mapInArrow(run, f"`{id_col}` {kind}, part int, ordinal long, n_tokens long, ids_crc32 long"), "index")
    # Files are ranges in ascending order: offsets of files first (a row for each file), then a running sum inside each file.
    files = sized.groupBy("part").agg(F.sum("n_tokens").alias("total"))
    before = files.select(F.col("part").alias("p"), (F.sum("total").over(Window.orderBy("part")) - F.col("total")).alias("before"))
    inside = Window.partitionBy("part").orderBy("ordinal").rowsBetween(Window.unboundedPreceding, -1)
    return (
        sized.withColumn("own", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
        .join(before, F.col("part") == F.col("p"))
        .select(id_col, (F.col("before") + F.col("own")).alias("start"), "n_tokens", "ids_crc32")
    )


def find_documents(spark: SparkSession, path: str, ids: list[int], id_col: str = "doc_id") -> DataFrame:
    """The token ids of a few documents; min-max statistics and Bloom filters prune stripes and row groups."""
    return spark.read.orc(path).where(F.col(id_col).isin(ids))
