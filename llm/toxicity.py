"""Toxicity by a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word enters with word inputs (a learnt embedding by hash, its log-odds in
training rows) and character inputs (the mean learnt embedding of its
character 4-grams, their largest log-odds), so that inflected and unseen words are
read through their characters. Two gated recurrent units read each window of 32 words in
both directions, attention pools their states, and a text's score is that of
its highest window; windows overlap by half and cover the whole text.

The network learns from a bounded sample of labelled rows (``MAX_ROWS`` rows
and ``TRAIN_BYTES`` bytes of whole texts, half of each for a class, by hash of the id).
Log-odds are crossfitted: a training row's inputs come from the other folds. With few rows
the learnt embeddings move slowly, as they would learn single rows by their rare words.
The training rows' crossfitted scores set the scale (Platt); the network has seen those rows,
so its accuracy is measured on the held-out part only.

Rows: null and empty texts get the score of an empty window; a very long text is scored window by window in a
slice of its own; null ids are scored too and count as not held out; repeated rows are scored alike, and teach once;
labels with null id or label, or contradicting ones, teach nothing; if no row is toxic every score is 0.5, if all are
it is 0.99; an empty table gives no rows; other columns are not read. Nothing but the text enters a score.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import textkernel as K
from .common import ship

#: Labelled rows that the network learns from at most, and bytes of their whole texts together; half of each for a class.
MAX_ROWS, TRAIN_BYTES = 3000, 12_000_000
WINDOW, STRIDE = 32, 16
WORD_BITS, CHAR_BITS, WORD_DIM, CHAR_DIM, HIDDEN, NGRAM = 15, 15, 6, 6, 8, 4
EPOCHS, MAX_EPOCHS, BATCH, RATE, MIN_STEPS, POOL = 7, 60, 128, 0.01, 100, 5
LOG_ODDS_SCALE = 0.5
#: Rows at which a log-odds counts by half; fewer shrink it towards 0.
EVIDENCE = 4.0
#: Rows by which the number of folds falls from 8 to 2, and rows counted at once.
FOLD_ROWS, BLOCK_ROWS = 1200, 256


def held_out(doc_id: Column) -> Column:
    """crc32 of the id's text modulo 3 is 1; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


_EDGE = np.zeros(256, bool)
_EDGE[[c for c in range(33, 127) if not chr(c).isalnum()]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def tokens(col: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Lowered bytes, word starts and ends without edge punctuation, first word of each row."""
    b, off = K.flat(col)
    s, e, first = K.word_spans(b, off)
    for _ in range(8):
        if not len(s):
            break
        s = s + (_EDGE[b[s]] & (e - s > 1))
        e = e - (_EDGE[b[e - 1]] & (e - s > 1))
    return _LOWER[b], s, e, first


def char_grams(b: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word index and table place of each character 4-gram of each word, with a border sign at both ends."""
    size = e - s + 2
    first = np.concatenate([[0], np.cumsum(size)])
    padded = np.full(int(first[-1]), 1, np.uint64)
    inner = np.repeat(s - first[:-1] - 1, size - 2) + _inside(first, size)
    padded[_inside(first, size)] = b[inner + 0].astype(np.uint64) + np.uint64(2)
    grams = K.gram_hashes(padded, NGRAM, 31)
    ok = K.valid_starts(first, NGRAM)[: len(grams)]
    word = K.row_of(first)[: len(grams)][ok]
    return word, (grams[ok] >> np.uint64(64 - CHAR_BITS)).astype(np.int64)


def _inside(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    at = np.arange(int(first[-1]))
    keep = np.ones(len(at), bool)
    keep[first[:-1]] = False
    keep[first[1:] - 1] = False
    return at[keep]


class Vocabulary:
    """Distinct words of a few texts: word table places, and character grams as flat lists."""

    def __init__(self, col: pa.Array):
        b, s, e, self.first = tokens(col)
        h = K.word_hashes(b, s, e)
        keys, at, self.ids = np.unique(h, return_index=True, return_inverse=True)
        self.word = (keys >> np.uint64(64 - WORD_BITS)).astype(np.int64)
        self.gram_word, self.gram = char_grams(b, s[at], e[at]) if len(at) else (np.zeros(0, np.int64), np.zeros(0, np.int64))
        self.n_grams = np.bincount(self.gram_word, minlength=len(at)).astype(np.float32)
        self.rows = K.row_of(self.first)

    def part(self, words: np.ndarray) -> Vocabulary:
        """The chosen words (ascending) alone."""
        out = object.__new__(Vocabulary)
        out.word, out.n_grams = self.word[words], self.n_grams[words]
        n = out.n_grams.astype(np.int64)
        at = np.repeat(np.searchsorted(self.gram_word, words), n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
        out.gram, out.gram_word = self.gram[at], np.repeat(np.arange(len(words)), n)
        return out

    def windows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, length and row of each window; a row without words has one empty window."""
        n = np.diff(self.first)
        count = np.maximum(1, -(-(n - WINDOW) // STRIDE) + 1)
        row = np.repeat(np.arange(len(n)), count)
        place = (np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)) * STRIDE
        return self.first[:-1][row] + place, np.minimum(WINDOW, n[row] - place), row

    def gather(self, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        """Word index of each place of each window; the last index past the words stands for no word."""
        at = start[:, None] + np.arange(WINDOW)[None, :]
        none = len(self.word)
        ids = np.append(self.ids, none)
        return np.where(np.arange(WINDOW)[None, :] < length[:, None], ids[np.minimum(at, len(ids) - 1)], none)


class LogOdds:
    """Smoothed log-odds of words and of character grams, by rows that hold them; counted a block of rows at a time."""

    def __init__(self, vocab: Vocabulary, toxic: np.ndarray, use: np.ndarray):
        counts = {name: np.zeros((2, 1 << bits)) for name, bits in (("word", WORD_BITS), ("gram", CHAR_BITS))}
        gram_at = np.searchsorted(vocab.gram_word, np.arange(len(vocab.word) + 1))
        for lo in range(0, len(toxic), BLOCK_ROWS):
            hi = min(lo + BLOCK_ROWS, len(toxic))
            span = slice(vocab.first[lo], vocab.first[hi])
            n = max(1, len(vocab.word))
            pair = K.distinct(vocab.rows[span].astype(np.int64) * n + vocab.ids[span])
            pair = pair[use[pair // n]]
            row, word = pair // n, pair % n
            size = gram_at[word + 1] - gram_at[word]
            at = np.repeat(gram_at[word], size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
            for name, item, of in (("word", vocab.word[word], row), ("gram", vocab.gram[at], np.repeat(row, size))):
                once = K.distinct(item * len(toxic) + of)
                item, of = once // len(toxic), once % len(toxic)
                for k in (0, 1):
                    counts[name][k] += np.bincount(item[toxic[of] == k], minlength=counts[name].shape[1])
        n_no, n_yes = int((~toxic & use).sum()) + 1, int((toxic & use).sum()) + 1
        self.word, self.gram = (self._log_odds(*counts[name], n_no, n_yes) for name in ("word", "gram"))

    @staticmethod
    def _log_odds(no: np.ndarray, yes: np.ndarray, n_no: int, n_yes: int) -> np.ndarray:
        return ((np.log((yes + 0.5) / n_yes) - np.log((no + 0.5) / n_no)) * ((yes + no) / (yes + no + EVIDENCE))).astype(np.float32)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


class Network:
    """Parameters, forward pass and gradients."""

    def __init__(self, seed: int = 5):
        r = np.random.default_rng(seed)
        g = lambda *shape, by=1.0: (r.standard_normal(shape) * by).astype(np.float32)
        d = WORD_DIM + CHAR_DIM + 2
        self.p = {"word": g(1 << WORD_BITS, WORD_DIM, by=0.05), "char": g(1 << CHAR_BITS, CHAR_DIM, by=0.05), "att": g(2 * HIDDEN, by=0.5), "out": g(2 * HIDDEN, by=0.5), "bias": np.zeros(1, np.float32)}
        for side in "fb":
            self.p |= {f"x{side}": g(d, 3 * HIDDEN, by=d**-0.5), f"h{side}": g(HIDDEN, 3 * HIDDEN, by=HIDDEN**-0.5), f"c{side}": np.zeros(3 * HIDDEN, np.float32)}
        self.moment = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in self.p.items()}
        self.steps, self.scale, self.shift, self.log_odds, self.table_rate = 0, 1.0, 0.0, None, RATE

    def inputs(self, vocab: Vocabulary, log_odds: LogOdds) -> np.ndarray:
        """Input vector of each distinct word, and zeros for no word."""
        n = len(vocab.word)
        out = np.zeros((n + 1, WORD_DIM + CHAR_DIM + 2), np.float32)
        if n:
            out[:n, :WORD_DIM] = self.p["word"][vocab.word]
            if len(vocab.gram):
                begin = np.searchsorted(vocab.gram_word, np.arange(n))
                has = vocab.n_grams > 0
                sums = np.add.reduceat(self.p["char"][vocab.gram], begin[has], axis=0)
                out[:n][has, WORD_DIM : WORD_DIM + CHAR_DIM] = sums / vocab.n_grams[has, None]
                out[:n, -1][has] = np.maximum.reduceat(log_odds.gram[vocab.gram], begin[has]) * LOG_ODDS_SCALE
            out[:n, -2] = log_odds.word[vocab.word] * LOG_ODDS_SCALE
        return out

    def forward(self, x: np.ndarray, ids: np.ndarray, keep: bool = False) -> tuple[np.ndarray, dict]:
        """Logit of each window (ids: windows x places into x)."""
        n, none = len(ids), len(x) - 1
        states = np.empty((WINDOW, n, 2 * HIDDEN), np.float32)
        memo: dict = {"f": [], "b": []}
        live = (ids != none).T
        for side, order in (("f", range(WINDOW)), ("b", range(WINDOW - 1, -1, -1))):
            proj, wh = x @ self.p[f"x{side}"] + self.p[f"c{side}"], self.p[f"h{side}"]
            h, lo = np.zeros((n, HIDDEN), np.float32), HIDDEN * (side == "b")
            for t in order:
                a, u = proj[ids[:, t]], h @ wh
                zr = sigmoid(a[:, : 2 * HIDDEN] + u[:, : 2 * HIDDEN])
                z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
                c = np.tanh(a[:, 2 * HIDDEN :] + r * u[:, 2 * HIDDEN :])
                m = live[t][:, None]
                new = np.where(m, h + z * (c - h), h)
                if keep:
                    memo[side].append((t, h, z, r, c, u[:, 2 * HIDDEN :], m))
                h = new
                states[t, :, lo : lo + HIDDEN] = h
        score = np.where(live, states @ self.p["att"], np.float32(-1e9))
        score = np.exp(score - score.max(axis=0))
        att = score * live
        att /= np.maximum(att.sum(axis=0), 1e-9)
        pooled = (att[:, :, None] * states).sum(axis=0)
        memo |= {"states": states, "att": att, "pooled": pooled}
        return pooled @ self.p["out"] + self.p["bias"][0], memo

    def learn(self, vocab: Vocabulary, words: np.ndarray, log_odds: LogOdds, ids: np.ndarray, truth: np.ndarray) -> float:
        """One Adam step on the logistic loss of a batch of windows; ids index into words, the batch's distinct words."""
        vocab = vocab.part(words[words < len(vocab.word)])
        x = self.inputs(vocab, log_odds)
        logit, memo = self.forward(x, ids, keep=True)
        prob = sigmoid(logit)
        d = ((prob - truth) / len(truth)).astype(np.float32)
        grad = {k: np.zeros_like(v) for k, v in self.p.items() if k not in ("word", "char")}
        states, att, pooled = memo["states"], memo["att"], memo["pooled"]
        grad["out"], grad["bias"] = pooled.T @ d, d.sum(keepdims=True)
        d_pooled = d[:, None] * self.p["out"]
        d_att = (states * d_pooled[None]).sum(axis=2)
        d_score = att * (d_att - (att * d_att).sum(axis=0))
        grad["att"] = np.einsum("tn,tnh->h", d_score, states)
        d_states = att[:, :, None] * d_pooled[None] + d_score[:, :, None] * self.p["att"]
        dx = np.zeros_like(x)
        for side in "fb":
            lo, wh = HIDDEN * (side == "b"), self.p[f"h{side}"]
            d_proj, dh = np.zeros((len(x), 3 * HIDDEN), np.float32), np.zeros((len(ids), HIDDEN), np.float32)
            for t, h, z, r, c, uc, m in reversed(memo[side]):
                dh = dh + d_states[t, :, lo : lo + HIDDEN]
                live = np.where(m, dh, 0)
                dc = live * z * (1 - c * c)
                dz = live * (c - h) * z * (1 - z)
                dr = dc * uc * r * (1 - r)
                da = np.concatenate([dz, dr, dc], axis=1)
                du = np.concatenate([dz, dr, dc * r], axis=1)
                np.add.at(d_proj, ids[:, t], da)
                grad[f"h{side}"] += h.T @ du
                dh = np.where(m, dh * (1 - z), dh) + du @ wh.T
            grad[f"x{side}"] += x.T @ d_proj
            grad[f"c{side}"] += d_proj[:-1].sum(axis=0)
            dx += d_proj @ self.p[f"x{side}"].T
        used = np.unique(ids)
        used = used[used < len(vocab.word)]
        self.steps += 1
        for k, g in grad.items():
            self._adam(k, slice(None), g)
        rows, back = np.unique(vocab.word[used], return_inverse=True)
        g = np.zeros((len(rows), WORD_DIM), np.float32)
        np.add.at(g, back, dx[used, :WORD_DIM])
        self._adam("word", rows, g, self.table_rate)
        lo = np.searchsorted(vocab.gram_word, used)
        n = vocab.n_grams[used].astype(np.int64)
        at = np.repeat(lo, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
        rows, back = np.unique(vocab.gram[at], return_inverse=True)
        g = np.zeros((len(rows), CHAR_DIM), np.float32)
        np.add.at(g, back, np.repeat(dx[used, WORD_DIM : WORD_DIM + CHAR_DIM] / np.maximum(1, vocab.n_grams[used, None]), n, axis=0))
        self._adam("char", rows, g, self.table_rate)
        return float(-np.mean(truth * np.log(prob + 1e-7) + (1 - truth) * np.log(1 - prob + 1e-7)))

    def _adam(self, name: str, at, g: np.ndarray, rate: float = RATE) -> None:
        one, two = self.moment[name]
        one[at] = 0.9 * one[at] + 0.1 * g
        two[at] = 0.999 * two[at] + 0.001 * g * g
        step = (one[at] / (1 - 0.9**self.steps)) / (np.sqrt(two[at] / (1 - 0.999**self.steps)) + 1e-8)
        self.p[name][at] -= (rate * step).astype(np.float32)

    def top_windows(self, vocab: Vocabulary, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Highest logit of each row, and the window that has it."""
        start, length, row = vocab.windows()
        logit = np.concatenate([self.forward(x, vocab.gather(start[k : k + 20_000], length[k : k + 20_000]))[0] for k in range(0, len(start), 20_000)])
        order = np.lexsort((-logit, row))
        best = order[np.searchsorted(row[order], np.arange(len(vocab.first) - 1))]
        return logit[best], best

    def score(self, col: pa.Array) -> np.ndarray:
        vocab = Vocabulary(col)
        logit, _ = self.top_windows(vocab, self.inputs(vocab, self.log_odds))
        return sigmoid(np.clip(self.scale * logit.astype(np.float64) + self.shift, -40, 40))


def train(texts: list[str], toxic: np.ndarray, seed: int = 5) -> Network:
    """A network from bounded training rows."""
    net, rng = Network(seed), np.random.default_rng(seed)
    vocab = Vocabulary(pa.array(texts, pa.large_string()))
    toxic = toxic.astype(bool)
    net.log_odds = LogOdds(vocab, toxic, np.ones(len(toxic), bool))
    if not toxic.any() or toxic.all():
        net.scale, net.shift = 0.0, 0.0 if not toxic.any() else 5.0
        return net
    net.table_rate = RATE * min(1.0, 2 * len(toxic) / MAX_ROWS) ** 4  # few rows would be learnt by heart through their rare words
    folds = int(np.clip(FOLD_ROWS // len(toxic), 2, 8))
    fold = rng.permutation(len(toxic)) % folds
    crossed = [LogOdds(vocab, toxic, fold != k) for k in range(folds)]  # rows of a fold read the statistics of the others
    # Each row brings its windows of highest log-odds and one at random; in each epoch its highest window then speaks for it.
    start, length, row = vocab.windows()
    priors = [np.append(np.maximum(c.word[vocab.word], _largest_gram(vocab, c)), -9.0).astype(np.float32) for c in crossed]
    ids = vocab.gather(start, length)
    peak = np.empty(len(row), np.float32)
    for k in range(folds):
        peak[fold[row] == k] = priors[k][ids[fold[row] == k]].max(axis=1)
    rank = np.lexsort((rng.random(len(row)), -peak, row))
    place = np.arange(len(row)) - np.searchsorted(row[rank], row[rank])
    pool = np.union1d(rank[place < POOL - 1], rng.permutation(len(row))[: len(toxic)])
    ids, row = ids[pool], row[pool]
    sides = [np.flatnonzero(fold[row] == k) for k in range(folds)]
    epochs = min(MAX_EPOCHS, max(EPOCHS, -(-MIN_STEPS * BATCH // len(toxic))))
    for _ in range(epochs):
        for k, at in enumerate(sides):
            if not len(at):
                continue
            logit = net.forward(net.inputs(vocab, crossed[k]), ids[at])[0]
            order = at[np.lexsort((-logit, row[at]))]
            lead = order[np.unique(row[order], return_index=True)[1]]
            quiet = at[~toxic[row[at]]]
            batch = rng.permutation(np.concatenate([lead, rng.permutation(quiet)[: len(lead) // 2]]))
            for j in range(0, len(batch), BATCH):
                part = batch[j : j + BATCH]
                words, local = np.unique(ids[part], return_inverse=True)
                net.learn(vocab, words, crossed[k], local.reshape(len(part), WINDOW), toxic[row[part]].astype(np.float32))
    # Scale: row-level logits with the other folds' statistics; the classes weigh a quarter and three quarters.
    logit = np.full(len(toxic), -np.inf)
    for k, at in enumerate(sides):
        np.maximum.at(logit, row[at], net.forward(net.inputs(vocab, crossed[k]), ids[at])[0])
    weight = np.where(toxic, 0.25 / toxic.mean(), 0.75 / (1 - toxic.mean())) / len(toxic)
    middle, width = float(logit.mean()), float(logit.std()) + 1e-6
    unit, target, a, b = (logit - middle) / width, np.where(toxic, 0.99, 0.01), 1.0, 0.0
    for _ in range(3000):
        g = weight * (sigmoid(a * unit + b) - target)
        a, b = a - 0.5 * ((g * unit).sum() + 1e-3 * a), b - 0.5 * g.sum()
    net.scale, net.shift = max(a, 1e-3) / width, b - max(a, 1e-3) * middle / width
    net.moment = {}
    return net


def _largest_gram(vocab: Vocabulary, odds: LogOdds) -> np.ndarray:
    out = np.full(len(vocab.word), -9.0, np.float32)
    np.maximum.at(out, vocab.gram_word, odds.gram[vocab.gram])
    return out


def training_ids(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> DataFrame:
    """(doc_id, text_hash, toxic, lot) of the training rows: by class the first by hash of the id, as far as their texts fit. No text is moved."""
    truth = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("top")).where("toxic = top").drop("top")
    rows = docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id", F.xxhash64("text").alias("text_hash")).agg(F.max(F.octet_length("text")).alias("n_bytes"))
    rows = rows.join(truth, "doc_id").withColumn("lot", F.xxhash64(F.lit(3), "doc_id", "text_hash"))
    before = Window.orderBy("lot", "doc_id", "text_hash").rowsBetween(Window.unboundedPreceding, -1)  # over the sample only
    out = None
    for value in (1, 0):
        chosen = rows.where(F.col("toxic") == value).orderBy("lot", "doc_id", "text_hash").limit(max_rows // 2)
        chosen = chosen.withColumn("others", F.coalesce(F.sum("n_bytes").over(before), F.lit(0)))
        fits = (F.col("others") == 0) | (F.col("others") + F.col("n_bytes") <= TRAIN_BYTES // 2)
        chosen = chosen.where(fits).select("doc_id", "text_hash", "toxic", "lot")
        out = chosen if out is None else out.unionByName(chosen)
    return out


def training_rows(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> tuple[list[str], np.ndarray]:
    """A bounded sample of labelled rows outside the held-out part, in a fixed order; texts are whole, and fewer where they are long."""
    spark = docs.sparkSession
    ids = training_ids(docs, labels, max_rows).collect()  # max_rows small rows at most
    kind = docs.schema["doc_id"].dataType.simpleString()
    chosen = spark.createDataFrame([tuple(r) for r in ids], f"c_id {kind}, c_hash long, toxic int, lot long")
    met = docs.select("doc_id", "text").join(F.broadcast(chosen), (F.col("doc_id") == F.col("c_id")) & (F.xxhash64("text") == F.col("c_hash")))
    found = met.groupBy("c_id", "c_hash", "toxic", "lot").agg(F.first("text").alias("text")).collect()
    found.sort(key=lambda r: (-r["toxic"], r["lot"], r["c_hash"]))
    return [r["text"] for r in found], np.array([r["toxic"] for r in found], np.int64)


def score_documents(docs: DataFrame, net: Network, threshold: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text."""
    spark = docs.sparkSession
    ship(spark)
    model = spark.sparkContext.broadcast(net)  # fixed size: two tables and small matrices

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch, limit=1_000_000):
                score = model.value.score(part.column(1))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(score), pa.array((score >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out")).mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")


def keep_clean(docs: DataFrame, net: Network, threshold: float = 0.7) -> DataFrame:
    """The rows of docs, with all columns, that score under the threshold; a filter inside the scan, without a join."""
    spark = docs.sparkSession
    ship(spark)
    model = spark.sparkContext.broadcast(net)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in K.slices(batch, limit=1_000_000):
                yield part.filter(pa.array(model.value.score(part.column(at)) < threshold))

    return docs.mapInArrow(run, docs.schema)
