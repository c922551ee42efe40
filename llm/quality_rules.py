"""Quality rules with risk-controlled thresholds [DataFrame functions only].

Base counts come from whole texts. On top, each stratum (language) gets one rule: a row is rejected if any of the rule's signals
exceeds its cutoff. Rules stand in chains from the most lenient to the strictest, fixed beforehand. On the labelled rows a
rule is certified while the exact binomial tail P(Bin(n, alpha) <= false rejections) stays within delta divided by the
number of chains in all strata (a fixed-sequence test within a chain needs no further correction, across chains the
correction is Bonferroni's). Among certified rules the one that rejects most bad rows, less ten for each good one, is chosen,
the most lenient of equals. A stratum with too few labels gets no rule and so keeps its rows.

With probability 1 - delta, the chosen rule of every stratum rejects at most a share alpha of the good rows that pass the base rules.

Rows: null texts have all counts 0 and fail the base rules; a null stratum is
a stratum; labels with a null id or quality are left out, labels that repeat an id count
once if they agree and not at all if they contradict each other; repeated rows are judged alike; very long texts
are read whole; other columns are not read; empty tables give no rows.
"""

from __future__ import annotations

from math import log, pi

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANK, Scratch, count_of, words_of

SYMBOLS = r"[#*$%&|<>]"
NGRAM = 5
#: Candidate cutoffs of each signal, from lenient to strict: fixed beforehand, so they carry no information from the labels.
SIGNALS = {
    "symbol_share": (2.0, 1.5, 1.0, 0.8, 0.6, 0.5, 0.4, 0.3, 0.2, 0.15, 0.1, 0.05),
    "dup_line_share": (0.95, 0.9, 0.85, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2, 0.1, 0.05),
    "repeat_share": (0.19, 0.18, 0.17, 0.16, 0.15, 0.13, 0.11, 0.1, 0.08, 0.06, 0.04, 0.02),
    "mean_chars": (30.0, 25.0, 20.0, 18.0, 16.0, 15.0, 14.0, 13.0, 12.0, 11.0, 10.0, 9.0),
}
STEPS = 12
#: Chains of rules: the k-th rule of a chain applies the k-th cutoff of each of its signals.
CHAINS = (("symbol_share",), ("symbol_share", "dup_line_share"), ("symbol_share", "dup_line_share", "repeat_share"), tuple(SIGNALS))
ALPHA, DELTA = 0.03, 0.05
#: True rejections that make up for a false one when a certified rule is chosen.
FALSE_COST = 10


def repeat_words(words: Column) -> Column:
    """Words inside 5-word windows that occur twice or more in the text.

    A hash of each window tells texts without any repeat, which is most of
    them; the others compare the windows' words themselves. Values are bound
    once by a transform over a one-element array, since a lambda would evaluate an outer expression anew for each element.
    """
    hashes = lambda w: F.transform(F.sequence(F.lit(1), F.size(w) - NGRAM + 1), lambda i: F.xxhash64(*[F.get(w, i + (j - 1)) for j in range(NGRAM)]))
    starts = lambda w: F.sort_array(F.transform(F.sequence(F.lit(0), F.size(w) - NGRAM), lambda i: F.struct(F.array_join(F.slice(w, i + 1, NGRAM), " ").alias("g"), i.alias("i"))))
    found = lambda s: F.filter(s, lambda x, k: F.coalesce(F.when(k > 0, F.get(s, k - 1)["g"] == x["g"]), F.lit(False)) | F.coalesce(F.get(s, k + 1)["g"] == x["g"], F.lit(False)))
    covered = lambda s: F.size(F.array_distinct(F.flatten(F.transform(found(s), lambda x: F.sequence(x["i"], x["i"] + NGRAM - 1)))))
    exact = lambda w: F.get(F.transform(F.array(starts(w)), covered), 0)
    any_repeat = lambda w: F.get(F.transform(F.array(hashes(w)), lambda h: F.size(F.array_distinct(h)) < F.size(h)), 0)
    return F.when(F.size(words) < NGRAM, 0).when(any_repeat(words), exact(words)).otherwise(0).cast("long")


def base_counts(docs: DataFrame, stratum: str = "lang") -> DataFrame:
    """(doc_id, stratum, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.regexp_replace(x, BLANK + "+", "") != "")
    counts = docs.select("doc_id", F.col(stratum).alias("stratum"), text.alias("t"), words_of(text).alias("w"), lines.alias("l"))
    return counts.select(
        "doc_id",
        "stratum",
        F.size("w").cast("long").alias("n_words"),
        (F.length("t") - F.length(F.regexp_replace("t", "[^\\x20\\x09-\\x0D]+", ""))).cast("long").alias("word_chars"),
        count_of(SYMBOLS, F.col("t")).alias("n_symbols"),
        (F.size("l") - F.size(F.array_distinct("l"))).cast("long").alias("n_dup_lines"),
        repeat_words(F.col("w")).alias("n_repeat_words"),
        F.size("l").cast("long").alias("n_lines"),
    ).withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))


def signals() -> dict[str, Column]:
    n = F.greatest(F.col("n_words"), F.lit(1))
    return {
        "symbol_share": F.col("n_symbols") / n,
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "repeat_share": F.col("n_repeat_words") / n,
        "mean_chars": F.col("word_chars") / n,
    }


def stirling_error(x: Column) -> Column:
    """log(x!) less Stirling's formula, for x of 1 or more: from the factorial where that fits a long, by its series beyond."""
    d = x.cast("double")
    small = F.log(F.factorial(F.least(x, F.lit(20)).cast("int"))) - (d + 0.5) * F.log(d) + d - F.lit(0.5 * log(2 * pi))
    return F.when(x <= 20, small).otherwise((F.lit(1 / 12) - (F.lit(1 / 360) - F.lit(1 / 1260) / (d * d)) / (d * d)) / d)


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """P(Bin(n, p) <= k), 1 from the mean on. Summed from k downwards, where terms only fall.

    The term m places below k is at most exp(-m (m - 1) / 2k) of the one at k, so about sqrt(120 k) terms hold the sum to double
    precision whatever n is. The term at k is written as deviations from the mean: no large logarithms cancel.
    """
    q, rest = 1 - p, n - k
    at_k = F.exp(
        -k * F.log(k / (n * p)) - rest * F.log(rest / (n * q)) + 0.5 * F.log(n / (F.lit(2 * pi) * k * rest)) + stirling_error(n) - stirling_error(k) - stirling_error(rest)
    )

    def step(acc: Column, j: Column) -> Column:
        term = acc["term"] * ((k - j + 1) * F.lit(q) / ((rest + j) * F.lit(p)))
        return F.struct(term.alias("term"), (acc["sum"] + term).alias("sum"))

    places = F.sequence(F.lit(1).cast("long"), F.least(k, F.ceil(F.sqrt(k * 120.0)) + 2))
    total = F.aggregate(places, F.struct(F.lit(1.0).alias("term"), F.lit(1.0).alias("sum")), step, lambda acc: acc["sum"])
    return F.when(k >= n * p, 1.0).when(k < 1, F.exp(n * F.log1p(F.lit(-p)))).otherwise(at_k * total)


def certified_cutoffs(counts: DataFrame, labels: DataFrame, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """(stratum, n_good, false_rejects, true_rejects, cut_<signal>...) of the chosen rule of each stratum that has one; a row is rejected
    if any signal exceeds its cutoff (null: the signal isn't used). One row for a stratum at most."""
    truth = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("good"), F.max("quality").alias("top")).where("good = top")
    rows = counts.where(~F.col("base_failed")).join(truth, "doc_id")
    # One aggregation over every labelled row: for each stratum, a count of good and bad rows that each rule rejects.
    good, value = F.col("good") == 1, signals()
    aggs = [F.count_if(good).alias("goods")]
    tried = []
    for c, chain in enumerate(CHAINS):
        for k in range(STEPS):
            rejects = F.lit(False)
            for name in chain:
                rejects = rejects | (value[name] > SIGNALS[name][k])
            aggs += [F.count_if(good & rejects).alias(f"g_{c}_{k}"), F.count_if(~good & rejects).alias(f"b_{c}_{k}")]
            cuts = [F.lit(SIGNALS[name][k] if name in chain else None).cast("double").alias(f"cut_{name}") for name in SIGNALS]
            tried.append(F.struct(F.lit(c).alias("chain"), F.lit(k).alias("k"), F.col(f"g_{c}_{k}").alias("false_rejects"), F.col(f"b_{c}_{k}").alias("true_rejects"), *cuts))
    wide = rows.groupBy("stratum").agg(*aggs)
    long = wide.withColumn("strata", F.count("*").over(Window.partitionBy(F.lit(1)))).select("stratum", "goods", "strata", F.explode(F.array(*tried)).alias("t"))
    level = F.lit(delta) / (F.col("strata") * len(CHAINS))
    tested = long.withColumn("fails", (binomial_tail(F.col("goods"), F.col("t.false_rejects"), alpha) > level).cast("int"))
    # Fixed sequence: certified are the rules of a chain before the first that fails.
    tested = tested.withColumn("stop", F.min(F.when(F.col("fails") == 1, F.col("t.k"))).over(Window.partitionBy("stratum", "t.chain")))
    certified = tested.where(F.col("t.k") < F.coalesce("stop", F.lit(STEPS))).withColumn("gain", F.col("t.true_rejects") - FALSE_COST * F.col("t.false_rejects")).where("gain > 0")
    best = F.max_by("t", F.struct("gain", -F.col("t.k"), -F.col("t.chain"))).alias("t")
    chosen = certified.groupBy("stratum").agg(F.first("goods").alias("n_good"), best)
    return chosen.select("stratum", "n_good", "t.false_rejects", "t.true_rejects", *[F.col(f"t.cut_{name}").alias(f"cut_{name}") for name in SIGNALS])


def apply_quality(docs: DataFrame, labels: DataFrame, scratch: Scratch, stratum: str = "lang", alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """Base counts with base_failed and kept for every document."""
    counts = scratch.store(base_counts(docs, stratum), "counts")
    cutoffs = scratch.store(certified_cutoffs(counts, labels, alpha, delta), "cutoffs").withColumnRenamed("stratum", "s")
    rejected = F.lit(False)
    for name, value in signals().items():
        rejected = rejected | F.coalesce(value > F.col(f"cut_{name}"), F.lit(False))
    joined = counts.join(cutoffs, F.col("stratum").eqNullSafe(F.col("s")), "left")
    return joined.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & ~rejected).alias("kept"))
