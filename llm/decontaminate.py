"""Benchmark decontamination by template canonicalisation [DataFrame functions only].

Texts become templates: edge punctuation goes, letters are lowered, and
numbers, units after numbers and names (capitals inside a sentence) become
typed placeholders. Windows of 13 template words (an item of 5 to 12 words is
one window) are hashed and equi-joined with the benchmark's windows. A match
then has to be slot-consistent: the templates are equal word by word, and each
value of the item at a placeholder meets one value of the text only, so that
re-parameterised questions are caught and chance matches aren't. Templates that
are placeholders for more than half, and items under five words, are not used so.
All windows, those and whole short items included, also match literally: equal
lowered words, values included, whatever the case of either side.

A document is contaminated if one of its windows matches consistently.

The benchmark's windows are broadcast only where Catalyst finds the stored
table under its size bound; beyond it both sides are shuffled by hash. Rows:
null and empty texts match nothing; every row is judged by its own text, null and
repeated ids too; an empty benchmark leaves all documents clean; an empty table gives no rows; very long
texts are read whole; other columns are kept, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, free_names, words_of

WINDOW, SHORTEST = 13, 5
#: Placeholders, from the private use area.
NUM, UNIT, NAME, MARK = "\ue000", "\ue001", "\ue002", "\ue003"
#: Words that are units when they follow a number.
UNITS = "mm|cm|m|km|mg|g|kg|ml|l|s|min|h|hz|khz|mhz|kb|mb|gb|tb|w|kw|v|%|usd|eur|miles?|feet|inch(?:es)?|dollars?|euros?|hours?|minutes?|seconds?|days?|years?|meters?|metres?|grams?|liters?|litres?"


def cleaned(text: Column) -> Column:
    """Names marked, edge punctuation dropped: its words are the raw words, place by place with the template's."""
    marked = F.regexp_replace(text, r"([^.!?:\s]\s{1,3})(?=\p{Lu})", "$1" + MARK)
    return F.regexp_replace(marked, r"(?<!\S)[\p{P}]+|[\p{P}]+(?!\S)", "")


def template(clean: Column) -> Column:
    """Placeholders for names, numbers and units; each pass runs only on texts that hold its sign."""
    low = F.lower(clean)
    out = F.when(low.contains(MARK), F.regexp_replace(low, MARK + r"\S*", NAME)).otherwise(low)
    out = F.when(clean.rlike("[0-9]"), F.regexp_replace(out, r"(?<!\S)[^\s\p{L}" + NAME + r"]*\d\S*", NUM)).otherwise(out)
    return F.when(clean.rlike("[0-9]"), F.regexp_replace(out, NUM + r"(\s{1,3})(?:" + UNITS + r")(?!\S)", NUM + "$1" + UNIT)).otherwise(out)


def word_hashes(words: Column) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


def window_rows(seen: DataFrame, n: int, kinds: list[bool]) -> DataFrame:
    """(doc_id, text_hash, place, h, n, exact): a row for each window of n words, of the kinds (exact or not) asked for.

    seen holds the word hashes of template and literal words, one array after the other (both), and how many come first (n_words). A row knows its
    place only and hashes its window in generated code: a lambda over the array would be interpreted, word by word.
    """
    count = lambda size, kind: F.greatest(size - (n - 1), F.lit(0)) if kind in kinds else F.lit(0)
    told = seen.withColumns({"own": count(F.col("n_words"), False), "more": count(F.size("both") - F.col("n_words"), True)})
    total = F.col("own") + F.col("more")
    rows = told.select("*", F.explode(F.when(total > 0, F.sequence(F.lit(0), total - 1))).alias("at"))
    rows = rows.withColumn("exact", F.col("at") >= F.col("own"))
    rows = rows.withColumn("place", F.when(F.col("exact"), F.col("at") - F.col("own")).otherwise(F.col("at")))
    rows = rows.withColumn("first", F.when(F.col("exact"), F.col("place") + F.col("n_words")).otherwise(F.col("place")))
    return rows.select("doc_id", "text_hash", "place", F.xxhash64(*[F.get("both", F.col("first") + j) for j in range(n)]).alias("h"), F.lit(n).alias("n"), "exact")


def literal(clean: Column) -> Column:
    """Lowered words without the marks of names."""
    return words_of(F.lower(F.replace(clean, F.lit(MARK), F.lit(""))))


def slots(words: Column) -> Column:
    return F.filter(words, lambda w: w.isin(NUM, UNIT, NAME))


def benchmark_windows(benchmark: DataFrame) -> DataFrame:
    """(item_id, exact, n, h, item_place, item_template, item_raw) of all items: usable template windows, and all literal ones (exact)."""
    items = benchmark.select("item_id", cleaned(F.coalesce("text", F.lit(""))).alias("clean")).select("item_id", words_of(F.col("clean")).alias("raw"), words_of(template(F.col("clean"))).alias("words"), literal(F.col("clean")).alias("low"))
    able = items.where((F.size("words") >= SHORTEST) & (F.size("raw") == F.size("words")))
    kinds = able.select("item_id", F.lit(False).alias("exact"), "words", "raw").unionByName(items.where(F.size("low") > 0).select("item_id", F.lit(True).alias("exact"), F.col("low").alias("words"), F.col("low").alias("raw")))
    kinds = kinds.withColumn("n", F.least(F.size("words"), F.lit(WINDOW)))
    cut = kinds.select("item_id", "exact", "n", F.explode(F.transform(F.sequence(F.lit(0), F.size("words") - F.col("n")), lambda i: F.struct(i.alias("i"), F.slice("words", i + 1, F.col("n")).alias("t"), F.slice("raw", i + 1, F.col("n")).alias("r")))).alias("x"))
    cut = cut.where(F.col("exact") | (F.size(slots(F.col("x.t"))) * 2 <= F.col("n")))
    return cut.select("item_id", "exact", "n", F.xxhash64(word_hashes(F.col("x.t"))).alias("h"), F.col("x.i").alias("item_place"), F.col("x.t").alias("item_template"), F.col("x.r").alias("item_raw"))


def consistent(item_template: Column, item_raw: Column, text_raw: Column) -> Column:
    """Each value of the item at a placeholder meets a single value of the text."""
    pairs = F.filter(F.zip_with(F.arrays_zip(item_template.alias("t"), item_raw.alias("i")), text_raw, lambda a, b: F.struct(a["t"].alias("t"), a["i"].alias("i"), b.alias("b"))), lambda p: p["t"].isin(NUM, UNIT, NAME))
    return F.size(F.array_distinct(pairs)) == F.size(F.array_distinct(F.transform(pairs, lambda p: F.struct(p["t"], p["i"]))))


def find_contaminated(docs: DataFrame, benchmark: DataFrame, scratch: Scratch) -> DataFrame:
    """(doc_id, text_hash, n_windows, items) of the contaminated texts; text_hash tells rows of one id apart."""
    windows = scratch.store(benchmark_windows(benchmark), "windows")
    lengths = sorted((r["exact"], r["n"]) for r in windows.select("exact", "n").distinct().collect())  # at most 22 pairs
    known = scratch.store(windows.select("exact", "n", "h").distinct(), "known")
    keyed = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), cleaned(F.coalesce("text", F.lit(""))).alias("clean"))
    if not lengths:
        return docs.limit(0).select("doc_id", F.lit(0).cast("long").alias("text_hash"), F.lit(0).cast("long").alias("n_windows"), F.array().cast("array<long>").alias("items"))
    seen = keyed.select("doc_id", "text_hash", word_hashes(words_of(template(F.col("clean")))).alias("words"), word_hashes(literal(F.col("clean"))).alias("low"))
    seen = seen.select("doc_id", "text_hash", F.size("words").alias("n_words"), F.concat("words", "low").alias("both"))
    hits = None
    for n in sorted({n for _, n in lengths}):  # both kinds of a length share a pass
        own = known.where(F.col("n") == n).select("h", "exact")
        part = window_rows(seen, n, [exact for exact, m in lengths if m == n]).join(own.select("h").distinct(), "h", "left_semi").join(own, ["h", "exact"], "left_semi")
        part = part.select("doc_id", "text_hash", "place", "h", "n", "exact")
        hits = part if hits is None else hits.unionByName(part)
    hits = scratch.store(hits, "hits")
    per = hits.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("place", "h", "n", "exact")).alias("hits")).withColumnsRenamed({"doc_id": "d", "text_hash": "th"})
    again = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), "text").join(per, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("text_hash") == F.col("th")))
    again = again.select("doc_id", "text_hash", "hits", cleaned(F.coalesce("text", F.lit(""))).alias("clean")).dropDuplicates(["doc_id", "text_hash"])
    laid = again.select("doc_id", "text_hash", "hits", words_of(F.col("clean")).alias("raw"), words_of(template(F.col("clean"))).alias("words"), literal(F.col("clean")).alias("low"))
    side = lambda x, kind: F.slice(F.when(x["exact"], F.col("low")).otherwise(F.col(kind)), x["place"] + 1, x["n"])
    laid = laid.select("doc_id", "text_hash", F.explode(F.transform("hits", lambda x: F.struct(x["h"].alias("h"), x["n"].alias("n"), x["exact"].alias("exact"), x["place"].alias("place"), side(x, "words").alias("t"), side(x, "raw").alias("r")))).alias("x"))
    matched = laid.select("doc_id", "text_hash", "x.*").join(windows, ["exact", "h", "n"]).where((F.col("t") == F.col("item_template")) & (F.col("exact") | consistent(F.col("item_template"), F.col("item_raw"), F.col("r"))))
    # A window that matches in both ways counts once.
    return matched.groupBy("doc_id", "text_hash").agg(F.count_distinct("item_id", "item_place", "place").alias("n_windows"), F.sort_array(F.collect_set(F.col("item_id").cast("long"))).alias("items"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, scratch: Scratch) -> DataFrame:
    """All columns of docs with contaminated, n_windows and items, which replace columns of these names."""
    d, h, n, i, k = free_names(docs, "found_id", "found_hash", "found_windows", "found_items", "own_hash")
    found = scratch.store(find_contaminated(docs, benchmark, scratch), "found").toDF(d, h, n, i)
    joined = docs.withColumn(k, F.xxhash64("text")).join(found, F.col("doc_id").eqNullSafe(F.col(d)) & (F.col(k) == F.col(h)), "left")
    own = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in ("contaminated", "n_windows", "items")]
    return joined.select(*own, F.col(h).isNotNull().alias("contaminated"), F.coalesce(n, F.lit(0)).alias("n_windows"), F.coalesce(i, F.array().cast("array<long>")).alias("items"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, scratch: Scratch) -> DataFrame:
    """The rows of docs, with all columns, whose text matches no benchmark item."""
    d, h, k = free_names(docs, "found_id", "found_hash", "own_hash")
    found = scratch.store(find_contaminated(docs, benchmark, scratch).select(F.col("doc_id").alias(d), F.col("text_hash").alias(h)), "found")
    keyed = docs.withColumn(k, F.xxhash64("text"))
    return keyed.join(found, F.col("doc_id").eqNullSafe(F.col(d)) & (F.col(k) == F.col(h)), "left_anti").drop(k)
