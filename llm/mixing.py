"""Mixing sources to target weights by weighted fair queueing [DataFrame functions only].

Each source is a flow. Its documents are shuffled by a keyed hash and queued up to ``max_repeats`` times; a document's virtual
finish time is the flow's running total of words divided by the flow's target, and it is served at
that time less half of its own share. The few documents that are large for their source's target
are queued by size, before or after the others. The queue is served in this order until the next document would pass
the total budget, the number of words of all documents.

Neither running total needs a source, or the corpus, in one task: rows fall
into buckets of the shuffle hash, bucket totals are summed in a small window, and only the rows of a
bucket are ordered together. Where the budget ends is found by nested histograms of serving time.
The number of buckets follows the number of rows.

Rows: null texts have size 0 and are never taken; null ids and null sources
are kept (a null source is a source of its own, last); repeated rows are
separate documents of the queue and get the same result whichever is first; a very long text is one document,
taken whole or not at all; other columns are kept by mixed_documents, whatever their names; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch, free_names

#: Rows that a bucket holds on average.
BUCKET_ROWS = 5_000
WEIGHTS = (1.0, 2.0, 3.0)
#: Share of its source's target beyond which a document counts as large. Large ones are queued by size, the others by hash.
LARGE = 0.01


def document_sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("size"), F.xxhash64("text").alias("text_hash"))


def source_targets(sizes: DataFrame, max_repeats: int = 3) -> DataFrame:
    """(source, source_size, target): shares by weight, held at max_repeats times a source's size, the excess dealt out anew.

    In ascending order of cap by weight, a source is held exactly if its cap
    lies under what its weight gets of what the held ones before it leave;
    so one ordered pass finds the whole fixed point.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    named = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*map(F.lit, WEIGHTS)), ((F.row_number().over(named) - 1) % len(WEIGHTS) + 1).cast("int"))
    per = per.withColumn("weight", weight).withColumn("cap", F.lit(float(max_repeats)) * F.col("source_size"))
    filling = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before, everything = filling.rowsBetween(Window.unboundedPreceding, -1), filling.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    weights = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    per = per.withColumn("level", left / weights).withColumn("held", F.col("cap") < F.col("level") * F.col("weight"))
    free_level = F.min(F.when(~F.col("held"), F.struct(F.col("cap") / F.col("weight"), F.col("source_size"), F.col("level")))).over(everything)["level"]
    target = F.when(F.col("held"), F.col("cap")).otherwise(F.least(F.col("cap"), free_level * F.col("weight")))
    return per.select("source", "source_size", target.alias("target"))


def bucket_starts(rows: DataFrame, keys: list[str], bucket: str, value: str) -> DataFrame:
    """Total of value in all buckets before this one (of the same keys): a window over one row for each bucket."""
    totals = rows.groupBy(*keys, bucket).agg(F.sum(value).alias("in_bucket"))
    up_to = Window.partitionBy(*keys).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    return totals.withColumn("before", F.coalesce(F.sum("in_bucket").over(up_to), F.lit(0)))


def queue_orders(sizes: DataFrame, targets: DataFrame) -> DataFrame:
    """The targets with large_first: whether a source's large documents head each of its rounds, or end it.

    A target ends inside a round; the order is the one that lets it end among the small documents, so that the source comes near it.
    """
    per = targets.withColumnRenamed("source", "t_source")
    big = sizes.join(per, F.col("source").eqNullSafe(F.col("t_source"))).groupBy("t_source").agg(F.sum(F.when(F.col("size") > LARGE * F.col("target"), F.col("size")).otherwise(0)).alias("large_words"))
    big = big.withColumnRenamed("t_source", "b_source")
    rest = F.col("target") - F.floor(F.col("target") / F.col("source_size")) * F.col("source_size")
    first = F.coalesce(rest >= F.col("large_words"), F.lit(True)) | (rest > F.col("source_size") - F.col("large_words"))
    return per.join(big, F.col("t_source").eqNullSafe(F.col("b_source"))).select("t_source", "source_size", "target", first.alias("large_first"))


def serving_time(turn: Column) -> Column:
    """Virtual time at which a document of the k-th round is served: its finish time less half of its own share, so that a
    flow's total is at most half a document from its target."""
    return (2 * (turn * F.col("source_size") + F.col("upto")) - F.col("size")) / (2 * F.col("target"))


def serving_cut(entries: DataFrame, budget: int) -> Row | None:
    """Key (time, source, lot, id, size, round) of the last entry that fits the budget; None if all of them do.

    The time range is narrowed by histograms of 4,096 slots (widths are powers of two, so slots nest exactly) until a slot
    holds few rows; only those are put in order.
    """
    top = entries.agg(F.max("time")).first()[0]
    if top is None:
        return None
    bits, place, before = 12 - max(0, int(top).bit_length()), None, 0
    while True:
        inside = entries if place is None else entries.where(F.floor(F.col("time") * F.lit(2.0**last_bits)) == place)
        slots = inside.groupBy(F.floor(F.col("time") * F.lit(2.0**bits)).alias("slot")).agg(F.sum("size").alias("words"), F.count("*").alias("n")).orderBy("slot").collect()  # 4,097 rows at most
        for slot in slots:
            if before + slot["words"] > budget:
                break
            before += slot["words"]
        else:
            return None
        last_bits, place = bits, slot["slot"]
        if slot["n"] <= BUCKET_ROWS or bits > 48:
            break
        bits += 12
    serving = Window.orderBy("time", F.col("source").asc_nulls_last(), "lot", "doc_id", "size", "round")  # few rows
    edge = entries.where(F.floor(F.col("time") * F.lit(2.0**last_bits)) == place)
    edge = edge.withColumn("served", F.sum("size").over(serving) + F.lit(before)).where(F.col("served") > budget)
    return edge.agg(F.min(order_key(F.col("round"), "time"))).first()[0]


def order_key(turn: Column, time: str | None = None) -> Column:
    """What the queue is ordered by, as a struct that compares in the same order."""
    at = F.col(time) if time else serving_time(turn)
    return F.struct(at.alias("time"), F.col("source").isNull().alias("no_source"), F.coalesce("source", F.lit("")).alias("s"), "lot", F.col("doc_id").isNotNull().alias("has_id"), F.coalesce("doc_id", F.lit(0)).alias("d"), "size", turn.alias("round"))


def mix_sources(docs: DataFrame, scratch: Scratch, seed: int = 17, max_repeats: int = 3) -> DataFrame:
    """(doc_id, source, text_hash, size, source_size, target, taken, copies) for every document."""
    sizes = scratch.store(document_sizes(docs), "sizes")
    whole = sizes.agg(F.count("*").alias("n"), F.coalesce(F.sum("size"), F.lit(0)).alias("words")).first()
    buckets = max(1, -(-whole["n"] // BUCKET_ROWS))
    targets = queue_orders(sizes, source_targets(sizes, max_repeats))
    large = F.col("size") > LARGE * F.col("target")
    shuffled = sizes.withColumn("lot", F.xxhash64(F.lit(seed), "doc_id", "text_hash")).join(targets, F.col("source").eqNullSafe(F.col("t_source"))).drop("t_source")
    shuffled = shuffled.withColumn("late", large != F.col("large_first")).withColumn("weight", F.when(large, -F.col("size")).otherwise(0))
    shuffled = shuffled.withColumn("bucket", F.when(large, 0).otherwise(F.pmod(F.shiftrightunsigned("lot", 20), F.lit(buckets))) + F.when(F.col("late"), buckets).otherwise(0))
    starts = bucket_starts(shuffled, ["source"], "bucket", "size").select(F.col("source").alias("b_source"), F.col("bucket").alias("b_bucket"), "before")
    inside = Window.partitionBy("source", "bucket").orderBy("weight", "lot", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    # Flow totals: few rows each, so these joins carry the documents' rows only once.
    queued = (
        shuffled.withColumn("within", F.sum("size").over(inside))
        .join(starts, F.col("source").eqNullSafe(F.col("b_source")) & (F.col("bucket") == F.col("b_bucket")))
        .select("doc_id", "source", "text_hash", "size", "source_size", "target", "lot", (F.col("before") + F.col("within")).alias("upto"))
    )
    queued = scratch.store(queued, "queued")
    # A flow's k-th round ends at k * source_size.
    live = (F.col("size") > 0) & (F.col("target") > 0)
    rounds = F.explode(F.sequence(F.lit(0), F.lit(max_repeats - 1))).alias("round")
    entries = queued.where(live).select("doc_id", "source", "size", "lot", "source_size", "target", "upto", rounds).withColumn("time", serving_time(F.col("round")))
    # The budget mostly ends near time 1; only if it doesn't by 2 are later entries looked at.
    cut = serving_cut(entries.where("time <= 2"), whole["words"])
    if cut is None:
        cut = serving_cut(entries, whole["words"])
    copies = F.lit(0).cast("long")
    for k in range(max_repeats):
        # The order before the cut is a comparison on each row: no join back is needed.
        served = F.lit(True) if cut is None else order_key(F.lit(k)) < _literal(cut)
        copies = copies + F.when(live & served, 1).otherwise(0)
    return queued.select("doc_id", "source", "text_hash", "size", "source_size", "target", (copies * F.col("size")).alias("taken"), copies.alias("copies"))


def _literal(key: Row) -> Column:
    kinds = ("double", "boolean", "string", "long", "boolean", "long", "long", "int")
    return F.struct(*[F.lit(v).cast(kind).alias(name) for (name, v), kind in zip(key.asDict().items(), kinds, strict=True)])


def mixed_documents(docs: DataFrame, scratch: Scratch, seed: int = 17, max_repeats: int = 3) -> DataFrame:
    """The rows of docs, each as often as the mix takes it; rows alike in id, source and text share their copies as evenly as whole copies go."""
    d, s, h, e, x, k, n = free_names(docs, "t_id", "t_source", "t_hash", "each", "extra", "own_hash", "turn")
    total = mix_sources(docs, scratch, seed, max_repeats).groupBy("doc_id", "source", "text_hash").agg(F.sum("copies").alias("total"), F.count("*").alias("rows")).where("total > 0")
    taken = total.select(F.col("doc_id").alias(d), F.col("source").alias(s), F.col("text_hash").alias(h), F.floor(F.col("total") / F.col("rows")).cast("int").alias(e), (F.col("total") % F.col("rows")).cast("int").alias(x))
    taken = scratch.store(taken, "taken")
    same = F.col("doc_id").eqNullSafe(F.col(d)) & F.col("source").eqNullSafe(F.col(s)) & (F.col(k) == F.col(h))
    keyed = docs.withColumn(k, F.xxhash64("text"))
    own = [F.col(f"`{c}`") for c in docs.columns]
    even = keyed.join(taken.where(F.col(e) > 0), same).withColumn(n, F.explode(F.sequence(F.lit(1), F.col(e)))).select(*own)
    # What is left over by whole copies, of rows that repeat: one of the alike rows stands for them.
    odd = taken.where(F.col(x) > 0)
    if odd.isEmpty():
        return even
    more = keyed.join(odd, same).dropDuplicates([d, s, h]).withColumn(n, F.explode(F.sequence(F.lit(1), F.col(x)))).select(*own)
    return even.unionByName(more)
