"""Grouping by similarity: bands, verified links, and distributed union-find.

A bucket (rows with one band key) of any size costs rows in proportion to its
members: each member is compared with the bucket's representative, the member
that meets most others over all its buckets. In a group of near copies that is
the text the others were made from, or one close to it. What that leaves open is settled exactly: a member that fails against the representative
and is in another component meets those members with which it shares enough of
its differences from the representative, or, for small sets, the mates that
its sketch allows. Both ways only leave out pairs that can't be linked.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, ship, small_batches


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Exact similarity of two sorted arrays of distinct numbers; 0 if both are empty."""
    if not len(a) and not len(b):
        return 0.0
    both = np.concatenate([a, b])
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return common / (len(both) - common)


def set_similarities(left: pa.Array, right: pa.Array) -> np.ndarray:
    """Similarity, row by row, of sets given as sorted uint64 in binary."""
    return np.array([jaccard(np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)) for a, b in zip(left, right, strict=True)], float)


def verify(pairs: DataFrame, sets: DataFrame, similarities=set_similarities) -> DataFrame:
    """(a, b, similarity) of pairs (a, b) by the exact sets (id, grams), in the form that similarities(left, right) takes.

    With a column wanted, similarities gets it too, and may give NaN, null here, where it is false and a pair can't be linked.
    """
    ship(pairs.sparkSession)
    more = ["wanted"] if "wanted" in pairs.columns else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(similarities(batch.column(2), batch.column(3), *[batch.column(4).to_numpy(zero_copy_only=False) for _ in more]), from_pandas=True)], names=["a", "b", "similarity"])

    one = sets.select(F.col("id").alias("a"), F.col("grams").alias("left"))
    two = sets.select(F.col("id").alias("b"), F.col("grams").alias("right"))
    joined = pairs.join(one, "a").join(two, "b").select("a", "b", "left", "right", *more)
    return joined.mapInArrow(run, "a long, b long, similarity double")


def components(links: DataFrame, scratch: Scratch, label: str) -> DataFrame:
    """(id, component) for every end of a link; the component is its smallest id.

    Rounds of large-star and small-star: each hangs the neighbours of a node on the smallest of them, until nothing
    changes. A node with very many neighbours only takes part as an aggregation key and as the split side of a join.
    """
    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    edges, mark, turn = scratch.store(edges, f"{label}-0"), None, 0
    while True:
        both = edges.select(F.col("u").alias("x"), F.col("v").alias("y")).unionByName(edges.select(F.col("v").alias("x"), F.col("u").alias("y")))
        least = both.groupBy("x").agg(F.min(F.least("x", "y")).alias("m"))
        large = both.where("y > x").join(least, "x").select(F.col("y").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        turn += 1
        edges = scratch.store(small, f"{label}-{turn}")
        scratch.drop(f"{label}-{turn - 1}")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())


def may_link(left: Column, right: Column, threshold: float) -> Column:
    """False only where two sketches (number of elements, then parities of hashed elements) exclude the similarity.

    Bits that differ are at most the elements in which the sets differ, and a similarity of t allows
    (1 - t) / (1 + t) of both sizes of those. Of two sketches the longer is folded once; sets whose sketches differ by
    more than one doubling must differ too much in size.
    """

    def folded(x: Column, y: Column) -> Column:
        half = ((F.size(x) - 1) / 2).cast("int")
        short = F.zip_with(F.slice(x, F.lit(2), half), F.slice(x, half + 2, half), lambda a, b: a.bitwiseXOR(b))
        return F.when(F.size(x) > F.size(y), short).otherwise(F.slice(x, F.lit(2), F.size(x) - 1))

    bits = F.zip_with(folded(left, right), folded(right, left), lambda x, y: F.bit_count(x.bitwiseXOR(y)))
    apart = F.aggregate(bits, F.lit(0), lambda x, y: x + y)
    return (F.least(left[0], right[0]) >= threshold * F.greatest(left[0], right[0]) - 1e-6) & (apart <= (left[0] + right[0]) * ((1 - threshold) / (1 + threshold)) + 1e-6)


def differences(stars: DataFrame, sets: DataFrame) -> DataFrame:
    """The rows (id, rep, component, open) of stars with n, the size of the set, n_rep, that of the representative's, and the elements that only one of both has."""
    ship(stars.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, n_rep, apart = [], [], []
            for left, right in zip(batch.column(4), batch.column(5), strict=True):
                x, r = np.frombuffer(left.as_buffer(), np.uint64), np.frombuffer(right.as_buffer(), np.uint64)
                n.append(len(x))
                n_rep.append(len(r))
                apart.append(np.setxor1d(x, r, assume_unique=True).view(np.int64))
            cols = [pa.array(n, pa.int64()), pa.array(n_rep, pa.int64()), pa.array(apart, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(i) for i in range(4)] + cols, names=["id", "rep", "component", "open", "n", "n_rep", "apart"])

    one = sets.select("id", F.col("grams").alias("left"))
    two = sets.select(F.col("id").alias("rep"), F.col("grams").alias("right"))
    joined = stars.join(one, "id").join(two, "rep").select("id", "rep", "component", "open", "left", "right")
    return joined.mapInArrow(run, "id long, rep long, component long, open boolean, n long, n_rep long, apart array<long>")


def rest_by_difference(stars: DataFrame, sets: DataFrame, scratch: Scratch, threshold: float) -> DataFrame:
    """(a, b) of rows of one representative in different components that may be linked.

    One row y of such a pair is open: less similar to the representative r than the threshold. With X and Y the elements
    in which x and y differ from r, x and y differ in |X| + |Y| - 2 |X and Y| elements, and a link allows
    (1 - t) / (1 + t) of |x| + |y|. So X and Y must share a number of elements that follows from the sizes. Lists in one
    order, rare elements first, each shortened by that number less one, then meet in their first common element,
    and what follows it in both lists must hold the rest. Shortening uses bounds that hold for every partner; the
    test of the pair uses its own number.
    """
    allowed = (1 - threshold) / (1 + threshold)
    with small_batches(stars.sparkSession):
        told = scratch.store(differences(stars.join(stars.where("open").select("rep").distinct(), "rep"), sets), "differences")
    each = told.select("rep", "id", F.explode("apart").alias("e"))
    twice = each.groupBy("rep", "e").agg(F.count("*").alias("met")).where("met > 1")
    lists = each.join(twice, ["rep", "e"]).groupBy("rep", "id").agg(F.sort_array(F.collect_list(F.struct("met", "e"))).alias("ordered"))
    size = F.col("size")
    rows = told.withColumn("size", F.size("apart").cast("long")).drop("apart").join(lists, ["rep", "id"])
    rows = rows.withColumn("own", size + 1 - F.ceil((size + allowed * (F.col("n_rep") - F.col("n"))) / 2 - 1e-6))
    rows = rows.withColumn("found", F.when(F.col("open"), size + 1 - F.ceil((size - allowed * (F.col("n_rep") + F.col("n"))) / 2 - 1e-6)).otherwise(0))
    first = size - F.size("ordered")  # elements of this row alone come before
    placed = F.transform("ordered", lambda m, i: F.struct(m["e"].alias("e"), (first + i + 1).alias("place")))
    rows = rows.withColumn("placed", F.filter(placed, lambda m: m["place"] <= F.greatest("own", "found")))
    rows = scratch.store(rows.select("rep", "id", "component", "n", "size", "own", "found", F.explode("placed").alias("m")).select("*", "m.e", "m.place").drop("m"), "placed")

    def side(limit: str, name: str) -> DataFrame:
        return rows.where(F.col("place") <= F.col(limit)).select("rep", "e", *[F.col(c).alias(f"{name}_{c}") for c in ("id", "component", "n", "size", "place")])

    xs, ys = side("own", "x"), side("found", "y")
    held = ys.groupBy("rep", "e").agg(F.min("y_component").alias("c0"), F.max("y_component").alias("c1"))
    xs = xs.join(held, ["rep", "e"]).where("x_component <> c0 or x_component <> c1").drop("c0", "c1")
    shared = (F.col("x_size") + F.col("y_size") - allowed * (F.col("x_n") + F.col("y_n"))) / 2 - 1e-6
    fits = (F.col("x_component") != F.col("y_component")) & (F.least("x_n", "y_n") >= threshold * F.greatest("x_n", "y_n") - 1e-6)
    fits &= 1 + F.least(F.col("x_size") - F.col("x_place"), F.col("y_size") - F.col("y_place")) >= shared
    met = xs.join(ys, ["rep", "e"]).where(fits)
    return met.select(F.least("x_id", "y_id").alias("a"), F.greatest("x_id", "y_id").alias("b")).distinct()


def rest_by_bucket(seen: DataFrame, sketches: DataFrame, threshold: float) -> DataFrame:
    """(a, b) of mates (key, id, away, component, open) of one bucket in different components whose sketches allow a link."""
    live = seen.join(seen.where("open").select("key").distinct(), "key").join(sketches, "id")
    mates = live.select("key", F.col("id").alias("mate"), F.col("away").alias("mate_away"), F.col("component").alias("mate_component"), F.col("sketch").alias("mate_sketch"))
    fits = (F.col("component") != F.col("mate_component")) & F.coalesce(F.abs(F.col("away") - F.col("mate_away")) <= 1 - threshold + 1e-9, F.lit(True))
    met = live.where("open").join(mates, "key").where(fits & may_link(F.col("sketch"), F.col("mate_sketch"), threshold))
    return met.select(F.least("id", "mate").alias("a"), F.greatest("id", "mate").alias("b")).distinct()


def cluster(bands: DataFrame, make_sets, scratch: Scratch, threshold: float, similarities=set_similarities, sketches=None, direct: DataFrame | None = None) -> DataFrame:
    """(id, component) of all ids linked to another one.

    bands: (key, id[, n]), an id in each of its buckets, n the size of its set. make_sets(ids) returns the exact sets (id, grams) of a frame of ids.
    sketches: where sets are small and buckets hold many strangers, a function that makes (id, sketch), as may_link takes them, of sets;
    without it grams must be sorted uint64 in binary. direct: pairs (a, b) that are compared besides, as those of small buckets.
    """
    sized = "n" in bands.columns
    spread = bands.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.count("*").alias("met_in")).where("lo < hi").select("key", "met_in")
    members = scratch.store(bands.join(spread, "key"), "members")
    central = members.groupBy("id").agg(F.sum("met_in").alias("met"))
    best = F.max(F.struct("met", F.xxhash64("id").alias("lot"), "id", *(["n"] if sized else [])))
    reps = members.join(central, "id").groupBy("key").agg(best.alias("best")).select("key", F.col("best.id").alias("rep"), *([F.col("best.n").alias("rep_n")] if sized else []))
    reps = scratch.store(reps, "reps")
    scratch.free()
    members = members.select("key", "id", *(["n"] if sized else [])).distinct()
    to_rep = members.join(reps, "key").where("id <> rep").withColumns({"a": F.least("id", "rep"), "b": F.greatest("id", "rep")})
    # Sets whose sizes differ too much can't be linked.
    pairs = (to_rep.where(F.least("n", "rep_n") >= threshold * F.greatest("n", "rep_n") - 1e-6) if sized else to_rep).select("a", "b")
    if direct is None:
        pairs = pairs.distinct()
    else:  # of pairs with a representative the similarity itself is used
        pairs = pairs.withColumn("wanted", F.lit(True)).unionByName(direct.withColumn("wanted", F.lit(False))).groupBy("a", "b").agg(F.max("wanted").alias("wanted"))
    pairs = scratch.store(pairs, "pairs")
    scratch.free()
    ids = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    sets = scratch.store(make_sets(scratch.store(ids, "ids")), "sets")
    scratch.free()
    with small_batches(pairs.sparkSession):
        scored = scratch.store(verify(pairs, sets, similarities), "scored")
    scratch.drop("ids", "pairs")
    links = scored.where(F.col("similarity") >= threshold).select("a", "b")
    found = scratch.store(components(links, scratch, "first"), "found")
    if direct is not None and members.isEmpty():
        return found
    # What the stars leave open.
    own = found.select("id", "component")
    other = found.select(F.col("id").alias("rep"), F.col("component").alias("rep_component"))

    def opened(rows: DataFrame) -> DataFrame:
        joined = rows.join(own, "id", "left").join(other, "rep", "left").withColumn("component", F.coalesce("component", "id"))
        return joined.withColumn("open", F.col("component") != F.coalesce("rep_component", "rep")).drop("rep_component")

    if sketches is None:
        stars = scratch.store(opened(to_rep.select("id", "rep").distinct()), "stars")
    else:
        stars = scratch.store(opened(to_rep.join(scored, ["a", "b"], "left").select("key", "id", "rep", (1 - F.col("similarity")).alias("away"))), "stars")
    scratch.drop("members", "reps")
    if stars.where("open").isEmpty():
        return found
    if sketches is not None:  # members whose size kept them out of all pairs have no set yet
        opened_ids = stars.join(stars.where("open").select("key").distinct(), "key").select("id").distinct()
        lacking = opened_ids.join(sets.select("id"), "id", "left_anti")
        sets = sets.unionByName(scratch.store(make_sets(scratch.store(lacking, "lacking")), "more_sets"))
        scratch.free()  # a pass over all texts left its shuffles
        known = scratch.store(sketches(sets.join(opened_ids, "id", "left_semi")), "sketches")
        scratch.free()
    rest = rest_by_difference(stars, sets, scratch, threshold) if sketches is None else rest_by_bucket(stars, known, threshold)
    rest = scratch.store(rest.join(scored.select("a", "b"), ["a", "b"], "left_anti"), "rest")
    scratch.drop("placed", "differences", "sketches")
    if rest.isEmpty():
        return found
    with small_batches(rest.sparkSession):
        more = scratch.store(verify(rest, sets, similarities).where(F.col("similarity") >= threshold).select("a", "b"), "more")
    if more.isEmpty():
        return found
    return scratch.store(components(found.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(more), scratch, "second"), "final")
