"""Operators against brute force on small fixtures with nulls, empty and repeated rows."""

import hashlib
import re

import pyarrow as pa
import pytest

from llm.common import Scratch

WORD = re.compile(r"[^\x20\x09-\x0D]+")
P = "alpha bravo charlie delta echo foxtrot golf hotel india juliet kilo lima mike november oscar papa"
ROWS = [(1, P + " one two three four", "en", "a"), (2, "x y " + P + " z", "en", "b"), (3, P + " one two three four", "en", None), (4, None, None, "a"), (5, "", "en", "b"), (6, "short text", "de", "c"), (7, "a b c d e a b c d e f g", "en", "a"), (None, P, "en", "a")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string")


def test_substring_dedup(spark, docs):
    from llm.substring_dedup import remove_repeats

    got = {r["doc_id"]: r for r in remove_repeats(docs, Scratch(spark, "t")).collect()}
    first = {}
    for i, text, *_ in sorted(r for r in ROWS if r[0] is not None):
        w = WORD.findall(text or "")
        gone = [False] * len(w)
        for j in range(len(w) - 12):
            if first.setdefault(tuple(w[j : j + 13]), i) < i:
                gone[j : j + 13] = [True] * 13
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    assert got[None]["n_removed"] == 0


def test_near_duplicates(spark, docs):
    from llm.near_dedup import near_duplicates

    got = {r["doc_id"]: r["class_id"] for r in near_duplicates(docs, Scratch(spark, "t")).collect()}
    assert got[3] == 1 and got[1] == 1 and got[6] == 6 and got[5] == 4 and got[None] is None


def test_line_dedup(spark):
    from llm.line_dedup import dedup_lines

    line = "the quick brown fox jumps over the lazy dog near the river bank today"
    d = spark.createDataFrame([(1, line + "\nunique one here"), (2, line.replace("today", "todaz") + "\nother words stay"), (3, None), (None, line)], "doc_id long, text string")
    got = {r["doc_id"]: r["n_removed"] for r in dedup_lines(d, Scratch(spark, "t")).collect()}
    assert got == {1: 0, 2: 1, 3: 0, None: 0}


def test_url_filter(spark):
    from llm.queries import URL_RULES
    from llm.url_filter import judge_urls, rule_table

    pages = spark.createDataFrame([(1, "http://A.example.NET/en/x?q"), (2, "http://a.net/"), (3, "http://b.example.com/de/1"), (4, "nothing"), (5, None), (6, "https://q.org/fr/"), (7, "http://net")], "page_id long, url string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in judge_urls(pages, rule_table(spark, URL_RULES)).collect()}
    assert got == {1: ("a.example.net", "/en/x", "example.net/en/", "allow"), 2: ("a.net", "/", "net/", "block"), 3: ("b.example.com", "/de/1", "example.com/de/", "block"), 4: ("", "", None, "allow"), 5: ("", "", None, "allow"), 6: ("q.org", "/fr/", "org/fr/", "allow"), 7: ("net", "", None, "allow")}


def test_quality_counts(spark, docs):
    from llm.quality_rules import base_counts

    got = {r["doc_id"]: r for r in base_counts(docs).collect()}
    assert got[7]["n_repeat_words"] == 10 and got[7]["base_failed"]
    assert got[4]["n_words"] == 0 and got[4]["base_failed"]
    assert got[1]["n_words"] == 20 and not got[1]["base_failed"]


def test_mix_is_repeatable_and_bounded(spark, docs):
    from llm.mixing import mix_sources

    one, two = (sorted(map(str, mix_sources(docs, Scratch(spark, "t")).drop("copies").collect())) for _ in range(2))
    assert one == two and len(one) == len(ROWS)


def test_decontaminate(spark):
    from llm.decontaminate import decontaminate

    item = "if a train travels 60 km in two hours how far does it go in 5 hours at that speed"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    d = spark.createDataFrame([(1, "intro. " + item), (2, item.replace("60", "75").replace("5", "9")), (3, P + " " + P), (4, None)], "doc_id long, text string")
    got = {r["doc_id"]: r["contaminated"] for r in decontaminate(d, bench, Scratch(spark, "t")).collect()}
    assert got == {1: True, 2: True, 3: False, 4: False}


def test_tokens(spark, docs, tmp_path):
    P_ = pytest.importorskip("llm._tokenizer_assets")
    import zlib

    import numpy as np
    from tokenizers import Tokenizer

    from llm.token_counts import count_tokens
    from llm.token_store import read_index, write_ids

    weird = [(10, "a   b <|endoftext|> c\n\n d\t"), (11, "It's naïve, CAFÉ. x.y, 12,5"), (12, None), (13, "  ")]
    d = spark.createDataFrame(weird, "doc_id long, text string")
    byte, word = (Tokenizer.from_file(P_.path(x)) for x in ("byte_bpe_50k.json", "word_bpe_49k.json"))
    got = {r["doc_id"]: r["n_tokens"] for r in count_tokens(d, P_.path("byte_bpe_50k.json")).collect()}
    assert got == {i: len(byte.encode(t or "", add_special_tokens=False)) for i, t in weird}
    write_ids(d, f"file://{tmp_path}/ids", P_.path("word_bpe_49k.json"))
    start = 0
    for r, (i, t) in zip(read_index(spark, f"file://{tmp_path}/ids", Scratch(spark, "ids")).orderBy("doc_id").collect(), weird, strict=True):
        ids = [*word.encode(t or "", add_special_tokens=False).ids, 1]
        assert (r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) == (i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_toxicity_learns():
    import numpy as np
    import pyarrow as pa

    from llm.toxicity import train

    rng = np.random.default_rng(1)
    words = [f"w{i}" for i in range(300)]
    texts = [" ".join(rng.choice(words, 60)) for _ in range(240)]
    toxic = np.arange(240) % 4 == 0
    texts = [t + " nastyword here" if x else t for t, x in zip(texts, toxic, strict=True)]
    net = train(texts[:180], toxic[:180])
    score = net.score(pa.array([*texts[180:], ""]))
    assert score[:-1][toxic[180:]].min() > score[:-1][~toxic[180:]].max() and 0 <= score[-1] <= 1


@pytest.mark.parametrize("sketched", [False, True])
def test_cluster_loses_no_link_of_one_bucket(spark, sketched):
    """Near copies of two texts around the threshold, all in one bucket: the classes are those of all pairs."""
    import numpy as np

    from llm.cluster import cluster, jaccard
    from llm.line_dedup import parities

    rng = np.random.default_rng(7)
    sets = {}
    for base in (rng.integers(0, 2**62, 90), rng.integers(0, 2**62, 70)):
        families = [base, np.concatenate([base[12:], rng.integers(0, 2**62, 9)])]
        for k in range(60):
            own = families[k % 2]
            keep = own[rng.random(len(own)) > rng.choice([0.02, 0.1, 0.15])]
            sets[len(sets) + 1] = np.unique(np.concatenate([keep, rng.integers(0, 2**62, rng.integers(0, 12))]).astype(np.uint64))
    ids = sorted(sets)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in ids:
        for j in ids:
            if i < j and jaccard(sets[i], sets[j]) >= 0.8:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    want = {i: find(i) for i in ids}
    table = spark.createDataFrame([(i, s.tobytes()) for i, s in sets.items()], "id long, grams binary")
    rows, grams = np.repeat(np.arange(len(ids)), [len(sets[i]) for i in ids]), np.concatenate([sets[i] for i in ids])
    flat, at = parities(rows, grams, len(ids))
    sketches = spark.createDataFrame([(i, flat[a:z].tolist()) for i, a, z in zip(ids, at[:-1], at[1:], strict=True)], "id long, sketch array<long>") if sketched else None
    bands = spark.createDataFrame([(1, i) for i in ids], "key long, id long")
    got = {i: i for i in ids} | {r["id"]: r["component"] for r in cluster(bands, lambda wanted: table.join(wanted, "id"), Scratch(spark, "t"), 0.8, sketches=(lambda sets: sketches) if sketched else None).collect()}
    assert len(set(want.values())) > 2 and got == want


def test_binomial_tail_is_exact(spark):
    from fractions import Fraction
    from math import comb

    from pyspark.sql import functions as F

    from llm.quality_rules import binomial_tail

    cases = [(300, 0), (300, 1), (5_000, 3), (5_000, 20), (5_000, 24), (20_000, 60), (20_000, 99), (300, 2)]
    p = Fraction(1, 200)
    want = [1.0 if k >= n * p else float(sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1))) for n, k in cases]
    got = [r["x"] for r in spark.createDataFrame(cases, "n long, k long").coalesce(1).select(binomial_tail(F.col("n"), F.col("k"), 0.005).alias("x")).collect()]
    assert got == pytest.approx(want, rel=1e-9)


def test_cutoffs_count_every_labelled_row(spark):
    """600,000 good rows, 2,870 of them over all symbol cutoffs: that many certify, a third of them would not."""
    from pyspark.sql import functions as F

    from llm.quality_rules import SIGNALS, certified_cutoffs

    over = (F.col("id") < 2870) | (F.col("id") >= 600_000)
    zeros = [F.lit(0).cast("long").alias(c) for c in ("n_dup_lines", "n_repeat_words")]
    counts = spark.range(700_000).select(F.col("id").alias("doc_id"), F.lit("en").alias("stratum"), F.lit(100).alias("n_words"), F.lit(500).alias("word_chars"), F.when(over, 500).otherwise(0).alias("n_symbols"), *zeros, F.lit(5).alias("n_lines"), F.lit(False).alias("base_failed"))
    labels = spark.range(700_000).select(F.col("id").alias("doc_id"), (F.col("id") < 600_000).cast("int").alias("quality"))
    got = [tuple(r) for r in certified_cutoffs(counts, labels, alpha=0.005).collect()]
    assert got == [("en", 600_000, 2870, 100_000, SIGNALS["symbol_share"][0], None, None, None)]
    part = F.col("doc_id") % 3 == 0  # a third of the labels: 957 of 200,000 don't certify
    assert certified_cutoffs(counts, labels.where(part), alpha=0.005).isEmpty()


def test_near_copies_meet_though_one_repeats_passages(spark):
    """Pairs of similarity just over 0.8 (400 shared shingles, 49 own each) where one text repeats a quarter of the shared words 100 times."""
    from llm.near_dedup import near_duplicates

    rows = []
    for k in range(24):
        common = [f"c{k}x{i}" for i in range(404)]
        one, two = ([f"{side}{k}x{i}" for i in range(45)] for side in "ab")
        passage = common[:104]
        rows += [(2 * k, " ".join(common + one)), (2 * k + 1, " ".join(passage * 100 + common[104:] + two))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["class_id"] for r in near_duplicates(docs, Scratch(spark, "t")).collect()}
    assert got == {i: i - i % 2 for i, _ in rows}


def test_mix_serves_documents_that_end_late(spark):
    """Source a is one text of 100 words, b one of 30: b is served three times, then a would pass the budget of 130."""
    from llm.mixing import mix_sources

    d = spark.createDataFrame([(1, "w " * 100, "a"), (2, "v " * 30, "b")], "doc_id long, text string, source string")
    assert {r["doc_id"]: (r["copies"], r["taken"]) for r in mix_sources(d, Scratch(spark, "t")).collect()} == {1: (0, 0), 2: (3, 90)}


def test_toxicity_trains_on_whole_texts(spark):
    from pyspark.sql import functions as F

    from llm.toxicity import training_rows

    docs = spark.range(12).select(F.col("id").alias("doc_id"), F.concat(F.repeat(F.lit("calm words "), 2000), F.lit("the end")).alias("text"))
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic"))
    texts, toxic = training_rows(docs, labels)
    assert len(texts) > 2 and set(toxic) == {0, 1} and all(len(t) == 22_007 and t.endswith("the end") for t in texts)


def test_decontaminate_literal_copies(spark):
    """Arithmetic, short and renamed-case items are found word for word, and only so."""
    from llm.decontaminate import decontaminate

    items = [(1, "12 + 7 - 3 = 16 , 5 * 8 = 40"), (2, "define osmosis briefly"), (3, "the boy called Peter Smith met his friend Anna Jones in old Vienna on a cold day")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    d = spark.createDataFrame([(1, "see 12 + 7 - 3 = 16 , 5 * 8 = 40 there"), (2, "see 12 + 7 - 3 = 16 , 5 * 9 = 45 there"), (3, "please define osmosis briefly now"), (4, items[2][1].lower()), (5, P)], "doc_id long, text string")
    got = {r["doc_id"]: (r["contaminated"], r["items"]) for r in decontaminate(d, bench, Scratch(spark, "t")).collect()}
    assert got == {1: (True, [1]), 2: (False, []), 3: (True, [2]), 4: (True, [3]), 5: (False, [])}


def test_line_similarities_equal_sets():
    from llm.line_dedup import line_similarities

    left = ["", "abc", "abcde", "x" * 40, "the quick brown fox jumps", "Straße über ñandú 漢字漢字漢字", "ab" * 700_000, "one two three " * 50]
    right = ["", "abc", "abcdef", "x" * 41, "the quick brown fox jumped", "Straße uber ñandú 漢字漢字", "ab" * 600_000 + "c", "one two three four " * 50]

    def runs(x):
        return {x[i : i + 5] for i in range(max(len(x) - 4, 1))} if x else set()

    wanted = [len(runs(a) & runs(b)) / max(len(runs(a) | runs(b)), 1) for a, b in zip(left, right, strict=True)]
    got = line_similarities(pa.array(left, pa.large_string()), pa.array(right, pa.large_string()))
    assert got.tolist() == wanted
    assert line_similarities(pa.array([left[4]], pa.large_string()), pa.array([right[4]], pa.large_string())).tolist() == [wanted[4]]


def test_decontaminate_windows_of_both_kinds_in_one_pass(spark, tmp_path):
    from pyspark.sql import functions as F

    from llm.decontaminate import window_rows, word_hashes

    words, low = ["a", "b", "c", "d"], ["b", "c"]
    rows = [(1, words, low), (2, [], low), (3, ["a"], ["x"])]
    spark.createDataFrame(rows, "doc_id long, words array<string>, low array<string>").write.parquet(str(tmp_path / "w"))
    seen = spark.read.parquet(str(tmp_path / "w")).select("doc_id", F.lit(0).alias("text_hash"), F.size("words").alias("n_words"), word_hashes(F.concat("words", "low")).alias("both"))
    out = window_rows(seen, 2, [False, True])
    hashed = {k: spark.range(1).select(F.xxhash64(*[F.xxhash64(F.lit(x)) for x in k])).first()[0] for k in ("ab", "bc", "cd")}
    want = {(1, 0, "ab", False), (1, 1, "bc", False), (1, 2, "cd", False), (1, 0, "bc", True), (2, 0, "bc", True)}
    assert {(r["doc_id"], r["place"], r["h"], r["exact"]) for r in out.collect()} == {(d, p, hashed[k], e) for d, p, k, e in want}
    assert {r["exact"] for r in window_rows(seen, 2, [True]).collect()} == {True}
    assert out._jdf.queryExecution().executedPlan().toString().count("Scan parquet") == 1


def test_line_dedup_drops_band_keys_before_clustering(spark, monkeypatch):
    from llm import line_dedup

    docs = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog\nother words here"), (2, "the quick brown fox jumps over the lazy dogs\nsomething else")], "doc_id long, text string")
    scratch, cluster, left = Scratch(spark, "t"), line_dedup.cluster, []

    def watched(*a, **k):
        left.extend(x for x in ("scanned", "lines") if (jvm := spark._jvm.org.apache.hadoop.fs.Path(scratch.path(x))).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(jvm))
        return cluster(*a, **k)

    monkeypatch.setattr(line_dedup, "cluster", watched)
    assert {r["doc_id"]: r["n_removed"] for r in line_dedup.dedup_lines(docs, scratch).collect()} == {1: 0, 2: 1}
    assert left == ["lines"]


def test_stored_tables_leave_no_shuffle_files(spark):
    """What a table was shuffled through goes when it is written, not when a collector comes by."""
    from llm.common import Scratch

    files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager
    scratch = Scratch(spark, "shuffles")
    before = files().getAllFiles().size()
    table = scratch.store(spark.range(1000).selectExpr("id % 7 AS k").groupBy("k").count().repartition(3, "count"), "counts")
    assert files().getAllFiles().size() <= before and table.count() == 7
    scratch.remove()


def test_large_buckets_are_handed_on_and_small_ones_give_all_pairs():
    """Lines of a bucket, in whatever batches: pairs of a small one, members of a large one, and lines met twice."""
    import numpy as np

    from llm.line_dedup import MEMBER, PAIR, TWICE, Buckets

    rng = np.random.default_rng(2)
    first = np.uint64(1 << 31)
    of = {np.uint64(7 << 32 | k) | (first if k % 2 else np.uint64(0)): rng.integers(1, 1000, n) for k, n in enumerate((1, 2, 3, 8, 40, 41))}
    rows = [(k, i) for k, ids in of.items() for i in [*ids, ids[0]]]
    rng.shuffle(rows)
    got, buckets = {PAIR: set(), MEMBER: set(), TWICE: set()}, Buckets(held=20)
    for at in range(0, len(rows), 7):
        for kind, a, b in buckets.add(np.array([r[0] for r in rows[at : at + 7]], np.uint64), np.array([r[1] for r in rows[at : at + 7]], np.int64)):
            got[kind] |= set(zip(a.tolist(), b.tolist()))
    for kind, a, b in [*buckets.settle(), *buckets.pairs()]:
        got[kind] |= set(zip(a.tolist(), b.tolist()))
    small, large = ({k: set(x.tolist()) for k, x in of.items() if (len(set(x.tolist())) > 8) == big} for big in (False, True))
    assert len(large) == 2 and got[MEMBER] == {(int(k), i) for k, x in large.items() for i in x}
    assert got[PAIR] == {(i, j) for x in small.values() for i in x for j in x if i < j}
    assert {i for i, _ in got[TWICE]} >= {int(x[0]) for k, x in of.items() if k & first}


def test_only_lines_that_cannot_be_linked_are_left_unmeasured():
    import random

    import numpy as np
    import pyarrow as pa
    from llm.line_dedup import line_similarities

    r = random.Random(12)
    left = ["".join(r.choice("abc dé") for _ in range(r.choice((1, 4, 5, 30, 300, 3000)))) + "x" for _ in range(400)]
    right = ["".join(c if r.random() > p else r.choice("uvw") for c in x) for x, p in zip(left, [0, 0.01, 0.03, 0.3] * 100)]
    exact = line_similarities(pa.array(left), pa.array(right))
    rough = line_similarities(pa.array(left), pa.array(right), np.arange(400) % 8 == 3)
    assert np.isnan(rough).sum() > 20 and not np.isnan(rough[3::8]).any() and (exact[np.isnan(rough)] < 0.8).all()
    assert (rough == exact)[~np.isnan(rough)].all()


def test_lines_linked_in_large_buckets_and_small_ones(spark):
    """A line with 30 near copies, and pairs of near copies: each group keeps its first line, and no text is shuffled for documents that lose none."""
    from llm.common import Scratch
    from llm.line_dedup import dedup_lines

    base = " ".join(f"word{i * 37 % 101}" for i in range(60))
    rows = [(i, f"{base} end{i}\nown line number {i * i} of {i % 7} {'xyz'[i % 3] * 9}") for i in range(30)]
    rows += [(100 + i, " ".join(f"t{(i // 2) * 31 + j * 7}" for j in range(50)) + " ?!"[i % 2]) for i in range(20)]
    got = {r["doc_id"]: r["n_removed"] for r in dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"), Scratch(spark, "both")).collect()}
    assert [got[i] for i in range(30)] == [0] + [1] * 29 and [got[100 + i] for i in range(20)] == [0, 1] * 10
