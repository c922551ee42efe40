"""Operators against brute force, the chain of stages, and awkward rows."""

import hashlib
import math
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from llm.common import Scratch

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns whose names the operators might use themselves.
CLASH = "gone_id long, key long, contaminated int, n_windows string, copies int, size string, own_hash long, h__ long"


def prose(seed, n, lang=0):
    r = random.Random(seed)
    return " ".join("".join(r.choice(("ka", "lo", "mi", "ru", "te", "sa", "vo")) for _ in range(r.randint(1, 4))) for _ in range(n))


def frame(spark, rows, more=""):
    full = [(i, t, "en", s, len(t or "")) for i, t, s in rows]
    df = spark.createDataFrame(full, SCHEMA)
    for c in filter(None, more.split(", ")):
        name, kind = c.split()
        df = df.withColumn(name, F.lit(7).cast(kind))
    return df


@pytest.fixture(scope="module")
def awkward(spark):
    """Null id, null and empty text, repeated rows, an id with two texts, a very long text, clashing columns."""
    long_text = prose(1, 40_000)
    rows = [(1, prose(2, 60), "a"), (2, prose(2, 60) + " end", "a"), (2, prose(3, 60), "b"), (2, prose(3, 60), "b"), (None, prose(2, 60), None), (3, None, "b"), (4, "", None), (5, long_text, "a"), (6, "word", "b")]
    return frame(spark, rows, CLASH)


def operators(spark, scratch, labels, benchmark):
    from llm import decontaminate, line_dedup, mixing, near_dedup, quality_rules, substring_dedup, token_counts, token_store, toxicity

    from llm import _tokenizer_assets

    net = toxicity.train(["fine text here", "bad text there"], __import__("numpy").array([0, 1]))

    def store(docs):
        token_store.write_ids(docs, scratch.path("w.orc"), _tokenizer_assets.path("word_bpe_49k.json"))
        return token_store.read_index(spark, scratch.path("w.orc"), scratch)

    return {
        "op1": lambda d: substring_dedup.remove_repeats(d, scratch),
        "op2": lambda d: line_dedup.dedup_lines(d, scratch),
        "op4": lambda d: toxicity.score_documents(d, net),
        "op5": lambda d: quality_rules.apply_quality(d, labels, scratch),
        "op6": lambda d: near_dedup.near_duplicates(d, scratch),
        "op7": lambda d: token_counts.count_tokens(d, _tokenizer_assets.path("byte_bpe_50k.json")),
        "op8": store,
        "op9": lambda d: mixing.mix_sources(d, scratch),
        "op10": lambda d: decontaminate.decontaminate(d, benchmark, scratch),
    }


@pytest.mark.parametrize("name", ["op1", "op2", "op4", "op5", "op6", "op7", "op8", "op9", "op10"])
def test_awkward_rows_and_empty_tables(spark, awkward, name):
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    benchmark = spark.createDataFrame([(1, prose(9, 20))], "item_id long, text string")
    run = operators(spark, Scratch(spark, "awkward"), labels, benchmark)[name]
    got = run(awkward).collect()
    assert sorted(str(r["doc_id"]) for r in got) == sorted(str(r["doc_id"]) for r in awkward.select("doc_id").collect())
    assert run(awkward.limit(0)).count() == 0


def test_line_dedup_equals_brute_force(spark):
    from llm.line_dedup import dedup_lines

    r, texts = random.Random(4), []
    pool = [prose(i, r.choice((1, 2, 3, 8, 20))) for i in range(60)]
    for i in range(40):
        lines = []
        for _ in range(r.randint(0, 8)):
            x = r.choice(pool)
            lines.append(x if r.random() < 0.5 else x[:-1] + r.choice("xyz") if r.random() < 0.7 else x + " " + r.choice(pool))
        texts.append("\n".join(lines + [""] * (i % 2)))
    got = {x["doc_id"]: (x["n_lines"], x["n_removed"], x["kept_sha256"]) for x in dedup_lines(frame(spark, [(i, t, "a") for i, t in enumerate(texts)]), Scratch(spark, "lines")).collect()}
    places = {}
    for i, t in enumerate(texts):
        for k, x in enumerate(t.split("\n")):
            if WORD.search(x):
                places.setdefault(x, []).append((i, k))
    names = list(places)
    sets = [{x[j : j + 5] for j in range(len(x) - 4)} or {x} for x in names]
    parent = list(range(len(names)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(names)):
        for b in range(a):
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                parent[root(a)] = root(b)
    groups = {}
    for a, x in enumerate(names):
        groups.setdefault(root(a), []).extend(places[x])
    gone = {p for g in groups.values() for p in sorted(g)[1:]}
    for i, t in enumerate(texts):
        lines = t.split("\n")
        kept = [x for k, x in enumerate(lines) if (i, k) not in gone]
        assert got[i] == (len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())


def test_kept_follows_certified_rules(spark):
    """The chosen rule is recomputed with exact binomial sums over all chains and steps."""
    from llm import quality_rules as Q

    docs, labels = [], []
    for i in range(420):
        good = i % 3 > 0
        text = prose(i, 40) + (" %%%" * (3 + i % 20) if not good and i % 2 else "")
        docs.append((i, text, "a"))
        labels.append((i, int(good), 0))
    got = {r["doc_id"]: r["kept"] for r in Q.apply_quality(frame(spark, docs), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), Scratch(spark, "kept")).collect()}
    share = {i: len(re.findall(r"[#*$%&|<>]", t)) / len(WORD.findall(t)) for i, t, _ in docs}
    chars = {i: sum(map(len, WORD.findall(t))) / len(WORD.findall(t)) for i, t, _ in docs}
    value = {"symbol_share": share, "dup_line_share": dict.fromkeys(share, 0.0), "repeat_share": dict.fromkeys(share, 0.0), "mean_chars": chars}
    n, best = sum(y for _, y, _ in labels), None
    tail = lambda k: sum(math.comb(n, j) * Q.ALPHA**j * (1 - Q.ALPHA) ** (n - j) for j in range(k + 1))
    for c, chain in enumerate(Q.CHAINS):
        for k in range(Q.STEPS):
            out = {i for i in share if any(value[s][i] > Q.SIGNALS[s][k] for s in chain)}
            false, true = sum(y for i, y, _ in labels if i in out), sum(1 - y for i, y, _ in labels if i in out)
            if tail(false) > Q.DELTA / len(Q.CHAINS):
                break
            gain = (true - Q.FALSE_COST * false, -k, -c)
            if gain[0] > 0 and (best is None or gain > best[0]):
                best = gain, out
    assert best is not None and {i for i, k in got.items() if not k} == best[1]


def test_mix_follows_a_queue_served_one_by_one(spark):
    from llm.mixing import mix_sources

    r = random.Random(8)
    docs = [(i, prose(i, r.randint(1, 30)), r.choice("aab") + "x") for i in range(300)]
    rows = mix_sources(frame(spark, docs), Scratch(spark, "queue")).collect()
    budget = sum(x["size"] for x in rows)
    taken = sum(x["taken"] for x in rows)
    assert budget - 60 <= taken <= budget and all(x["taken"] % x["size"] == 0 and x["taken"] <= 3 * x["size"] for x in rows)
    for s in {x["source"] for x in rows}:
        part = [x for x in rows if x["source"] == s]
        assert abs(sum(x["taken"] for x in part) - part[0]["target"]) <= 31
    again = mix_sources(frame(spark, docs[::-1]), Scratch(spark, "queue")).collect()
    assert {(x["doc_id"], x["taken"]) for x in rows} == {(x["doc_id"], x["taken"]) for x in again}


def test_copies_of_alike_rows_add_up(spark):
    from llm.mixing import mix_sources, mixed_documents

    docs = frame(spark, [(1, "one two three", "a"), (1, "one two three", "a"), (2, "four five", "b"), (3, "six", "b")], CLASH)
    total = mix_sources(docs, Scratch(spark, "alike")).agg(F.sum("taken")).first()[0]
    out = mixed_documents(docs, Scratch(spark, "alike"))
    assert out.columns == docs.columns and sum(len(x["text"].split()) for x in out.collect()) == total


def test_places_in_the_files(spark, tmp_path):
    """start is the place in the files, for equal ids too; a few documents are found by id."""
    from llm import _tokenizer_assets

    from llm.token_store import find_documents, read_index, write_ids

    docs = frame(spark, [(5, prose(i, 3 + 7 * i), "a") for i in range(6)] + [(4, "x", "a"), (9, None, "a")])
    scratch, path = Scratch(spark, "places"), f"{tmp_path}/ids.orc"
    write_ids(docs, path, _tokenizer_assets.path("word_bpe_49k.json"))
    files = sorted(str(p) for p in tmp_path.glob("ids.orc/part-*.orc"))
    ids, starts, at = [], [], 0
    for f in files:
        for r in spark.read.orc(f).orderBy("ordinal").collect():
            starts.append((r["doc_id"], at, len(r["ids"]), zlib.crc32(b"".join(x.to_bytes(4, "little") for x in r["ids"]))))
            at += len(r["ids"])
            ids.append(r["doc_id"])
    assert ids == sorted(ids)
    assert sorted(starts) == sorted((r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in read_index(spark, path, scratch).collect())
    assert find_documents(spark, path, [5]).count() == 6


def test_odd_texts_encode_as_the_library_does():
    import pyarrow as pa
    from llm import _tokenizer_assets

    from llm.token_store import IdCache, encode_slice

    cache = IdCache(_tokenizer_assets.path("word_bpe_49k.json"))
    signs = list("abcXYZ  \n\t.,'-%$0123éÉßüñ÷×日本😀\x00\x1ć​ ") + ["<|endoftext|>", "<|STARTOFTEXT|>", "'s", "don't", "the "]
    r = random.Random(3)
    texts = ["".join(r.choice(signs) for _ in range(r.randint(0, 60))) for _ in range(1500)] + ["", "a" * 5000]
    got = encode_slice(pa.array([*texts, None], pa.string()), cache, 1).to_pylist()
    assert got == [cache.tokenizer.encode(t, add_special_tokens=False).ids + [1] for t in [*texts, ""]]


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    """Clean documents, near copies, benchmark passages, and insulting ones, with labels."""
    folder, r = tmp_path_factory.mktemp("corpus"), random.Random(6)
    insults = ["zgrump", "blorkhead", "snivvel"]
    item = prose(900, 20)
    docs = [(i, prose(i, 40), "ab"[i % 2]) for i in range(120)]
    toxic = [(200 + i, " ".join(r.choice(insults) if r.random() < 0.3 else w for w in prose(300 + i, 40).split()), "a") for i in range(60)]
    copies = [(400 + i, docs[i][1] + " tail", "b") for i in range(5)]
    leaks = [(500 + i, prose(600 + i, 15) + " " + item + " " + prose(700 + i, 15), "a") for i in range(4)]
    frame(spark, docs + toxic + copies + leaks).coalesce(2).write.parquet(f"{folder}/documents.parquet")
    labels = [(i, 1, 0) for i, _, _ in docs] + [(i, 1, 1) for i, _, _ in toxic]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return str(folder), [d[0] for d in docs], [d[0] for d in toxic], [d[0] for d in copies], [d[0] for d in leaks]


def test_stages_and_the_whole_chain(spark, corpus):
    import corpus_pipeline as P
    from llm import _tokenizer_assets
    from tokenizers import Tokenizer

    folder, clean, toxic, copies, leaks = corpus
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    stage, scratch = dict(P.STAGES), Scratch(spark, "chain")
    one = scratch.store(stage["toxicity"](spark, docs, folder), "one")
    assert ids(one) == set(clean) | set(copies) | set(leaks) and one.columns == docs.columns
    two = scratch.store(stage["minhash_near_dedup"](spark, one, folder), "two")
    assert ids(two) == set(clean) | set(leaks) and two.columns == docs.columns
    three = scratch.store(stage["benchmark_decontamination"](spark, two, folder), "three")
    assert ids(three) == set(clean) and three.columns == docs.columns
    four = scratch.store(stage["source_mixing"](spark, three, folder), "four")
    assert ids(four) <= set(clean) and four.columns == docs.columns
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = sorted(len(tokenizer.encode(r["text"], add_special_tokens=False).ids) + 1 for r in four.collect())
    assert sorted(r["n_tokens"] for r in P.run(spark, folder).collect()) == want


def test_token_store_hands_python_few_rows_at_once(spark, tmp_path, monkeypatch):
    from llm import token_store
    from llm._tokenizer_assets import path

    seen, make = [], token_store.small_batches
    monkeypatch.setattr(token_store, "small_batches", lambda s, rows: seen.append(rows) or make(s, rows))
    docs = spark.range(1200).selectExpr("id AS doc_id", "concat('word ', id) AS text")
    token_store.write_ids(docs, str(tmp_path / "ids"), path("word_bpe_49k.json"))
    got = token_store.read_index(spark, str(tmp_path / "ids"), token_store.Scratch(spark, "few")).orderBy("doc_id").collect()
    assert [r["start"] for r in got] == [sum(r["n_tokens"] for r in got[:i]) for i in range(1200)] and seen and max(seen) <= 500


def test_words_with_marks_and_capitals_are_encoded_with_others():
    """Marks after a word and Latin-1 capitals cost no text of their own in the library, and ids stay the library's."""
    import pyarrow as pa
    from llm._tokenizer_assets import path

    from llm.token_store import IdCache, encode_slice

    cache, alone = IdCache(path("word_bpe_49k.json")), []
    library = cache.tokenizer

    class Watched:
        def encode_batch_fast(self, texts, add_special_tokens):
            alone.extend(texts)
            return library.encode_batch_fast(texts, add_special_tokens=add_special_tokens)

    cache.tokenizer, cache.checked = Watched(), True
    texts = ["Élan garçonné### Ñandú!! word%%%, maß,... plain", "x&&& É\u0301! I\u0338 don't 5-5"]
    assert encode_slice(pa.array(texts), cache, 1).to_pylist() == [library.encode(t, add_special_tokens=False).ids + [1] for t in texts]
    assert not {"élan", "garçonné", "ñandú", "word", "maß"} & {t.rstrip("#!%,.").lower() for t in alone}
    signs = ["a", "B", "É", "ñ", "×", "I", "İ", "\u0301", "\u0307", "\u0338", "!", "###", ",", "'", "'S", "=", "<", "|", "<|endoftext|>", " ", "\n"]
    r = random.Random(8)
    for left in (signs, signs[:8] + signs[9:16] + signs[19:]):
        odd = ["".join(r.choice(left) for _ in range(r.randint(0, 16))) for _ in range(2000)]
        for k in range(0, 2000, 20):
            assert encode_slice(pa.array(odd[k : k + 20]), cache, 1).to_pylist() == [library.encode(t, add_special_tokens=False).ids + [1] for t in odd[k : k + 20]]
