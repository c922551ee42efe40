"""The corpus pipeline: five stages, each written as Parquet and read again by the next.

toxicity -> MinHash near-dedup -> benchmark decontamination -> mixing sources
to target weights -> token-id output. All stages but the last return the
columns of ``documents``. A stage's scratch tables go when the next one begins.

Rows, in every stage: null ids and null or empty texts stay (mixing never takes a text without words); repeated rows are
judged alike (near-dedup takes an id for one document); very long texts are read whole; columns of any other name pass
through; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from llm.common import Scratch, table
from llm.decontaminate import drop_contaminated
from llm.mixing import mixed_documents
from llm.near_dedup import keep_representatives
from llm.token_store import read_index, write_ids
from llm.toxicity import keep_clean, train, training_rows

_scratch: dict[str, Scratch] = {}


def _fresh(spark: SparkSession, name: str) -> Scratch:
    """Scratch of a stage; the one before has been written by now, so its scratch is deleted."""
    if (old := _scratch.pop("now", None)) is not None and old.spark is spark:
        old.remove()
    _scratch["now"] = Scratch(spark, f"pipeline-{name}")
    return _scratch["now"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that the toxicity network scores 0.7 or more."""
    _fresh(spark, "toxicity")
    return keep_clean(docs, train(*training_rows(docs, table(spark, sf_dir, "labels"))))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the smallest id of each near-duplicate class."""
    return keep_representatives(docs, _fresh(spark, "near"))


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that hold a passage of the benchmark."""
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"), _fresh(spark, "leaks"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes each document as often as the weighted fair queue serves it."""
    return mixed_documents(docs, _fresh(spark, "mix"))


def store_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes the token ids as ORC and returns the index read back from the files."""
    from llm import _tokenizer_assets

    scratch = _fresh(spark, "tokens")
    write_ids(docs, scratch.path("ids.orc"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=1)
    return read_index(spark, scratch.path("ids.orc"), scratch)


STAGES = [
    ("toxicity", drop_toxic),
    ("minhash_near_dedup", drop_near_duplicates),
    ("benchmark_decontamination", drop_benchmark_leaks),
    ("source_mixing", mix),
    ("token_id_output", store_tokens),
]

#: SQL can express neither the network nor the tokenizer; tests/llm/test_whole.py runs the chain, stage by stage, on planted documents.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; every stage is written and read again."""
    out = Scratch(spark, "pipeline-out")
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = out.store(stage(spark, docs, sf_dir), name)
    return docs
