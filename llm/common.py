"""What the operators share: the scratch store, table access and column idioms."""

from __future__ import annotations

import atexit
import gc
import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Separators of words, as a Java/RE2 character class.
BLANK = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

_own: dict[str, str] = {}
_sent: set[str] = set()


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the session names in spark.checkpoint.dir; a folder of our own only where that is unset (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own:
        folder = tempfile.TemporaryDirectory(prefix="llm-scratch-")
        atexit.register(folder.cleanup)
        _own[app] = folder.name
    return "file://" + _own[app]


def ship(spark: SparkSession) -> None:
    """Send this package's modules to the Python workers, once for each application."""
    app = spark.sparkContext.applicationId
    if app in _sent:
        return
    home = Path(__file__).resolve().parent
    folder = tempfile.TemporaryDirectory(prefix="llm-modules-")  # executors fetch it from the driver while the application lives
    atexit.register(folder.cleanup)
    name = f"{os.path.realpath(folder.name)}/{home.name}-{app}.zip"
    with zipfile.ZipFile(name, "w") as out:
        for f in sorted(home.glob("*.py")):
            out.write(f, f"{home.name}/{f.name}")
    spark.sparkContext.addPyFile(name)
    _sent.add(app)


class Scratch:
    """Written tables that cut lineage and survive lost executors.

    A stored table is Parquet in the shared folder, so a lost executor costs
    only the tasks it was running. ``drop`` deletes tables that are no longer
    read and lets the driver's collector free the shuffle files of plans that
    nobody holds any more.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root, self.paths = spark, f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}", {}

    def path(self, label: str) -> str:
        return f"{self.root}/{label}"

    def store(self, df: DataFrame, label: str) -> DataFrame:
        conf, name = self.spark.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
        before = conf.get(name, None)
        conf.set(name, "true")  # nothing reads the shuffles of a written table again: they go with it, without waiting for a collector
        try:
            df.write.mode("overwrite").option("compression", "zstd").parquet(self.path(label))
        finally:
            conf.unset(name) if before is None else conf.set(name, before)
        self.paths[label] = df.schema
        return self.spark.read.schema(df.schema).parquet(self.path(label))

    def drop(self, *labels: str) -> None:
        jvm = self.spark.sparkContext._jvm
        conf = self.spark.sparkContext._jsc.hadoopConfiguration()
        for label in labels:
            p = jvm.org.apache.hadoop.fs.Path(self.path(label))
            p.getFileSystem(conf).delete(p, True)
        self.free()

    def remove(self) -> None:
        """Delete everything that was stored here."""
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.root)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        self.free()

    def free(self) -> None:
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()


@contextmanager
def small_batches(spark: SparkSession, rows: int = 500) -> Iterator[None]:
    """Plans stored inside hand Python few rows at once: for rows that carry whole texts or sets twice."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def free_names(docs: DataFrame, *bases: str) -> list[str]:
    """Column names like the bases that docs doesn't have (letter case aside)."""
    taken, out = {c.lower() for c in docs.columns}, []
    for name in bases:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def count_of(pattern: str, text: Column) -> Column:
    """Characters of text that match a one-character class."""
    return (F.length(text) - F.length(F.regexp_replace(text, pattern, ""))).cast("long")


def words_of(text: Column) -> Column:
    """Array of the words of a text; null and blank texts have none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANK + "+"), lambda w: w != "")
