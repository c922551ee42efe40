"""URL filters by host-suffix and path-prefix expressions [DataFrame functions only].

Every URL is expanded into the expressions that a rule of the list could equal:
for each shape among the rules (labels of the host, characters of the path) the
host's last labels joined to the path's first characters. A short prefix of
the expression's SHA-256 digest is the equi-join key; the full digest then
confirms, and the longest rule wins (by length, then host, then block before allow).

URLs: host and path are judged once for each distinct pair, so a hot host or a
repeated URL costs one row; null URLs and URLs without ``://`` have an empty
host and path. Rows, also repeated ones and null ids, are kept one to one; an
empty table gives no rows. The default verdict is allow: this is a block list.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Hexadecimal digits of the join key.
SHORT = 8
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_path(url: Column) -> tuple[Column, Column]:
    """Host after the first ``://`` up to / ? # or the end, A-Z lowered; path up to ? # or the end."""
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url)))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_table(spark: SparkSession, rules: Sequence[tuple[str, str]]) -> DataFrame:
    """Rules (verdict, host/path) as (short, digest, rule, verdict, host_labels, path_chars, rank columns)."""
    if not rules:
        return spark.createDataFrame([], "rule string, verdict string").transform(_keyed)
    return spark.createDataFrame(list(rules), "verdict string, rule string").transform(_keyed)


def _keyed(rules: DataFrame) -> DataFrame:
    cut = F.locate("/", F.col("rule"))
    host = F.when(cut > 0, F.substring("rule", F.lit(1), cut - 1)).otherwise(F.col("rule"))
    path = F.when(cut > 0, F.substring("rule", cut, F.length("rule"))).otherwise(F.lit(""))
    digest = F.sha2(F.concat(F.translate(host, _UPPER, _LOWER), path), 256)
    return rules.select("rule", "verdict", F.size(F.split(host, r"\.")).alias("labels"), F.length(path).alias("chars"), F.length(host).alias("host_chars"), F.length("rule").alias("rule_chars"), digest.alias("digest"), F.substring(digest, 1, SHORT).alias("short"))


def judge_urls(pages: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """(id, host, path, rule, verdict) for each page.

    The shapes of the rules are read to the driver: pairs of (labels, path
    characters), at most some hundreds however many rules there are. The rules
    are joined without a hint: Catalyst broadcasts them only under its size bound.
    """
    shapes = [(r["labels"], r["chars"]) for r in rules.select("labels", "chars").distinct().collect()]
    host, path = host_path(F.col(url_col))
    seen = pages.select(F.col(id_col), host.alias("host"), path.alias("path"))
    urls = seen.select("host", "path").distinct()
    parts = F.split("host", r"\.")
    expressions = [
        F.when((F.size(parts) >= n) & (F.length("path") >= c), F.concat(F.array_join(F.slice(parts, F.greatest(F.size(parts) - n + 1, F.lit(1)), n), "."), F.substring("path", 1, c)))
        for n, c in shapes
    ]
    tries = F.array_compact(F.array(*expressions)) if expressions else F.array().cast("array<string>")
    digests = urls.select("host", "path", F.explode(F.transform(tries, lambda x: F.sha2(x, 256))).alias("full")).withColumn("short", F.substring("full", 1, SHORT))
    won = F.max(F.struct("rule_chars", "host_chars", (F.col("verdict") == "block").alias("blocks"), "rule", "verdict"))
    verdicts = (
        digests.join(rules.select("short", "digest", "rule", "verdict", "host_chars", "rule_chars"), "short")
        .where(F.col("full") == F.col("digest"))
        .groupBy("host", "path")
        .agg(won.alias("won"))
        .select("host", "path", "won.rule", "won.verdict")
    )
    return seen.join(verdicts, ["host", "path"], "left").select(id_col, "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))
