"""Generators: uniform random, skewed and grid graphs, and weight laws; all draws are portable hashes of (seed, slot, level)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.layout import portable_hash


def gnm(spark: SparkSession, n: int, m: int, seed: int = 1, slots: DataFrame | None = None) -> DataFrame:
    """m uniform pairs of n nodes; slots (id) are drawn for instead of 0 to m - 1."""
    slot = F.col("id")
    return (spark.range(m) if slots is None else slots).select((portable_hash(F.lit(seed), slot, F.lit(0)) % n).alias("src"), (portable_hash(F.lit(seed), slot, F.lit(1)) % n).alias("dst"), slot.alias("slot"))


def rmat(spark: SparkSession, levels: int, m: int, a: float = 0.45, b: float = 0.22, c: float = 0.22, seed: int = 1, slots: DataFrame | None = None) -> DataFrame:
    """m pairs of 2^levels nodes, or one for each of the slots (id); each level draws a quadrant with shares a, b, c and the rest."""
    src = dst = F.lit(0).cast("long")
    for level in range(levels):
        u = portable_hash(F.lit(seed), F.col("id"), F.lit(level)) / F.lit(2.0**32)
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1).otherwise(0)
    return (spark.range(m) if slots is None else slots).select(src.alias("src"), dst.alias("dst"), F.col("id").alias("slot"))


def grid(spark: SparkSession, rows: int, cols: int, drop: float = 0.1, seed: int = 1, cells: DataFrame | None = None) -> DataFrame:
    """Four-neighbour grid, on cells (id) where they are given (those numbered beyond the grid are left out); each edge is dropped with probability drop."""
    cell = F.col("id")
    right = F.when(cell % cols != cols - 1, cell + 1)
    down = F.when(cell < (rows - 1) * cols, cell + cols)
    cells = spark.range(rows * cols) if cells is None else cells.where(cell < rows * cols)
    edges = cells.select(cell.alias("src"), F.explode(F.array(F.struct(right.alias("dst"), F.lit(0).alias("way")), F.struct(down.alias("dst"), F.lit(1).alias("way")))).alias("x"))
    edges = edges.select("src", "x.dst", (2 * F.col("src") + F.col("x.way")).alias("slot")).where("dst is not null")
    return edges.where(portable_hash(F.lit(seed), F.col("slot")) / F.lit(2.0**32) >= drop)


def weight_uniform(slot: Column, seed: int = 7) -> Column:
    """Uniform on (0, 1)."""
    return (portable_hash(F.lit(seed), slot) + 1) / F.lit(2.0**32 + 1)


def weight_power(slot: Column, alpha: float = 1.287, w_min: float = 0.005, mirror: bool = False, seed: int = 7) -> Column:
    """Power law on [w_min, 1) by inverting its distribution; mirrored at 1 on request."""
    e = 1 - alpha
    w = F.pow(F.lit(w_min**e) + weight_uniform(slot, seed) * F.lit(1 - w_min**e), F.lit(1 / e))
    return F.greatest(1 - w, F.lit(1e-9)) if mirror else w
