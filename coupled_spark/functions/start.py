"""Starting factors: portable dyadic values, or seeded random ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.model import CoupledProblem, Factor, FactorSet

SIDE_SLOT = 10


def dyadic(idx: Column, slot: int, r: int) -> Column:
    """A multiple of 1/32 in (0, 1] by integer arithmetic alone, the same in any SQL engine."""
    i = F.pmod(idx, F.lit(997))
    return (F.pmod(i * i * (r + 1) + i * (2 * slot + 3) + (7 * r + slot), F.lit(31)) + 1).cast("double") / 32


def dyadic_sql(idx: str, slot: int, r: int) -> str:
    i = f"(({idx}) % 997)"
    return f"(CAST(({i} * {i} * {r + 1} + {i} * {2 * slot + 3} + {7 * r + slot}) % 31 + 1 AS DOUBLE) / 32)"


def hash_factor(spark: SparkSession, length: int, rank: int, slot: int) -> Factor:
    rows = spark.range(length).select(F.col("id").alias("idx"), *[dyadic(F.col("id"), slot, r).alias(f"f{r}") for r in range(rank)])
    return Factor(rows, rank, length)


def key_factor(keys: DataFrame, key: str, rank: int, slot: int) -> Factor:
    """The portable values for the keys that a table holds: one row a key, nulls left out."""
    idx = keys.select(F.col(key).cast("long").alias("idx")).filter("idx IS NOT NULL").distinct()
    rows = idx.select("idx", *[dyadic(F.col("idx"), slot, r).alias(f"f{r}") for r in range(rank)])
    return Factor(rows, rank, keys.count())


def random_factor(spark: SparkSession, length: int, rank: int, seed: int) -> Factor:
    """Uniform values from a hash of index, column and seed, so that a lost task redraws the same ones."""
    unit = lambda r: F.pmod(F.xxhash64("id", F.lit(r), F.lit(seed)), F.lit(1 << 40)).cast("double") / float(1 << 40)
    return Factor(spark.range(length).select(F.col("id").alias("idx"), *[unit(r).alias(f"f{r}") for r in range(rank)]), rank, length)


def start(problem: CoupledProblem, rank: int, init: str | FactorSet = "hash", seed: int = 7) -> FactorSet:
    """``hash`` for portable values, ``random`` for seeded ones, or factors to go on from."""
    if isinstance(init, FactorSet):
        return init
    if init not in ("hash", "random"):
        raise ValueError(f"unknown init {init!r}")
    spark, tensor = problem.tensor.df.sparkSession, problem.tensor
    out = FactorSet({})
    for slot, mode in enumerate(tensor.modes):
        n = tensor.length(mode)
        out.tensor[mode] = hash_factor(spark, n, rank, slot) if init == "hash" else random_factor(spark, n, rank, seed * 1000 + slot)
    for mode, k in problem.coupled():
        slot, n = SIDE_SLOT + tensor.modes.index(mode) + 10 * k, problem.sides[mode][k].n_columns
        out.side[mode, k] = hash_factor(spark, n, rank, slot) if init == "hash" else random_factor(spark, n, rank, seed * 1000 + slot)
    return out
