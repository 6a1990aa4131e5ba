"""Gram matrices of tall factors and the small matrices made of them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.model import Factor

#: Up to this rank the sums of products of columns stay in generated code.
NATIVE_RANK = 12


def gram_frame(factor: Factor, strategy: str = "per_partition") -> DataFrame:
    """``p, q, val`` of the factor's Gram matrix.

    ``per_partition`` accumulates one R x R matrix a task and sends that alone;
    ``per_row`` makes R x R rows of every row and leaves it to partial sums;
    ``self_join`` joins the long layout with itself; ``native`` sums products of
    columns, which is per-partition too, as an aggregate without keys.
    """
    rank = factor.rank
    if strategy == "native":
        pairs = [(p, q) for p in range(rank) for q in range(p, rank)]
        row = factor.df.agg(*[F.sum(F.col(f"f{p}") * F.col(f"f{q}")).alias(f"g{p}_{q}") for p, q in pairs])
        cells = F.array(*[F.struct(F.lit(p).alias("p"), F.lit(q).alias("q"), F.coalesce(F.col(f"g{min(p, q)}_{max(p, q)}"), F.lit(0.0)).alias("val")) for p in range(rank) for q in range(rank)])
        return row.select(F.inline(cells))
    if strategy == "per_row":
        cells = F.array(*[F.struct(F.lit(p).alias("p"), F.lit(q).alias("q"), (F.col(f"f{p}") * F.col(f"f{q}")).alias("val")) for p in range(rank) for q in range(rank)])
        return factor.df.select(F.inline(cells)).groupBy("p", "q").agg(F.sum("val").alias("val"))
    if strategy == "self_join":
        a = factor.as_long().select("idx", F.col("r").alias("p"), F.col("val").alias("a"))
        b = factor.as_long().select("idx", F.col("r").alias("q"), F.col("val").alias("b"))
        return a.join(b, "idx").groupBy("p", "q").agg(F.sum(F.col("a") * F.col("b")).alias("val"))
    if strategy != "per_partition":
        raise ValueError(f"unknown strategy {strategy!r}")

    def accumulate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((rank, rank))
        for batch in batches:
            block = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns], axis=1)
            total += block.T @ block
        p, q = np.divmod(np.arange(rank * rank), rank)
        yield pa.RecordBatch.from_arrays([pa.array(p, pa.int32()), pa.array(q, pa.int32()), pa.array(total.ravel())], names=["p", "q", "val"])

    partial = factor.df.select(*factor.columns).mapInArrow(accumulate, "p int, q int, val double")
    return partial.groupBy("p", "q").agg(F.sum("val").alias("val"))


def gram(factor: Factor, strategy: str = "auto") -> np.ndarray:
    """The Gram matrix on the driver: R x R numbers, whatever the length."""
    if strategy == "auto":
        strategy = "native" if factor.rank <= NATIVE_RANK else "per_partition"
    out = np.zeros((factor.rank, factor.rank))
    for r in gram_frame(factor, strategy).collect():
        out[r.p, r.q] = r.val
    return out


def hadamard_grams(grams: dict[str, np.ndarray], skip: str, plus: list[np.ndarray] | tuple[np.ndarray, ...] = ()) -> np.ndarray:
    """Element-wise product over all modes but one, plus Gram matrices of side factors."""
    used = [g for m, g in grams.items() if m != skip]
    out = np.ones_like(next(iter(grams.values())))
    for g in used:
        out = out * g
    return out + sum(plus, np.zeros_like(out))


def pinv_small(v: np.ndarray) -> np.ndarray:
    """Pseudo-inverse of a symmetric R x R matrix, with a cutoff relative to its size."""
    return np.linalg.pinv(v, rcond=max(len(v), 1) * np.finfo(float).eps, hermitian=True)


def apply_small(m: Factor, small: np.ndarray) -> Factor:
    """Every row times an R x R matrix: literals in a projection for small ranks, Arrow batches above."""
    rank = small.shape[1]
    if m.rank <= NATIVE_RANK:
        made = []
        for q in range(rank):
            total = F.lit(0.0)
            for p in range(m.rank):
                total = total + F.col(f"f{p}") * F.lit(float(small[p, q]))
            made.append(total.alias(f"f{q}"))
        return Factor(m.df.select("idx", *made), rank, m.length)

    def multiply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            block = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns[1:]], axis=1) @ small
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(np.ascontiguousarray(block[:, q])) for q in range(rank)]], names=["idx", *[f"f{q}" for q in range(rank)]])

    schema = "idx long, " + ", ".join(f"f{q} double" for q in range(rank))
    return Factor(m.df.select("idx", *m.columns).mapInArrow(multiply, schema), rank, m.length)


def pinv_tall(factor: Factor) -> Factor:
    """Rows of the transposed pseudo-inverse of a tall matrix, through its Gram matrix alone."""
    return apply_small(factor, pinv_small(gram(factor)))
