"""Updates of one factor: the tensor's, by ordering and reuse, and a side matrix's."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.model import CoupledProblem, Factor, FactorSet, SideMatrix, SparseTensor
from coupled_spark.operators import algebra
from coupled_spark.operators.gram import apply_small, gram, hadamard_grams, pinv_small
from coupled_spark.operators.mttkrp import mttkrp, running_rows, sum_rows
from coupled_spark.plans.planner import BROADCAST_BYTES, WIDE_RANK, choose_order, plan_mttkrp


def _near(factor: Factor) -> DataFrame:
    return F.broadcast(factor.df) if factor.bytes() <= BROADCAST_BYTES else factor.df


def side_rows(side: SideMatrix, b: Factor) -> DataFrame:
    """Rows ``idx, f0..`` of Y times B before they are summed by ``idx``."""
    joined = side.df.join(_near(b), F.col("j") == F.col("idx"))
    return joined.select(F.col("i").alias("idx"), *[(F.col("val") * F.col(c)).alias(c) for c in b.columns])


def side_product(side: SideMatrix, b: Factor, length: int) -> Factor:
    return sum_rows(side_rows(side, b), b.rank, length)


def _zeros(tensor: SparseTensor, mode: str, rank: int) -> DataFrame:
    """A zero row for every index: rows without a nonzero stay in the dense factor."""
    return tensor.df.sparkSession.range(tensor.length(mode)).select(F.col("id").alias("idx"), *[F.lit(0.0).alias(f"f{r}") for r in range(rank)])


def right_side(problem: CoupledProblem, factors: FactorSet, mode: str, strategy: str = "reuse", eager: bool = False) -> Factor:
    """M = X(n) H' + sum of Y B, every index present. Tensor rows, side rows and zeros meet before one sum."""
    tensor, rank = problem.tensor, factors.tensor[mode].rank
    if strategy == "reuse" and rank <= WIDE_RANK:
        rows = running_rows(tensor, factors.tensor, plan_mttkrp(tensor, factors.tensor, mode, "wide", eager=eager))
    else:
        rows = mttkrp(tensor, factors.tensor, mode, strategy).df
    parts = [rows, _zeros(tensor, mode, rank)]
    parts += [side_rows(y, factors.side[mode, k]) for k, y in enumerate(problem.sides.get(mode, []))]
    return sum_rows(reduce(DataFrame.unionByName, parts), rank, tensor.length(mode))


def normal_matrix(problem: CoupledProblem, grams: dict, mode: str) -> np.ndarray:
    """V of the normal equations: Gram matrices of the other modes multiplied, those of side factors added."""
    plus = [grams[mode, k] for k in range(len(problem.sides.get(mode, [])))]
    return hadamard_grams({m: grams[m] for m in problem.tensor.modes}, mode, plus)


def all_grams(factors: FactorSet, strategy: str = "auto") -> dict:
    return {k: gram(f, strategy) for k, f in [*factors.tensor.items(), *factors.side.items()]}


def cheaper_order(problem: CoupledProblem, mode: str, rank: int) -> str:
    sides = problem.sides.get(mode, [])
    return choose_order(problem.tensor.nnz(), sum(y.df.count() for y in sides), {m: problem.tensor.length(m) for m in problem.tensor.modes}, sum(y.n_columns for y in sides), mode, rank)


def update_tensor_factor(problem: CoupledProblem, factors: FactorSet, mode: str, grams: dict | None = None, *, strategy: str = "reuse", order: str = "sparse_first", eager: bool = False, product: Factor | None = None) -> Factor:
    """The new factor of one mode. ``product`` may hand in M where it is there already; ``order="auto"`` takes the cheaper one."""
    grams = all_grams(factors) if grams is None else grams
    inverse = pinv_small(normal_matrix(problem, grams, mode))
    if order == "auto":
        order = cheaper_order(problem, mode, factors.tensor[mode].rank)
    if order == "sparse_first":
        return apply_small(product or right_side(problem, factors, mode, strategy, eager), inverse)
    if order != "dense_first":
        raise ValueError(f"unknown order {order!r}")
    tensor, rank = problem.tensor, factors.tensor[mode].rank
    dense = reduce(algebra.khatri_rao, [Factor(factors.tensor[m].df, rank, tensor.length(m)) for m in tensor.others(mode)])
    h = apply_small(dense, inverse)
    rows = algebra.matricize(tensor, mode).join(h.df.withColumnRenamed("idx", "col"), "col").select(F.col("row").alias("idx"), *[(F.col("val") * F.col(c)).alias(c) for c in h.columns])
    parts = [rows, _zeros(tensor, mode, rank)]
    parts += [side_rows(y, apply_small(factors.side[mode, k], inverse)) for k, y in enumerate(problem.sides.get(mode, []))]
    return sum_rows(reduce(DataFrame.unionByName, parts), rank, tensor.length(mode))


def update_matrix_factor(side: SideMatrix, a: Factor, gram_a: np.ndarray | None = None, order: str = "after") -> Factor:
    """B = Y'A (A'A)^+ with the small inverse after the sparse product, or before it."""
    inverse = pinv_small(gram(a) if gram_a is None else gram_a)
    left = apply_small(a, inverse) if order == "before" else a
    joined = side.df.join(_near(left), F.col("i") == F.col("idx")).select(F.col("j").alias("idx"), *[(F.col("val") * F.col(c)).alias(c) for c in a.columns])
    zeros = side.df.sparkSession.range(side.n_columns).select(F.col("id").alias("idx"), *[F.lit(0.0).alias(c) for c in a.columns])
    summed = sum_rows(joined.unionByName(zeros), a.rank, side.n_columns)
    return summed if order == "before" else apply_small(summed, inverse)


def inner(a: Factor, b: Factor) -> float:
    """Sum of products of equal cells."""
    other = b.df.select("idx", *[F.col(c).alias(f"o_{c}") for c in b.columns])
    total = reduce(lambda x, y: x + y, [F.col(c) * F.col(f"o_{c}") for c in a.columns])
    return float(a.df.join(other, "idx").agg(F.coalesce(F.sum(total), F.lit(0.0))).first()[0])


def squared_norm(df: DataFrame) -> float:
    return float(df.agg(F.coalesce(F.sum(F.col("val") * F.col("val")), F.lit(0.0))).first()[0])


def side_loss(side: SideMatrix, a: Factor, b: Factor, gram_a: np.ndarray, gram_b: np.ndarray, norm: float | None = None) -> float:
    norm = squared_norm(side.df) if norm is None else norm
    return norm - 2 * inner(side_product(side, b, a.length), a) + float((gram_a * gram_b).sum())


def objective(problem: CoupledProblem, factors: FactorSet, grams: dict | None = None, *, product: Factor | None = None, norms: dict | None = None) -> dict[str, float]:
    """Squared losses of the tensor and each side matrix, and ``total``, without a residual tensor.

    ``product`` is the last mode's M of the tensor alone, if it is there already.
    """
    grams = all_grams(factors) if grams is None else grams
    tensor, last = problem.tensor, problem.tensor.modes[-1]
    norms = {} if norms is None else norms
    if "tensor" not in norms:
        norms["tensor"] = squared_norm(tensor.df)
    product = product or mttkrp(tensor, factors.tensor, last)
    whole = reduce(lambda a, b: a * b, (grams[m] for m in tensor.modes))
    out = {"tensor": norms["tensor"] - 2 * inner(product, factors.tensor[last]) + float(whole.sum())}
    for mode, k in problem.coupled():
        y = problem.sides[mode][k]
        if (mode, k) not in norms:
            norms[mode, k] = squared_norm(y.df)
        out[f"{mode}/{k}"] = side_loss(y, factors.tensor[mode], factors.side[mode, k], grams[mode], grams[mode, k], norms[mode, k])
    out["total"] = sum(out.values())
    return out
