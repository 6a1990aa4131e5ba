"""Matricized tensor times Khatri-Rao product, by three strategies and four layouts.

``reuse`` carries one running product through the modes and sums once. Joins and
projections fuse into one pipeline, so the running product is never stored: what
is shuffled are coordinates and, last, partial sums by the index of the mode.
``independent`` expands the tensor once for each factor, the first with its values
and the others with ones, and joins the expansions on all indices. ``naive`` builds
the Khatri-Rao product itself, behind a size check.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.model import Factor, SparseTensor
from coupled_spark.operators import algebra
from coupled_spark.plans.planner import MttkrpPlan, plan_mttkrp, side_of


def running_rows(tensor: SparseTensor, factors: dict[str, Factor], plan: MttkrpPlan) -> DataFrame:
    """Wide rows ``idx, f0..`` of the running product, one a nonzero, before they are summed."""
    rank = factors[plan.order[0]].rank
    cols = [f"f{r}" for r in range(rank)]
    rows, left, value = tensor.df, list(tensor.modes), ["val"] * rank
    for step, mode in enumerate(plan.order):
        side = factors[mode].df.select(F.col("idx").alias(mode), *[F.col(c).alias(f"w_{c}") for c in cols])
        made = [(F.col(v) * F.col(f"w_{c}")).alias(c) for v, c in zip(value, cols, strict=True)]
        left.remove(mode)
        rows = rows.join(side_of(plan, mode, side), mode).select(*left, *made)
        value = cols
        if plan.eager and step < len(plan.order) - 1:
            # nonzeros that differ in this mode alone share all products to come
            rows = rows.groupBy(*left).agg(*[F.sum(c).alias(c) for c in cols])
    return rows.withColumnRenamed(plan.mode, "idx")


def sum_rows(rows: DataFrame, rank: int, length: int) -> Factor:
    cols = [f"f{r}" for r in range(rank)]
    return Factor(rows.groupBy("idx").agg(*[F.sum(c).alias(c) for c in cols]), rank, length)


def _reuse_long(tensor: SparseTensor, factors: dict[str, Factor], plan: MttkrpPlan, rank: int) -> Factor:
    running = algebra.expand(tensor, plan.order[0], factors[plan.order[0]])
    for mode in plan.order[1:]:
        running = algebra.penetrate(running, mode, factors[mode])
    summed = algebra.multi_collapse(running, plan.order).df
    return Factor.from_long(summed.select(F.col(plan.mode).alias("idx"), "r", "val"), rank, tensor.length(plan.mode))


def _running_vectors(tensor: SparseTensor, factors: dict[str, Factor], plan: MttkrpPlan) -> DataFrame:
    """Rows ``idx, vec`` of the running product: one vector a nonzero, however many modes are multiplied in."""
    rows, left = tensor.df, list(tensor.modes)
    for step, mode in enumerate(plan.order):
        side = factors[mode].as_array().select(F.col("idx").alias(mode), F.col("vec").alias("w"))
        left.remove(mode)
        product = F.transform("w", lambda w: w * F.col("val")) if step == 0 else F.zip_with("vec", "w", lambda a, b: a * b)
        rows = rows.join(side_of(plan, mode, side), mode).select(*left, product.alias("vec"))
    return rows.select(F.col(plan.mode).alias("idx"), "vec")


def _reuse_array(tensor: SparseTensor, factors: dict[str, Factor], plan: MttkrpPlan, rank: int) -> Factor:
    long = _running_vectors(tensor, factors, plan).select("idx", F.posexplode("vec").alias("r", "val"))
    return Factor.from_long(long.groupBy("idx", "r").agg(F.sum("val").alias("val")), rank, tensor.length(plan.mode))


def _reuse_arrow(tensor: SparseTensor, factors: dict[str, Factor], plan: MttkrpPlan, rank: int) -> Factor:
    """For large ranks: the running vectors of an index are summed in numpy, within each task and then over tasks.

    What the one exchange carries is a vector for each index that a task holds: it
    grows neither with the order nor with how often an index stands in a task.
    """
    schema = "idx long, vec array<double>"
    partial = _running_vectors(tensor, factors, plan).sortWithinPartitions("idx").mapInArrow(_sum_runs(rank), schema)
    summed = partial.repartition("idx").sortWithinPartitions("idx").mapInArrow(_sum_runs(rank), schema)
    return Factor.from_array(summed, rank, tensor.length(plan.mode))


def _sum_runs(rank: int):
    """Sums of the vectors of each run of equal indices, over batch bounds."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carried: tuple[int, np.ndarray] | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            idx = batch.column(0).to_numpy()
            block = batch.column(1).flatten().to_numpy().reshape(-1, rank)
            first = np.flatnonzero(np.concatenate([[True], idx[1:] != idx[:-1]]))
            sums, keys = np.add.reduceat(block, first, axis=0), idx[first]
            if carried is not None:
                if carried[0] == keys[0]:
                    sums[0] += carried[1]
                else:
                    sums, keys = np.vstack([carried[1], sums]), np.concatenate([[carried[0]], keys])
            carried = (int(keys[-1]), sums[-1].copy())  # its run may go on in the next batch
            if len(keys) > 1:
                yield _vector_batch(keys[:-1], sums[:-1], rank)
        if carried is not None:
            yield _vector_batch(np.array([carried[0]]), carried[1][None, :], rank)

    return kernel


def _vector_batch(keys: np.ndarray, sums: np.ndarray, rank: int) -> pa.RecordBatch:
    vectors = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * rank), pa.array(np.ascontiguousarray(sums).ravel()))
    return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), vectors], names=["idx", "vec"])


def _independent(tensor: SparseTensor, factors: dict[str, Factor], mode: str, rank: int) -> Factor:
    """One expanded tensor a factor; they meet on the full index and the rank."""
    others = tensor.others(mode)
    expanded = [algebra.expand(tensor if k == 0 else tensor.binarize(), m, factors[m]).df for k, m in enumerate(others)]
    keys = [*tensor.modes, "r"]
    merged = reduce(lambda a, b: a.join(b.withColumnRenamed("val", "w"), keys).select(*keys, (F.col("val") * F.col("w")).alias("val")), expanded)
    summed = merged.groupBy(mode, "r").agg(F.sum("val").alias("val"))
    return Factor.from_long(summed.select(F.col(mode).alias("idx"), "r", "val"), rank, tensor.length(mode))


def _naive(tensor: SparseTensor, factors: dict[str, Factor], mode: str, rank: int) -> Factor:
    """The Khatri-Rao product of all other factors, joined on the column of the matricized tensor."""
    others = tensor.others(mode)
    dense = [Factor(factors[m].df, rank, tensor.length(m)) for m in others]
    product = reduce(algebra.khatri_rao, dense)
    rows = algebra.matricize(tensor, mode).join(product.df.withColumnRenamed("idx", "col"), "col")
    return sum_rows(rows.select(F.col("row").alias("idx"), *[(F.col("val") * F.col(c)).alias(c) for c in product.columns]), rank, tensor.length(mode))


def mttkrp(tensor: SparseTensor, factors: dict[str, Factor], mode: str, strategy: str = "reuse", layout: str = "auto", mode_order: str | tuple[str, ...] = "auto", eager: bool = False) -> Factor:
    """Rows of the product for every index of ``mode`` that has a nonzero."""
    rank = factors[tensor.others(mode)[0]].rank
    if strategy == "independent":
        return _independent(tensor, factors, mode, rank)
    if strategy == "naive":
        return _naive(tensor, factors, mode, rank)
    if strategy != "reuse":
        raise ValueError(f"unknown strategy {strategy!r}")
    plan = plan_mttkrp(tensor, factors, mode, layout, mode_order, eager)
    if plan.layout == "wide":
        return sum_rows(running_rows(tensor, factors, plan), rank, tensor.length(mode))
    return {"long": _reuse_long, "array": _reuse_array, "arrow": _reuse_arrow}[plan.layout](tensor, factors, plan, rank)
