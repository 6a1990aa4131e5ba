"""Physical choices made where shapes and ranks are known, as no optimizer rule sees the algebra."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.model import Factor, SparseTensor
from coupled_spark.plans.cost import flops_order

#: A factor is broadcast up to this many bytes in memory; beyond, Spark's own join choice stands.
BROADCAST_BYTES = 32 << 20
#: Wide layout keeps generated code under its limits up to this rank.
WIDE_RANK = 40


@dataclass(frozen=True)
class MttkrpPlan:
    """Modes to multiply in order, which of them are broadcast, layout, and modes to sum out early."""

    mode: str
    order: tuple[str, ...]
    broadcast: frozenset[str]
    layout: str
    eager: bool = False


def plan_mttkrp(tensor: SparseTensor, factors: dict[str, Factor], mode: str, layout: str = "auto", mode_order: str | tuple[str, ...] = "auto", eager: bool | str = False, broadcast_bytes: int = BROADCAST_BYTES) -> MttkrpPlan:
    """Small factors first: they join without an exchange while rows are still narrow. ``eager="auto"`` looks whether it pays."""
    others = tensor.others(mode)
    order = tuple(sorted(others, key=lambda m: factors[m].bytes())) if mode_order == "auto" else tuple(mode_order)
    if set(order) != set(others):
        raise ValueError(f"mode order {order} must hold each of {others}")
    rank = factors[order[0]].rank
    chosen = ("wide" if rank <= WIDE_RANK else "arrow") if layout == "auto" else layout
    eager = worth_eager(tensor, mode, order[0]) if eager == "auto" else eager
    return MttkrpPlan(mode, order, frozenset(m for m in order if factors[m].bytes() <= broadcast_bytes), chosen, eager)


def side_of(plan: MttkrpPlan, mode: str, df: DataFrame) -> DataFrame:
    return F.broadcast(df) if mode in plan.broadcast else df


def choose_order(nnz: int, side_nnz: int, lengths: dict[str, int], side_columns: int, mode: str, rank: int) -> str:
    """Which of the two multiplication orders needs fewer operations."""
    args = (nnz, side_nnz, lengths, side_columns, mode, rank)
    return min(("sparse_first", "dense_first"), key=lambda o: flops_order(o, *args))


def worth_eager(tensor: SparseTensor, mode: str, summed: str, most: float = 0.7) -> bool:
    """Whether summing out a mode early leaves few enough rows, by an approximate distinct count."""
    kept = [m for m in tensor.modes if m != summed]
    row = tensor.df.agg(F.approx_count_distinct(F.struct(*kept)).alias("left"), F.count("*").alias("all")).first()
    return bool(row["all"]) and row["left"] / row["all"] < most


def exchanges(df: DataFrame) -> dict[str, int]:
    """Exchanges and joins of the physical plan before it runs, by kind."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: text.count(k) for k in ("Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "ShuffledHashJoin", "CartesianProduct")}


def explain_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
