"""The methods as SQL text over temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from coupled_spark.model import Factor, SparseTensor


def sql_mttkrp(view: str, modes: tuple[str, ...], mode: str, rank: int, factor_views: dict[str, str]) -> str:
    """One statement: the tensor joined with each other mode's wide factor, products summed by the mode."""
    others = [m for m in modes if m != mode]
    products = ", ".join(f"sum(t.val * {' * '.join(f'w{k}.f{r}' for k in range(len(others)))}) AS f{r}" for r in range(rank))
    joins = " ".join(f"JOIN {factor_views[m]} w{k} ON t.{m} = w{k}.idx" for k, m in enumerate(others))
    return f"SELECT t.{mode} AS idx, {products} FROM {view} t {joins} GROUP BY t.{mode}"


def sql_update_rank2(product_view: str, normal_view: str) -> str:
    """A factor from M and the cells a, b, c of a symmetric 2 x 2 V, its inverse written out."""
    return f"""
WITH v AS (SELECT a, b, c, a * c - b * b AS det FROM {normal_view}),
     inv AS (SELECT c / det AS i00, -b / det AS i01, a / det AS i11 FROM v WHERE abs(det) > 1e-12)
SELECT idx, f0 * i00 + f1 * i01 AS f0, f0 * i01 + f1 * i11 AS f1 FROM {product_view} CROSS JOIN inv
"""


def register_views(tensor: SparseTensor, factors: dict[str, Factor], name: str) -> dict[str, str]:
    tensor.df.createOrReplaceTempView(name)
    views = {m: f"{name}_{m}" for m in factors}
    for m, f in factors.items():
        f.df.createOrReplaceTempView(views[m])
    return views


def run_mttkrp(spark: SparkSession, tensor: SparseTensor, factors: dict[str, Factor], mode: str, name: str = "tensor_cells") -> DataFrame:
    views = register_views(tensor, factors, name)
    return spark.sql(sql_mttkrp(name, tensor.modes, mode, next(iter(factors.values())).rank, views))
