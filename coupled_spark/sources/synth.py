"""Generated problems: random cubes of any length, and planted factors to recover."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from coupled_spark.model import CoupledProblem, SideMatrix, SparseTensor


def _draw(modulus: int, stream: int, seed: int) -> Column:
    return F.pmod(F.xxhash64("id", F.lit(stream), F.lit(seed)), F.lit(modulus))


def random_problem(spark: SparkSession, length: int, nnz: int | None = None, side_nnz: int | None = None, order: int = 3, seed: int = 1) -> CoupledProblem:
    """A random cube with ten nonzeros an index, and a square first-mode matrix with a hundredth of ``length``.

    Cells are hashes of a row number: generated where they are needed, in any number.
    """
    nnz = 10 * length if nnz is None else nnz
    modes = tuple(f"m{k}" for k in range(order))
    rows = spark.range(nnz).select(*[_draw(length, k, seed).alias(m) for k, m in enumerate(modes)], (_draw(50, 99, seed) + 1).cast("double").alias("v"))
    tensor = SparseTensor.from_frame(rows, modes, "v", lengths=dict.fromkeys(modes, length))
    side_nnz = length // 100 if side_nnz is None else side_nnz
    if not side_nnz:
        return CoupledProblem(tensor)
    side = spark.range(side_nnz).select(_draw(length, 11, seed).alias("i"), _draw(length, 12, seed).alias("j"), F.lit(1.0).alias("val")).distinct()
    return CoupledProblem(tensor, {"m0": [SideMatrix(side, length)]})


def planted(spark: SparkSession, shape: tuple[int, ...], rank: int, side_columns: dict[int, int], noise: float = 0.0, seed: int = 3, seasonal: bool = False) -> tuple[CoupledProblem, list[np.ndarray]]:
    """A small dense problem made from known factors; with ``seasonal`` the last mode has a summer spike and a flat concept."""
    rng = np.random.default_rng(seed)
    # every index belongs to one concept above all, so that the concepts can be told apart
    factors = [0.02 + (0.5 + rng.random((n, rank))) * (np.arange(rank) == rng.permutation(np.arange(n) % rank)[:, None]) for n in shape]
    if seasonal:
        month = np.arange(shape[-1])
        factors[-1][:, 0] = np.where(np.isin(month % 12, (5, 6, 7)), 1.0, 0.05)
        factors[-1][:, 1] = 0.5
    letters = "abcdef"[: len(shape)]
    cube = np.einsum(",".join(f"{x}r" for x in letters) + "->" + letters, *factors)
    cube = cube + noise * cube.std() * rng.standard_normal(cube.shape)
    modes = tuple(f"m{k}" for k in range(len(shape)))
    at = np.indices(shape).reshape(len(shape), -1).T
    rows = [(*map(int, p), float(v)) for p, v in zip(at, cube.ravel(), strict=True)]
    tensor = SparseTensor(spark.createDataFrame(rows, ", ".join(f"{m} long" for m in modes) + ", val double").filter("val <> 0"), modes, dict(zip(modes, shape, strict=True)))
    sides = {}
    for mode, columns in side_columns.items():
        y = factors[mode] @ (rng.random((columns, rank)) + 0.05).T
        cells = [(i, j, float(y[i, j])) for i in range(shape[mode]) for j in range(columns)]
        sides[modes[mode]] = [SideMatrix(spark.createDataFrame(cells, "i long, j long, val double"), columns)]
    return CoupledProblem(tensor, sides), factors
