"""What the reuse method is compared with: block-wise stochastic descent and all-at-once gradients.

The independent-products and materialised-product baselines are strategies of
``mttkrp``, the per-row Gram matrix one of ``gram_frame``, the rejected order one of
``update_tensor_factor``.
"""

from __future__ import annotations

from functools import reduce
from itertools import product as cartesian

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from coupled_spark.functions.start import start
from coupled_spark.model import CoupledProblem, Factor, FactorSet, SparseTensor
from coupled_spark.operators.als import to_numpy
from coupled_spark.operators.mttkrp import mttkrp
from coupled_spark.operators.update import all_grams, normal_matrix, objective, right_side, side_rows, sum_rows
from coupled_spark.sources.store import commit


def n_strata(order: int, blocks: int) -> int:
    return blocks ** (order - 1)


def block_of(mode: str, blocks: int) -> Column:
    return F.pmod(F.col(mode), F.lit(blocks))


def block_strata(tensor: SparseTensor, blocks: int) -> DataFrame:
    """Every nonzero with ``block`` (its first mode's) and ``stratum``, the shifts of the other blocks against it.

    Blocks of one stratum share no index in any mode, so they can be worked on at once.
    """
    first = block_of(tensor.modes[0], blocks)
    stratum = F.lit(0).cast("long")
    for m in tensor.modes[1:]:
        stratum = stratum * blocks + F.pmod(block_of(m, blocks) - first, F.lit(blocks))
    return tensor.df.select(*tensor.modes, "val", first.alias("block"), stratum.alias("stratum"))


def independent_batches(own: np.ndarray) -> list[np.ndarray]:
    """Cells (rows of factor row numbers) in batches in which no factor row stands twice.

    A cell comes one batch after the last cell that shares a row with it, so batches in
    turn give what the cells in turn give.
    """
    last, level = [0] * (int(own.max(initial=-1)) + 1), np.empty(len(own), dtype=np.int64)
    for k, cell in enumerate(own.tolist()):
        level[k] = now = 1 + max(map(last.__getitem__, cell))
        for i in cell:
            last[i] = now
    order = np.argsort(level, kind="stable")
    return np.split(order, np.flatnonzero(np.diff(level[order])) + 1) if len(order) else []


def descend(values: np.ndarray, own: np.ndarray, val: np.ndarray, step: float) -> None:
    """One step a cell on the factor rows ``own`` of ``values``, in place."""
    for batch in independent_batches(own):
        x = values[own[batch]]  # cell, mode, rank
        gap = val[batch] - x.prod(axis=1).sum(axis=1)
        others = np.stack([np.delete(x, k, axis=1).prod(axis=1) for k in range(x.shape[1])], axis=1)
        scale = 1.0 + (others**2).sum(axis=(1, 2))  # a step that no large row can overshoot
        values[own[batch]] += (step * gap / scale)[:, None, None] * others


def _sgd(order: int, rank: int, step: float):
    """Descent over the cells of one block and the side cells beside it, on local factor rows."""

    def run(cells: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        values = np.stack(rows["vec"].to_numpy()) if len(rows) else np.zeros((0, rank))
        part, idx = rows["part"].to_numpy(), rows["idx"].to_numpy()
        for kind, parts in enumerate([[*range(order)], [0, order]]):
            mine = cells[cells["kind"] == kind]
            if not len(mine):
                continue
            at, own = np.stack(mine["at"].to_numpy()), np.empty((len(mine), len(parts)), dtype=np.int64)
            for k, p in enumerate(parts):
                here = np.flatnonzero(part == p)
                own[:, k] = pd.Series(here, index=idx[here]).reindex(at[:, k], fill_value=-1)
            known = (own >= 0).all(axis=1)
            descend(values, own[known], mine["val"].to_numpy()[known], step)
        return pd.DataFrame({"part": rows["part"], "idx": rows["idx"], "vec": list(values)})

    return run


def block_sgd(problem: CoupledProblem, rank: int, blocks: int = 2, epochs: int = 2, step: float = 0.5, init: str | FactorSet = "hash", max_strata: int = 256) -> tuple[FactorSet, list[dict]]:
    """Stratified descent: one task a block, factor blocks dealt anew for every stratum.

    Returns the factors and, by epoch, loss, strata and factor rows moved. More than
    one coupled mode, or a coupled problem over order 3, is refused, as is a number of
    strata that could not end; strata grow as blocks^(order - 1).
    """
    tensor, order = problem.tensor, problem.tensor.order
    coupled = problem.coupled()
    if coupled and (order > 3 or coupled != [(tensor.modes[0], 0)]):
        raise ValueError("block descent takes one matrix, on the first mode of a tensor of order 3")
    if n_strata(order, blocks) > max_strata:
        raise ValueError(f"{n_strata(order, blocks)} strata are over the limit of {max_strata}")
    factors = start(problem, rank, init)
    names = [*tensor.modes, *(["side"] if coupled else [])]
    lengths = [tensor.length(m) for m in tensor.modes] + ([problem.sides[tensor.modes[0]][0].n_columns] if coupled else [])
    all_factors = [factors.tensor[m] for m in tensor.modes] + ([factors.side[coupled[0]]] if coupled else [])
    rows = reduce(DataFrame.unionByName, [f.as_array().select(F.lit(p).alias("part"), "idx", "vec") for p, f in enumerate(all_factors)])
    rows = commit(rows, "sgd-rows")
    cells = block_strata(tensor, blocks).select(F.lit(0).alias("kind"), "block", "stratum", F.array(*tensor.modes).alias("at"), "val")
    if coupled:
        y = problem.sides[tensor.modes[0]][0].df
        side = y.select(F.lit(1).alias("kind"), F.pmod("i", F.lit(blocks)).alias("block"), F.pmod(F.pmod("j", F.lit(blocks)) - F.pmod("i", F.lit(blocks)), F.lit(blocks)).alias("stratum"), F.array("i", "j").alias("at"), "val")
    work, history = _sgd(order, rank, step), []

    def current() -> FactorSet:
        made = [Factor.from_array(rows.filter(F.col("part") == p).select("idx", "vec"), rank, n) for p, n in enumerate(lengths)]
        return FactorSet(dict(zip(tensor.modes, made, strict=False)), {coupled[0]: made[order]} if coupled else {})

    for epoch in range(epochs):
        moved = 0
        for s, shifts in enumerate(cartesian(range(blocks), repeat=order - 1)):
            all_shifts = [0, *shifts] + ([s % blocks] if coupled else [])
            shift = reduce(lambda acc, p: acc.when(F.col("part") == p, F.lit(all_shifts[p])), range(1, len(all_shifts)), F.when(F.col("part") == 0, F.lit(0)))
            dealt = rows.withColumn("block", F.pmod(F.pmod("idx", F.lit(blocks)) - shift, F.lit(blocks)))
            mine = cells.filter(F.col("stratum") == s)
            if coupled and s < blocks:
                mine = mine.unionByName(side.filter(F.col("stratum") == s))
            out = mine.groupBy("block").cogroup(dealt.groupBy("block")).applyInPandas(lambda a, b: work(a, b), "part int, idx long, vec array<double>")
            rows = commit(out, "sgd-rows")
            moved += sum(lengths)
        history.append({"epoch": epoch, "loss": objective(problem, current())["total"], "strata": n_strata(order, blocks), "rows_moved": moved, "modes": names})
    return current(), history


def gradient_frames(problem: CoupledProblem, factors: FactorSet) -> dict:
    """Half the gradient of the squared objective: A V - M by mode, B G - Y'A by side matrix, as frames."""
    grams, out = all_grams(factors), {}
    for mode in problem.tensor.modes:
        a, v = factors.tensor[mode], normal_matrix(problem, grams, mode)
        out[mode] = _minus(a, v, right_side(problem, factors, mode))
    for mode, k in problem.coupled():
        y, a, b = problem.sides[mode][k], factors.tensor[mode], factors.side[mode, k]
        flipped = type(y)(y.transpose(), a.length)
        zeros = b.df.select("idx", *[F.lit(0.0).alias(c) for c in b.columns])
        out[mode, k] = _minus(b, grams[mode], sum_rows(side_rows(flipped, a).unionByName(zeros), b.rank, b.length))
    return out


def _minus(a: Factor, small: np.ndarray, m: Factor) -> Factor:
    """A times a small matrix, minus M, cell by cell."""
    other = m.df.select("idx", *[F.col(c).alias(f"m_{c}") for c in m.columns])
    made = []
    for q in range(a.rank):
        total = reduce(lambda x, y: x + y, [F.col(f"f{p}") * F.lit(float(small[p, q])) for p in range(a.rank)])
        made.append((total - F.col(f"m_f{q}")).alias(f"f{q}"))
    return Factor(a.df.join(other, "idx").select("idx", *made), a.rank, a.length)


def gradient_opt(problem: CoupledProblem, rank: int, max_iter: int = 20, init: str | FactorSet = "hash", max_cells: int = 2_000_000) -> tuple[dict, list[float]]:
    """All factors at once by gradient descent with backtracking, on one machine.

    Refuses what a single machine could not hold: more than ``max_cells`` nonzeros
    and factor cells.
    """
    tensor = problem.tensor
    cells = tensor.nnz() + rank * sum(tensor.length(m) for m in tensor.modes)
    if cells > max_cells:
        raise MemoryError(f"{cells} cells are over what one machine is given ({max_cells})")
    got = tensor.df.select(*tensor.modes, "val").toArrow()
    at, val = [got.column(m).to_numpy() for m in tensor.modes], got.column("val").to_numpy()
    sides = {k: problem.sides[k[0]][k[1]].df.select("i", "j", "val").toArrow() for k in problem.coupled()}
    sides = {k: tuple(t.column(c).to_numpy() for c in ("i", "j", "val")) for k, t in sides.items()}
    first = start(problem, rank, init)
    x = {m: to_numpy(first.tensor[m]) for m in tensor.modes} | {k: to_numpy(first.side[k]) for k in sides}

    def loss(x: dict) -> float:
        rows = reduce(lambda a, b: a * b, [x[m][i] for m, i in zip(tensor.modes, at, strict=True)])
        whole = reduce(lambda a, b: a * b, [x[m].T @ x[m] for m in tensor.modes])
        out = (val**2).sum() - 2 * (val * rows.sum(axis=1)).sum() + whole.sum()
        for k, (i, j, v) in sides.items():
            a, b = x[k[0]], x[k]
            out += (v**2).sum() - 2 * (v * (a[i] * b[j]).sum(axis=1)).sum() + ((a.T @ a) * (b.T @ b)).sum()
        return float(out)

    def gradient(x: dict) -> dict:
        g = {}
        for n, m in enumerate(tensor.modes):
            rows = val[:, None] * reduce(lambda a, b: a * b, [x[o][i] for k, (o, i) in enumerate(zip(tensor.modes, at, strict=True)) if k != n])
            right = np.stack([np.bincount(at[n], rows[:, r], len(x[m])) for r in range(rank)], axis=1)
            v = reduce(lambda a, b: a * b, [x[o].T @ x[o] for o in tensor.modes if o != m])
            g[m] = x[m] @ v - right
        for k, (i, j, v) in sides.items():
            a, b = x[k[0]], x[k]
            g[k[0]] = g[k[0]] + a @ (b.T @ b) - np.stack([np.bincount(i, v * b[j, r], len(a)) for r in range(rank)], axis=1)
            g[k] = b @ (a.T @ a) - np.stack([np.bincount(j, v * a[i, r], len(b)) for r in range(rank)], axis=1)
        return g

    history, step = [loss(x)], 1.0
    for _ in range(max_iter):
        g = gradient(x)
        size = sum(float((v**2).sum()) for v in g.values())
        step *= 4
        while step > 1e-18:
            tried = {k: x[k] - step * g[k] for k in x}
            now = loss(tried)
            if now <= history[-1] - 1e-4 * step * size:
                break
            step /= 2
        else:
            break
        x = tried
        history.append(now)
    return x, history


def mttkrp_difference(tensor: SparseTensor, factors: dict[str, Factor], mode: str, a: dict, b: dict) -> DataFrame:
    """Rows in which two ways to the same product differ: none, if both are right."""
    left, right = mttkrp(tensor, factors, mode, **a).as_long(), mttkrp(tensor, factors, mode, **b).as_long()
    return left.exceptAll(right).unionByName(right.exceptAll(left))
