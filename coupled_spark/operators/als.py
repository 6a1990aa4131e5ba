"""Alternating least squares for plain and coupled factorizations."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.functions.start import start
from coupled_spark.model import CoupledProblem, Factor, FactorSet, SparseTensor
from coupled_spark.operators import algebra
from coupled_spark.operators.gram import gram
from coupled_spark.operators.update import all_grams, objective, right_side, update_matrix_factor, update_tensor_factor
from coupled_spark.sources.store import commit_factor, stored


@dataclass
class Fit:
    factors: FactorSet
    history: list[dict[str, float]] = field(default_factory=list)
    norms: list[float] | None = None  # column weights of a normalised plain fit

    def history_frame(self, spark: SparkSession) -> DataFrame:
        rows, before = [], None
        for k, h in enumerate(self.history):
            rows.append((k, h["total"], None if before is None else before - h["total"]))
            before = h["total"]
        return spark.createDataFrame(rows, "iter int, loss double, delta double")


def should_stop(losses: list[float], tol: float, max_iter: int) -> bool:
    """After ``max_iter`` sweeps, or when the loss changed by less than ``tol`` relative to the one before."""
    if len(losses) > max_iter:
        return True
    return len(losses) >= 2 and abs(losses[-2] - losses[-1]) < tol * max(1.0, abs(losses[-2]))


def sweep(problem: CoupledProblem, factors: FactorSet, grams: dict, strategy: str = "reuse", gram_strategy: str = "auto", eager: bool = False) -> Factor | None:
    """One round over all factors, in place; the tensor's last product, if nothing was added to it.

    Every new factor is written once, which cuts its lineage and is a place to go
    on from; one new Gram matrix follows each.
    """
    product = None
    for mode in problem.tensor.modes:
        product = commit_factor(right_side(problem, factors, mode, strategy, eager), f"product-{mode}") if mode == problem.tensor.modes[-1] else None
        made = update_tensor_factor(problem, factors, mode, grams, strategy=strategy, eager=eager, product=product)
        factors.tensor[mode] = commit_factor(made, f"factor-{mode}")
        grams[mode] = gram(factors.tensor[mode], gram_strategy)

    def one(key: tuple[str, int]) -> None:
        mode, k = key
        made = update_matrix_factor(problem.sides[mode][k], factors.tensor[mode], grams[mode])
        factors.side[key] = commit_factor(made, f"side-{mode}-{k}")
        grams[key] = gram(factors.side[key], gram_strategy)

    # side factors wait for tensor factors only, never for each other
    if coupled := problem.coupled():
        with ThreadPoolExecutor(max_workers=len(coupled)) as pool:
            list(pool.map(inheritable_thread_target(problem.tensor.df.sparkSession)(one), coupled))
    return None if problem.sides.get(problem.tensor.modes[-1]) else product


def coupled_als(problem: CoupledProblem, rank: int, max_iter: int = 10, tol: float = 1e-6, init: str | FactorSet = "hash", seed: int = 7, strategy: str = "reuse", gram_strategy: str = "auto", eager: bool = False) -> Fit:
    """Fit tensor and side factors together; without side matrices this is the plain fit, unnormalised.

    Tensor and matrices are written once at the start: each update, norm and loss scans them.
    """
    problem = stored(problem)
    factors = start(problem, rank, init, seed)
    factors = FactorSet(dict(factors.tensor), dict(factors.side))
    grams, norms = all_grams(factors, gram_strategy), {}
    fit = Fit(factors, [objective(problem, factors, grams, norms=norms)])
    while not should_stop([h["total"] for h in fit.history], tol, max_iter):
        product = sweep(problem, factors, grams, strategy, gram_strategy, eager)
        fit.history.append(objective(problem, factors, grams, product=product, norms=norms))
    return fit


def cp_als(tensor: SparseTensor, rank: int, max_iter: int = 10, tol: float = 1e-6, init: str | FactorSet = "hash", seed: int = 7, normalize: bool = True, strategy: str = "reuse", gram_strategy: str = "auto") -> Fit:
    """Plain fit; with ``normalize`` every factor has unit columns and the weights stand apart."""
    problem = CoupledProblem(tensor)
    if not normalize:
        return coupled_als(problem, rank, max_iter, tol, init, seed, strategy, gram_strategy)
    problem = stored(problem)
    tensor = problem.tensor
    factors = start(problem, rank, init, seed)
    factors = FactorSet(dict(factors.tensor))
    grams, norms, weights = all_grams(factors, gram_strategy), {}, [1.0] * rank
    fit = Fit(factors, [objective(problem, factors, grams, norms=norms)])
    last = tensor.modes[-1]
    while not should_stop([h["total"] for h in fit.history], tol, max_iter):
        for mode in tensor.modes:
            product = commit_factor(right_side(problem, factors, mode, strategy), f"product-{mode}")
            raw = commit_factor(update_tensor_factor(problem, factors, mode, grams, product=product), f"raw-{mode}")
            if mode == last:  # the loss needs the weights, which the raw factor still carries
                scaled = FactorSet({**factors.tensor, mode: raw})
                loss = objective(problem, scaled, {**grams, mode: gram(raw, gram_strategy)}, product=product, norms=norms)
            unit, weights = algebra.normalize_columns(raw)
            factors.tensor[mode] = commit_factor(unit, f"factor-{mode}")
            grams[mode] = gram(factors.tensor[mode], gram_strategy)
        fit.history.append(loss)
    fit.norms = weights
    return fit


def canonical(factors: FactorSet) -> tuple[FactorSet, list[float]]:
    """Unit columns everywhere in the tensor; a coupled mode's norms go into its side factors, so products stay."""
    out, weights = FactorSet({}, dict(factors.side)), None
    for mode, f in factors.tensor.items():
        unit, norms = algebra.normalize_columns(f)
        out.tensor[mode] = unit
        weights = norms if weights is None else [a * b for a, b in zip(weights, norms, strict=True)]
        for (m, k), b in factors.side.items():
            if m == mode:
                scaled = b.df.select("idx", *[(b.df[c] * float(n)).alias(c) for c, n in zip(b.columns, norms, strict=True)])
                out.side[m, k] = Factor(scaled, b.rank, b.length)
    return out, weights or []


def with_signs(factor: Factor) -> Factor:
    """Columns turned so that the entry of largest size is positive: products of all factors tell no sign of a single column."""
    ends = factor.df.agg(*[f(c).alias(f"{k}_{c}") for c in factor.columns for k, f in (("lo", F.min), ("hi", F.max))]).first()
    turned = [F.col(c) if ends[f"hi_{c}"] is None or ends[f"hi_{c}"] >= -ends[f"lo_{c}"] else (-F.col(c)).alias(c) for c in factor.columns]
    return Factor(factor.df.select("idx", *turned), factor.rank, factor.length)


def rmse(problem: CoupledProblem, losses: dict[str, float]) -> float:
    """Root of the mean squared error over all cells of the tensor, zeros included."""
    cells = np.prod([float(problem.tensor.length(m)) for m in problem.tensor.modes])
    return float(np.sqrt(max(losses["tensor"], 0.0) / cells)) if cells else 0.0


def fit_share(problem: CoupledProblem, losses: dict[str, float]) -> float:
    """1 - |X - model| / |X|."""
    return 1 - float(np.sqrt(max(losses["tensor"], 0.0) / problem.tensor.fro2()))


def factor_match(found: list[np.ndarray], true: list[np.ndarray]) -> float:
    """Mean similarity of matched columns, free of order, sign and scale."""
    score = None
    for f, t in zip(found, true, strict=True):
        c = np.abs((f / np.maximum(np.linalg.norm(f, axis=0), 1e-300)).T @ (t / np.linalg.norm(t, axis=0)))
        score = c if score is None else score * c
    total, left = 0.0, score.copy()
    for _ in range(score.shape[1]):
        i, j = np.unravel_index(left.argmax(), left.shape)
        total += left[i, j]
        left[i, :] = left[:, j] = -1
    return total / score.shape[1]


def to_numpy(factor: Factor) -> np.ndarray:
    """A small factor as an array: for tests and reports."""
    rows = factor.df.orderBy("idx").select(*factor.columns).collect()
    return np.array([list(r) for r in rows]).reshape(-1, factor.rank)
