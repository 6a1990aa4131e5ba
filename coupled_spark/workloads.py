"""The experiment workloads: sweeps over length, density, rank, order, plain fits and Gram strategies.

Every sweep returns run records (workload, method, size, seconds, status). A run is
one coupled sweep over all factors, or one plain sweep, from the same start.
"""

from __future__ import annotations

import math
import os
import statistics
import subprocess
import sys
from collections.abc import Callable, Iterable

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from coupled_spark.functions.start import hash_factor, start
from coupled_spark.model import CoupledProblem, FactorSet, SideMatrix
from coupled_spark.operators.als import sweep
from coupled_spark.operators.baselines import block_sgd, gradient_opt
from coupled_spark.operators.gram import gram
from coupled_spark.operators.mttkrp import mttkrp
from coupled_spark.operators.update import all_grams, update_tensor_factor
from coupled_spark.plans.cost import RunRecord, timed
from coupled_spark.sources import ingest
from coupled_spark.sources.store import stored
from coupled_spark.sources.synth import random_problem

RANK = 10
#: Seconds after which a run counts as out of time.
LIMIT_S = float(os.environ.get("SWEEP_LIMIT_S", 600))


def one_sweep(problem: CoupledProblem, rank: int = RANK, strategy: str = "reuse", gram_strategy: str = "auto") -> int:
    factors = start(problem, rank)
    factors = FactorSet(dict(factors.tensor), dict(factors.side))
    grams = all_grams(factors, gram_strategy)
    sweep(problem, factors, grams, strategy, gram_strategy)
    return problem.tensor.nnz()


def _median(workload: str, method: str, size: float, run: Callable[[], int | None], times: int = 3) -> RunRecord:
    got = [timed(workload, method, size, run) for _ in range(times)]
    got[0].seconds = statistics.median(r.seconds for r in got)
    return got[0]


def methods(problem: CoupledProblem, rank: int = RANK) -> dict[str, Callable[[], int | None]]:
    return {
        "reuse": lambda: one_sweep(problem, rank),
        "block_sgd": lambda: len(block_sgd(problem, rank, blocks=2, epochs=1)[1]),
        "gradient_opt": lambda: len(gradient_opt(problem, rank, max_iter=3)[1]),
    }


def sweep_length(spark: SparkSession, lengths: Iterable[int] = (1_000, 10_000, 100_000)) -> list[RunRecord]:
    """Random cubes of ten nonzeros an index with a square matrix on the first mode; competitors refuse by their own limits."""
    out = []
    for n in lengths:
        p = stored(random_problem(spark, n))
        out += [timed("length", m, n, run, LIMIT_S, spark) for m, run in methods(p).items()]
    return out


def sweep_density(spark: SparkSession, sf_dir: str, percents: Iterable[int] = (1, 10, 50, 100)) -> list[RunRecord]:
    """The order tensor thinned by an arithmetic hash at fixed lengths, the side matrix as much."""
    whole, side, out = ingest.customer_part_month(spark, sf_dir), ingest.customer_nation(spark, sf_dir), []
    for p in percents:
        keep = F.pmod(F.col("customer") * 31 + F.col("part") * 7 + F.col("month"), F.lit(100)) < p
        thin = SideMatrix(side.df.filter(F.pmod(F.col("i") * 31 + F.col("j") * 7, F.lit(100)) < p), side.n_columns)
        problem = stored(CoupledProblem(whole.with_rows(whole.df.filter(keep)), {"customer": [thin]}))
        out += [timed("density", m, p, run, LIMIT_S, spark) for m, run in methods(problem).items()]
    dense = stored(CoupledProblem(ingest.type_nation_month(spark, sf_dir)))  # nearly every cell has a value
    return out + [timed("dense end", m, dense.tensor.density(), run, LIMIT_S, spark) for m, run in methods(dense).items()]


def sweep_rank(spark: SparkSession, sf_dir: str, ranks: Iterable[int] = (10, 20, 40, 80, 160)) -> list[RunRecord]:
    p = stored(CoupledProblem(ingest.customer_part_month(spark, sf_dir), {"customer": [ingest.customer_nation(spark, sf_dir)]}))
    return [timed("rank", m, r, run, LIMIT_S, spark) for r in ranks for m, run in methods(p, r).items()]


def sweep_order(spark: SparkSession, sf_dir: str, orders: Iterable[int] = (3, 4, 5, 6), max_strata: int = 64) -> list[RunRecord]:
    """Orders 3 to 6 without side data; block descent refuses by itself where its strata could not end."""
    out = []
    for n in orders:
        tensor = ingest.customer_part_month(spark, sf_dir) if n == 3 else ingest.higher_order(spark, sf_dir, n)
        p = stored(CoupledProblem(tensor))
        out.append(timed("order", "reuse", n, lambda p=p: one_sweep(p), LIMIT_S, spark))
        out.append(timed("order", "block_sgd", n, lambda p=p: len(block_sgd(p, RANK, blocks=4, epochs=1, max_strata=max_strata)[1]), LIMIT_S, spark))
    return out


def sweep_plain(spark: SparkSession, sf_dirs: Iterable[str]) -> list[RunRecord]:
    """Plain fits by reuse and by independent products with per-row Gram matrices."""
    out = []
    for d in sf_dirs:
        p = stored(CoupledProblem(ingest.customer_part_month(spark, d)))
        n = p.tensor.nnz()
        out.append(_median("plain", "reuse", n, lambda p=p: one_sweep(p)))
        out.append(_median("plain", "independent", n, lambda p=p: one_sweep(p, strategy="independent", gram_strategy="per_row")))
    return out


def sweep_mttkrp(spark: SparkSession, sf_dir: str) -> list[RunRecord]:
    p = stored(CoupledProblem(ingest.customer_part_month(spark, sf_dir)))
    f = start(p, RANK).tensor
    run = lambda s: mttkrp(p.tensor, f, "customer", s).df.write.format("noop").mode("overwrite").save()
    return [_median("mttkrp", s, p.tensor.nnz(), lambda s=s: run(s)) for s in ("reuse", "independent")]


def sweep_ordering(spark: SparkSession, sf_dir: str) -> list[RunRecord]:
    p = stored(CoupledProblem(ingest.type_nation_month(spark, sf_dir)))
    f = start(p, RANK)
    run = lambda o: update_tensor_factor(p, f, "type", order=o).df.write.format("noop").mode("overwrite").save()
    return [_median("ordering", o, p.tensor.nnz(), lambda o=o: run(o)) for o in ("sparse_first", "dense_first")]


def sweep_gram(spark: SparkSession, length: int = 200_000, rank: int = RANK) -> list[RunRecord]:
    f = hash_factor(spark, length, rank, 0)
    return [_median("gram", s, length, lambda s=s: gram(f, s).size) for s in ("native", "per_partition", "per_row", "self_join")]


def sweep_machines(sf_dir: str, cores: Iterable[int] = (1, 2, 4)) -> list[RunRecord]:
    """One sweep in sessions of its own on 1, 2 and 4 cores."""
    code = "import sys, time; sys.path.insert(0, sys.argv[3]); from bench import session; from coupled_spark import workloads as w; from coupled_spark.sources import ingest as g; s = session(sys.argv[1]); p = w.stored(w.CoupledProblem(g.customer_part_month(s, sys.argv[2]))); w.one_sweep(p); t = time.perf_counter(); w.one_sweep(p); print('SECONDS', time.perf_counter() - t)"
    home, out = os.path.dirname(os.path.dirname(os.path.abspath(__file__))), []
    for c in cores:
        said = subprocess.run([sys.executable, "-c", code, str(c), sf_dir, home], capture_output=True, text=True, timeout=900)
        found = [x.split()[1] for x in said.stdout.splitlines() if x.startswith("SECONDS")]
        out.append(RunRecord("machines", "reuse", c, float(found[0]) if found else math.nan, "ok" if found else "failed"))
    return out


def all_sweeps(spark: SparkSession, sf_dir: str) -> list[RunRecord]:
    sizes = [sf_dir.replace("sf0.1", s) for s in ("sf0.001", "sf0.01", "sf0.1")] if sf_dir.endswith("sf0.1") else [sf_dir]
    return [*sweep_length(spark), *sweep_density(spark, sf_dir), *sweep_rank(spark, sf_dir), *sweep_order(spark, sf_dir), *sweep_machines(sf_dir), *sweep_plain(spark, sizes), *sweep_mttkrp(spark, sf_dir), *sweep_ordering(spark, sf_dir), *sweep_gram(spark)]
