import numpy as np
import pytest
from helpers import dense, dense_factor, factor_of, tensor_of

from coupled_spark.model import CoupledProblem, FactorSet, SideMatrix
from coupled_spark.operators.als import canonical, coupled_als, cp_als, factor_match, fit_share, rmse, should_stop, to_numpy
from coupled_spark.operators.baselines import block_sgd, block_strata, descend, gradient_frames, gradient_opt, independent_batches, n_strata
from coupled_spark.operators.update import all_grams, objective, update_matrix_factor, update_tensor_factor
from coupled_spark.sources.store import load_factors, save_factors
from coupled_spark.sources.synth import planted, random_problem

rng = np.random.default_rng(2)


def small(spark):
    cube = np.where(rng.random((7, 6, 5)) < 0.3, rng.random((7, 6, 5)), 0)
    y = rng.random((7, 4))
    side = SideMatrix(spark.createDataFrame([(i, j, float(y[i, j])) for i in range(7) for j in range(4)], "i long, j long, val double"), 4)
    return cube, y, CoupledProblem(tensor_of(spark, cube), {"m0": [side]})


def loss_of(cube, y, f, b):
    return ((cube - np.einsum("ir,jr,kr->ijk", *f)) ** 2).sum() + ((y - f[0] @ b.T) ** 2).sum()


def test_single_updates_match_numpy_and_never_raise_the_loss(spark):
    cube, y, problem = small(spark)
    f, b = [rng.random((n, 3)) for n in cube.shape], rng.random((4, 3))
    fs = FactorSet({f"m{k}": factor_of(spark, x) for k, x in enumerate(f)}, {("m0", 0): factor_of(spark, b)})
    assert objective(problem, fs)["total"] == pytest.approx(loss_of(cube, y, f, b))
    before = loss_of(cube, y, f, b)
    for n in range(3):
        names = "ijk"
        others = [k for k in range(3) if k != n]
        m = np.einsum(f"ijk,{names[others[0]]}r,{names[others[1]]}r->{names[n]}r", cube, f[others[0]], f[others[1]])
        v = (f[others[0]].T @ f[others[0]]) * (f[others[1]].T @ f[others[1]])
        if n == 0:
            m, v = m + y @ b, v + b.T @ b
        for order in ("sparse_first", "dense_first", "auto"):
            assert np.allclose(dense_factor(update_tensor_factor(problem, fs, f"m{n}", order=order)), m @ np.linalg.pinv(v))
        f[n] = m @ np.linalg.pinv(v)
        fs.tensor[f"m{n}"] = factor_of(spark, f[n])
        now = loss_of(cube, y, f, b)
        assert now <= before + 1e-9
        before = now
    want = y.T @ f[0] @ np.linalg.pinv(f[0].T @ f[0])
    for order in ("after", "before"):
        assert np.allclose(dense_factor(update_matrix_factor(problem.sides["m0"][0], fs.tensor["m0"], order=order)), want)


def test_coupled_fit_recovers_planted_factors(spark):
    problem, true = planted(spark, (12, 10, 8), 2, {0: 8}, seed=4)
    fit = coupled_als(problem, 2, max_iter=8, init="random", seed=5, tol=1e-12)
    losses = [h["total"] for h in fit.history]
    assert all(b <= a * (1 + 1e-9) for a, b in zip(losses, losses[1:], strict=False))
    assert fit_share(problem, fit.history[-1]) > 0.95
    assert factor_match([to_numpy(fit.factors.tensor[m]) for m in problem.tensor.modes], true) > 0.8
    cells = np.prod([problem.tensor.length(m) for m in problem.tensor.modes])
    assert rmse(problem, fit.history[-1]) == pytest.approx((max(fit.history[-1]["tensor"], 0) / cells) ** 0.5)
    unit, weights = canonical(fit.factors)
    assert np.allclose(dense_factor(unit.tensor["m0"]) @ dense_factor(unit.side["m0", 0]).T, dense_factor(fit.factors.tensor["m0"]) @ dense_factor(fit.factors.side["m0", 0]).T)
    assert len(weights) == 2


def test_plain_fit_is_the_coupled_fit_without_sides(spark):
    cube = rng.random((5, 4, 3))
    t = tensor_of(spark, cube)
    a = coupled_als(CoupledProblem(t), 2, max_iter=2, tol=0)
    b = cp_als(t, 2, max_iter=2, tol=0, normalize=False)
    c = cp_als(t, 2, max_iter=2, tol=0)
    assert a.history[-1]["total"] == pytest.approx(b.history[-1]["total"])
    # scaling columns does not change what the model says
    assert c.history[-1]["total"] == pytest.approx(a.history[-1]["total"])
    parts = [dense_factor(c.factors.tensor[m]) for m in t.modes]
    model = np.einsum("r,ir,jr,kr->ijk", np.array(c.norms), *parts)
    assert ((cube - model) ** 2).sum() == pytest.approx(c.history[-1]["total"])
    for strategy in ("independent", "naive"):
        assert cp_als(t, 2, max_iter=1, tol=0, strategy=strategy, gram_strategy="per_row").history[-1]["total"] == pytest.approx(cp_als(t, 2, max_iter=1, tol=0).history[-1]["total"])


def test_a_fit_reads_its_tensor_once(spark):
    """What makes the tensor is run when it is stored, not in every update and loss."""
    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    cube = rng.random((4, 3, 2))
    t = tensor_of(spark, cube)
    made = t.with_rows(t.df.mapInArrow(count, t.df.schema))
    coupled_als(CoupledProblem(made), 2, max_iter=2, tol=0)
    assert seen.value == 24


def test_stop_rules():
    assert should_stop([5.0], 1e-3, 0)
    assert not should_stop([5.0], 1e-3, 1)
    assert should_stop([5.0, 4.9999], 1e-3, 10)
    assert not should_stop([5.0, 4.0], 1e-3, 10)


def test_rows_without_entries_stay(spark):
    cube = np.zeros((4, 3, 2))
    cube[0, 0, 0] = cube[2, 1, 1] = 1
    y = SideMatrix(spark.createDataFrame([(3, 0, 1.0)], "i long, j long, val double"), 2)
    p = CoupledProblem(tensor_of(spark, cube), {"m0": [y]})
    a = update_tensor_factor(p, FactorSet({m: factor_of(spark, rng.random((n, 2))) for m, n in zip(p.tensor.modes, (4, 3, 2), strict=True)}, {("m0", 0): factor_of(spark, rng.random((2, 2)))}), "m0")
    got = dense_factor(a)
    assert a.df.count() == 4 and (got[1] == 0).all() and (got[3] != 0).any()


def test_factors_are_saved_and_loaded(spark, tmp_path):
    fs = FactorSet({"m0": factor_of(spark, rng.random((3, 2)))}, {("m0", 0): factor_of(spark, rng.random((2, 2)))})
    save_factors(fs, str(tmp_path))
    back = load_factors(spark, str(tmp_path), {"m0": 3}, {("m0", 0): 2}, 2)
    assert np.allclose(dense_factor(back.tensor["m0"]), dense_factor(fs.tensor["m0"]))


def test_block_descent(spark):
    problem, _ = planted(spark, (6, 5, 4), 2, {0: 3})
    rows = block_strata(problem.tensor, 2).collect()
    for s in range(n_strata(3, 2)):
        blocks = {}
        for r in (x for x in rows if x.stratum == s):
            blocks.setdefault(r.block, [set(), set(), set()])
            for k in range(3):
                blocks[r.block][k].add(r[k])
        if len(blocks) == 2:
            assert all(not (blocks[0][k] & blocks[1][k]) for k in range(3))
    assert len(rows) == problem.tensor.nnz()
    _, history = block_sgd(problem, 2, blocks=2, epochs=2)
    assert history[1]["loss"] < history[0]["loss"] and history[0]["strata"] == 4
    cube4 = random_problem(spark, 5, 10, order=4)
    cube4.sides = problem.sides
    with pytest.raises(ValueError):
        block_sgd(CoupledProblem(cube4.tensor, {"m0": problem.sides["m0"]}), 2)
    with pytest.raises(ValueError):
        block_sgd(CoupledProblem(cube4.tensor), 2, blocks=10)


def test_batches_of_cells_give_what_cells_in_turn_give():
    own = np.stack([rng.integers(0, 6, 80), rng.integers(6, 10, 80), rng.integers(10, 12, 80)], axis=1)
    val, got = rng.random(80), rng.random((12, 3))
    want = got.copy()
    for cell, v in zip(own, val, strict=True):
        x = want[cell]
        others = [np.delete(x, k, axis=0).prod(axis=0) for k in range(3)]
        scale = 1 + sum((o * o).sum() for o in others)
        for k, o in zip(cell, others, strict=True):
            want[k] += 0.5 * (v - x.prod(axis=0).sum()) * o / scale
    batches = independent_batches(own)
    assert sorted(np.concatenate(batches)) == list(range(80)) and len(batches) < 80
    assert all(len(np.unique(own[b])) == own[b].size for b in batches)
    descend(got, own, val, 0.5)
    assert np.allclose(got, want)
    descend(got, own[:0], val[:0], 0.5)
    assert np.allclose(got, want) and independent_batches(own[:0]) == []


def test_gradients_against_differences(spark):
    cube, y, problem = small(spark)
    f, b = [rng.random((n, 2)) for n in cube.shape], rng.random((4, 2))
    fs = FactorSet({f"m{k}": factor_of(spark, x) for k, x in enumerate(f)}, {("m0", 0): factor_of(spark, b)})
    got = gradient_frames(problem, fs)
    e = 1e-6
    for key, x in [*((f"m{k}", x) for k, x in enumerate(f)), (("m0", 0), b)]:
        x[1, 1] += e
        up = loss_of(cube, y, f, b)
        x[1, 1] -= 2 * e
        down = loss_of(cube, y, f, b)
        x[1, 1] += e
        assert 2 * dense_factor(got[key])[1, 1] == pytest.approx((up - down) / (2 * e), rel=1e-4)
    _, history = gradient_opt(problem, 2, max_iter=30)
    assert history[-1] < 0.9 * history[0] and all(b <= a for a, b in zip(history, history[1:], strict=False))
    with pytest.raises(MemoryError):
        gradient_opt(problem, 2, max_cells=3)


def test_random_problem_is_reproducible(spark):
    a, b = random_problem(spark, 1000), random_problem(spark, 1000)
    assert a.tensor.df.exceptAll(b.tensor.df).count() == 0
    assert a.tensor.nnz() == pytest.approx(10_000, rel=0.01) and a.sides["m0"][0].df.count() == 10
    assert all_grams(FactorSet({"m0": factor_of(spark, np.eye(2))}))["m0"].tolist() == [[1, 0], [0, 1]]
    assert dense(tensor_of(spark, np.ones((2, 2)))).sum() == 4
