import numpy as np
import pytest
from helpers import dense_factor, factor_of, tensor_of

from coupled_spark.model import CoupledProblem, SparseTensor
from coupled_spark.operators import algebra
from coupled_spark.operators.als import coupled_als
from coupled_spark.operators.gram import apply_small, gram, gram_frame, hadamard_grams, pinv_small, pinv_tall
from coupled_spark.operators.mttkrp import mttkrp
from coupled_spark.plans.planner import choose_order, exchanges, explain_plan, plan_mttkrp, worth_eager

rng = np.random.default_rng(1)
LETTERS = "abcdef"


def reference(cube, factors, n):
    names = LETTERS[: cube.ndim]
    others = [k for k in range(cube.ndim) if k != n]
    return np.einsum(names + "," + ",".join(names[k] + "r" for k in others) + "->" + names[n] + "r", cube, *[factors[k] for k in others])


@pytest.mark.parametrize("shape", [(4, 3), (5, 4, 3), (3, 2, 2, 2)])
def test_strategies_and_layouts_agree(spark, shape):
    cube = rng.integers(0, 3, shape).astype(float)
    factors = [rng.integers(1, 5, (n, 2)).astype(float) for n in shape]
    t = tensor_of(spark, cube)
    frames = {f"m{k}": factor_of(spark, f) for k, f in enumerate(factors)}
    for n, m in enumerate(t.modes):
        want = reference(cube, factors, n)
        ways = [{"strategy": "independent"}, {"strategy": "naive"}, {"eager": True}, {"mode_order": tuple(reversed(t.others(m)))}]
        ways += [{"layout": x} for x in ("wide", "long", "array", "arrow")]
        for way in ways if n == 0 or len(shape) == 3 else ways[:1] + ways[4:5]:
            assert np.allclose(dense_factor(mttkrp(t, frames, m, **way)), want), (m, way)


def test_arrow_kernel_carries_runs_over_batches(spark):
    cube = rng.integers(0, 3, (2, 40, 30)).astype(float)
    factors = [rng.random((n, 3)) for n in cube.shape]
    frames = {f"m{k}": factor_of(spark, f) for k, f in enumerate(factors)}
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = dense_factor(mttkrp(tensor_of(spark, cube), frames, "m0", layout="arrow"))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert np.allclose(got, reference(cube, factors, 0))


def test_a_mode_of_one_index(spark):
    """The largest index of a mode may be 0."""
    df = spark.createDataFrame([(0, 1, 0, 2.0), (1, 2, 0, 3.0)], "a long, b long, c long, val double")
    t = SparseTensor(df, ("a", "b", "c"))
    assert [t.length(m) for m in t.modes] == [2, 3, 1] and SparseTensor(df.limit(0), t.modes).length("a") == 0
    f = [rng.random((n, 2)) for n in (2, 3, 1)]
    frames = {m: factor_of(spark, x) for m, x in zip(t.modes, f, strict=True)}
    cube = np.zeros((2, 3, 1))
    cube[0, 1, 0], cube[1, 2, 0] = 2, 3
    for n, m in enumerate(t.modes):
        assert np.allclose(dense_factor(mttkrp(t, frames, m)), reference(cube, f, n))
    back = algebra.fold(algebra.matricize(t, "a"), t, "a")
    assert back.df.exceptAll(df.select(*back.df.columns)).count() == 0 and back.df.count() == 2
    fit = coupled_als(CoupledProblem(t), 1, max_iter=2, tol=0)
    assert fit.history[-1]["total"] <= fit.history[0]["total"] and fit.factors.tensor["c"].df.count() == 1


def test_reuse_at_large_ranks_shuffles_one_vector_an_index_and_task(spark):
    """What the exchange carries does not grow with the order, nor with the nonzeros of a task."""
    moved = {}
    for order in (3, 4, 5):
        cube = rng.integers(1, 3, (3, 4, 3, 2, 2)[:order]).astype(float)
        factors = [rng.random((n, 48)) for n in cube.shape]
        t = tensor_of(spark, cube)
        frames = {f"m{k}": factor_of(spark, f) for k, f in enumerate(factors)}
        found = mttkrp(t.with_rows(t.df.repartition(2)), frames, "m0")
        assert np.allclose(dense_factor(found), reference(cube, factors, 0))
        plan = found.df._jdf.queryExecution().optimizedPlan().toString()
        below = plan[plan.index("RepartitionByExpression") :]
        moved[order] = mttkrp_partial_rows(t, frames)
        assert "MapInArrow" in below and "zip_with" in below
    assert all(n <= 3 * 2 for n in moved.values()), moved


def mttkrp_partial_rows(t, frames):
    from coupled_spark.operators.mttkrp import _running_vectors, _sum_runs

    plan = plan_mttkrp(t, frames, "m0")
    assert plan.layout == "arrow"
    rows = _running_vectors(t.with_rows(t.df.repartition(2)), frames, plan)
    return rows.sortWithinPartitions("idx").mapInArrow(_sum_runs(48), "idx long, vec array<double>").count()


def test_plan_broadcasts_small_modes_and_shuffles_once(spark):
    t = tensor_of(spark, rng.integers(1, 3, (6, 5, 4)).astype(float))
    frames = {m: factor_of(spark, rng.random((n, 2))) for m, n in zip(t.modes, (6, 5, 4), strict=True)}
    found = exchanges(mttkrp(t, frames, "m0").df)
    assert found["BroadcastHashJoin"] == 2 and found["Exchange hashpartitioning"] == 1 and found["SortMergeJoin"] == 0
    assert plan_mttkrp(t, frames, "m0").order == ("m2", "m1")
    assert "WholeStageCodegen" in explain_plan(mttkrp(t, frames, "m0").df) or "HashAggregate" in explain_plan(mttkrp(t, frames, "m0").df)
    far = plan_mttkrp(t, frames, "m0", broadcast_bytes=0)
    assert not far.broadcast
    assert choose_order(10, 0, {"a": 5, "b": 100, "c": 100}, 0, "a", 4) == "sparse_first"
    assert worth_eager(t, "m0", "m2", most=1.1)
    with pytest.raises(ValueError):
        plan_mttkrp(t, frames, "m0", mode_order=("m1",))


@pytest.mark.parametrize("rank", [1, 3, 14])
def test_gram_strategies(spark, rank):
    a = rng.random((17, rank))
    f = factor_of(spark, a).df.repartition(3)
    f = type(factor_of(spark, a))(f, rank, 17)
    for s in ("per_partition", "per_row", "self_join", "native"):
        got = np.zeros((rank, rank))
        for r in gram_frame(f, s).collect():
            got[r.p, r.q] = r.val
        assert np.allclose(got, a.T @ a), s
    assert np.allclose(gram(f), a.T @ a)


def test_pseudo_inverse_of_tall_and_of_deficient_factors(spark):
    for a in (rng.random((9, 3)), np.repeat(rng.random((9, 1)), 3, axis=1)):
        assert np.allclose(dense_factor(pinv_tall(factor_of(spark, a))), np.linalg.pinv(a).T)
    m, s = rng.random((5, 14)), rng.random((14, 14))
    assert np.allclose(dense_factor(apply_small(factor_of(spark, m), s)), m @ s)
    g = {"a": np.eye(2) * 2, "b": np.ones((2, 2)), "c": np.eye(2) * 3}
    assert np.allclose(hadamard_grams(g, "a", [np.ones((2, 2))]), np.eye(2) * 3 + 1)
    assert np.allclose(pinv_small(np.zeros((2, 2))), 0)
