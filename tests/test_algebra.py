import numpy as np
import pytest
from helpers import dense, dense_factor, factor_of, tensor_of
from pyspark.sql import functions as F

from coupled_spark.model import SparseTensor
from coupled_spark.operators import algebra

rng = np.random.default_rng(0)
CUBE = rng.integers(-3, 4, (2, 3, 2)).astype(float)


def test_ingest_merges_duplicates_and_drops_zeros(spark):
    df = spark.createDataFrame([(0, 1, 2.0), (0, 1, 3.0), (1, 1, 4.0), (1, 1, -4.0), (2**31, 0, 1.0)], "a long, b long, v double")
    t = SparseTensor.from_frame(df, ("a", "b"), "v")
    assert {tuple(r) for r in t.df.collect()} == {(0, 1, 5.0), (2**31, 0, 1.0)}
    assert t.nnz() == 2 and t.length("a") == 2**31 + 1


def test_empty_tensor(spark):
    t = SparseTensor.from_frame(spark.createDataFrame([], "a long, b long, v double"), ("a", "b"), "v")
    assert t.nnz() == 0 and t.fro2() == 0.0
    assert algebra.collapse(t, "a").df.count() == 0


def test_slice_fiber_norm_density(spark):
    t = tensor_of(spark, CUBE)
    assert {tuple(r) for r in t.slice("m1", 1).df.collect()} == {(i, k, CUBE[i, 1, k]) for i in range(2) for k in range(2) if CUBE[i, 1, k]}
    assert {tuple(r) for r in t.fiber({"m0": 1, "m2": 0}).df.collect()} == {(j, CUBE[1, j, 0]) for j in range(3) if CUBE[1, j, 0]}
    assert t.fro2() == (CUBE**2).sum()
    assert t.density() == pytest.approx((CUBE != 0).mean())


@pytest.mark.parametrize("shape", [(2, 3, 2), (3, 2, 2, 2)])
def test_matricize_and_fold(spark, shape):
    cube = rng.integers(0, 4, shape).astype(float)
    t = tensor_of(spark, cube)
    for n, m in enumerate(t.modes):
        mat = np.zeros((shape[n], cube.size // shape[n]))
        for r in algebra.matricize(t, m).collect():
            mat[r.row, int(r.col)] = r.val
        assert (mat == np.moveaxis(cube, n, 0).reshape(shape[n], -1)).all()
        assert (dense(algebra.fold(algebra.matricize(t, m), t, m)) == cube).all()


def test_matricize_beyond_64_bits(spark):
    df = spark.createDataFrame([(3, 10**12, 10**12 + 1, 1.0)], "a long, b long, c long, val double")
    t = SparseTensor(df, ("a", "b", "c"), {"a": 5, "b": 10**13, "c": 10**13})
    row = algebra.matricize(t, "a").first()
    assert int(row.col) == 10**12 * 10**13 + 10**12 + 1
    assert tuple(algebra.fold(algebra.matricize(t, "a"), t, "a").df.first()) == (3, 10**12, 10**12 + 1, 1.0)


def test_mode_products(spark):
    t = tensor_of(spark, CUBE)
    v, u = rng.integers(1, 5, 3).astype(float), rng.integers(1, 5, (4, 3)).astype(float)
    vec = spark.createDataFrame([(i, float(x)) for i, x in enumerate(v)], "idx long, val double")
    mat = spark.createDataFrame([(q, i, float(u[q, i])) for q in range(4) for i in range(3)], "q long, idx long, val double")
    assert {tuple(r) for r in algebra.mode_vec(t, "m1", vec).df.collect()} >= {(i, k, x) for i, row in enumerate(np.einsum("ijk,j->ik", CUBE, v)) for k, x in enumerate(row) if x}
    got = np.zeros((2, 2, 4))
    for r in algebra.mode_mat(t, "m1", mat).df.select("m0", "m2", "q", "val").collect():
        got[r.m0, r.m2, r.q] = r.val
    assert np.allclose(got, np.einsum("ijk,qj->ikq", CUBE, u))
    had = algebra.mode_mat_hadamard(t, "m1", mat)
    assert had.modes == ("m0", "m1", "m2", "q")
    collapsed = algebra.collapse(had, "m1").df.select("m0", "m2", "q", "val")
    assert collapsed.exceptAll(algebra.mode_mat(t, "m1", mat).df.select("m0", "m2", "q", "val")).count() == 0


def test_kron_khatri_rao_guards(spark):
    a, b = rng.integers(1, 4, (2, 2)).astype(float), rng.integers(1, 4, (3, 2)).astype(float)
    cells = lambda m: spark.createDataFrame([(i, j, float(m[i, j])) for i in range(m.shape[0]) for j in range(m.shape[1])], "i long, j long, val double")
    got = np.zeros((6, 4))
    for r in algebra.kron(cells(a), cells(b), 3, 2).collect():
        got[r.i, r.j] = r.val
    assert (got == np.kron(a, b)).all()
    kr = dense_factor(algebra.khatri_rao(factor_of(spark, a), factor_of(spark, b)))
    assert (kr == np.stack([np.kron(a[:, r], b[:, r]) for r in range(2)], axis=1)).all()
    with pytest.raises(ValueError):
        algebra.kron(cells(a), cells(b), 3, 2, max_cells=3)
    with pytest.raises(ValueError):
        algebra.khatri_rao(factor_of(spark, a), factor_of(spark, b), max_rows=3)


def test_predict_and_normalize(spark):
    fs = [rng.random((n, 2)) for n in CUBE.shape]
    frames = {f"m{k}": factor_of(spark, f) for k, f in enumerate(fs)}
    model = np.einsum("ir,jr,kr->ijk", *fs)
    for r in algebra.predict(frames, tensor_of(spark, CUBE).idx()).collect():
        assert r.predicted == pytest.approx(model[r.m0, r.m1, r.m2])
    unit, norms = algebra.normalize_columns(frames["m1"])
    assert np.allclose(norms, np.linalg.norm(fs[1], axis=0))
    assert np.allclose(np.linalg.norm(dense_factor(unit), axis=0), 1)


def test_hconcat_offsets_columns(spark):
    p = spark.createDataFrame([(0, 1, 2.0)], "row long, col long, val double")
    assert {tuple(r) for r in algebra.hconcat(p, p, 5).collect()} == {(0, 1, 2.0), (0, 6, 2.0)}
    assert algebra.hadamard(tensor_of(spark, CUBE), tensor_of(spark, CUBE).binarize()).df.agg(F.sum("val")).first()[0] == CUBE.sum()
