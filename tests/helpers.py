import numpy as np

from coupled_spark.model import Factor, SparseTensor


def tensor_of(spark, cube: np.ndarray) -> SparseTensor:
    modes = tuple(f"m{k}" for k in range(cube.ndim))
    rows = [(*map(int, at), float(cube[tuple(at)])) for at in np.argwhere(cube != 0)]
    df = spark.createDataFrame(rows, ", ".join(f"{m} long" for m in modes) + ", val double")
    return SparseTensor(df, modes, dict(zip(modes, cube.shape, strict=True)))


def factor_of(spark, a: np.ndarray) -> Factor:
    rows = [(i, *map(float, row)) for i, row in enumerate(a)]
    return Factor(spark.createDataFrame(rows, "idx long, " + ", ".join(f"f{r} double" for r in range(a.shape[1]))), a.shape[1], len(a))


def dense(tensor: SparseTensor) -> np.ndarray:
    out = np.zeros([tensor.lengths[m] for m in tensor.modes])
    for r in tensor.df.select(*tensor.modes, "val").collect():
        out[tuple(r)[:-1]] = r[-1]
    return out


def dense_factor(f: Factor) -> np.ndarray:
    out = np.zeros((f.length, f.rank))
    for r in f.df.select("idx", *f.columns).collect():
        out[r.idx] = tuple(r)[1:]
    return out
