"""Tensor algebra over coordinate frames.

Every operator is one declarative plan; nothing here touches the driver. Factors
come long (``idx, r, val``) where the rank is a mode of its own.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from coupled_spark.model import Factor, SparseTensor

_LONG = (1 << 63) - 1


def _radix(tensor: SparseTensor, modes: tuple[str, ...]) -> tuple[list[int], str]:
    """Place values of the mixed-radix number of ``modes``, and the type that holds it."""
    places, total = [], 1
    for m in reversed(modes):
        places.append(total)
        total *= tensor.length(m)
    if total >= 10**38:
        raise OverflowError("a matricized column number needs more than 38 digits: group by the modes instead")
    return places[::-1], "long" if total <= _LONG else "decimal(38,0)"


def matricize(tensor: SparseTensor, mode: str) -> DataFrame:
    """``row, col, val``: the mode's index against a mixed-radix number of the others."""
    others = tensor.others(mode)
    places, kind = _radix(tensor, others)
    col = reduce(lambda a, b: a + b, [(F.col(m).cast(kind) * F.lit(p).cast(kind)).cast(kind) for m, p in zip(others, places, strict=True)])
    return tensor.df.select(F.col(mode).alias("row"), col.cast(kind).alias("col"), "val")


def fold(matrix: DataFrame, like: SparseTensor, mode: str) -> SparseTensor:
    """The inverse of ``matricize`` for a tensor of the modes and lengths of ``like``."""
    others = like.others(mode)
    places, kind = _radix(like, others)
    digit = "cast((col % {span}) div {place} as bigint) AS {mode}"  # a digit fits a long, a whole number may not
    literal = (lambda x: f"{x}L") if kind == "long" else (lambda x: f"cast('{x}' as decimal(38,0))")
    cols = [F.expr(digit.format(place=literal(p), span=literal(p * like.length(m)), mode=m)) for m, p in zip(others, places, strict=True)]
    return like.with_rows(matrix.select(F.col("row").alias(mode), *cols, "val").select(*like.modes, "val"))


def kron(a: DataFrame, b: DataFrame, b_rows: int, b_cols: int, max_cells: int = 50_000_000) -> DataFrame:
    """Kronecker product of sparse matrices ``i, j, val``; its size is checked, as it is the product of both."""
    cells = a.count() * b.count()
    if cells > max_cells:
        raise ValueError(f"a Kronecker product of {cells} cells is over the limit of {max_cells}")
    right = b.select(F.col("i").alias("bi"), F.col("j").alias("bj"), F.col("val").alias("bval"))
    return a.crossJoin(right).select((F.col("i") * b_rows + F.col("bi")).alias("i"), (F.col("j") * b_cols + F.col("bj")).alias("j"), (F.col("val") * F.col("bval")).alias("val"))


def khatri_rao(a: Factor, b: Factor, max_rows: int = 20_000_000) -> Factor:
    """Column-wise Kronecker product in wide layout: row ``i * len(b) + k``; size checked."""
    rows = a.length * b.length
    if rows > max_rows:
        raise ValueError(f"a Khatri-Rao product of {rows} rows is over the limit of {max_rows}")
    right = b.df.select(F.col("idx").alias("k"), *[F.col(c).alias(f"b_{c}") for c in b.columns])
    joined = a.df.crossJoin(right).select((F.col("idx") * b.length + F.col("k")).alias("idx"), *[(F.col(c) * F.col(f"b_{c}")).alias(c) for c in a.columns])
    return Factor(joined, a.rank, rows)


def hadamard(a: SparseTensor, b: SparseTensor) -> SparseTensor:
    other = b.df.withColumnRenamed("val", "other")
    return a.with_rows(a.df.join(other, list(a.modes)).select(*a.modes, (F.col("val") * F.col("other")).alias("val")).filter("val <> 0"))


def mode_vec_hadamard(tensor: SparseTensor, mode: str, vec: DataFrame) -> SparseTensor:
    """Each cell times the vector's entry (``idx, val``) at its index of the mode."""
    v = vec.select(F.col("idx").alias(mode), F.col("val").alias("w"))
    return tensor.with_rows(tensor.df.join(v, mode).select(*tensor.modes, (F.col("val") * F.col("w")).alias("val")))


def collapse(tensor: SparseTensor, mode: str) -> SparseTensor:
    return multi_collapse(tensor, (mode,))


def multi_collapse(tensor: SparseTensor, modes: tuple[str, ...]) -> SparseTensor:
    """Sum over a set of modes; partial sums are formed before the one shuffle."""
    kept = tuple(m for m in tensor.modes if m not in modes)
    return tensor.with_rows(tensor.df.groupBy(*kept).agg(F.sum("val").alias("val")), kept)


def mode_vec(tensor: SparseTensor, mode: str, vec: DataFrame) -> SparseTensor:
    return collapse(mode_vec_hadamard(tensor, mode, vec), mode)


def mode_mat_hadamard(tensor: SparseTensor, mode: str, matrix: DataFrame, new: str = "q") -> SparseTensor:
    """Insert a mode: cell (.., i, ..) times entry (q, i) of a matrix ``q, idx, val`` for every q."""
    u = matrix.select(F.col("q").cast("long").alias(new), F.col("idx").alias(mode), F.col("val").alias("w"))
    joined = tensor.df.join(u, mode).select(*tensor.modes, new, (F.col("val") * F.col("w")).alias("val"))
    return tensor.with_rows(joined, (*tensor.modes, new))


def mode_mat(tensor: SparseTensor, mode: str, matrix: DataFrame, new: str = "q") -> SparseTensor:
    return collapse(mode_mat_hadamard(tensor, mode, matrix, new), mode)


def expand(tensor: SparseTensor, mode: str, factor: Factor) -> SparseTensor:
    """The first product of a running product: adds the rank mode ``r``."""
    return mode_mat_hadamard(tensor, mode, factor.as_long().select(F.col("r").alias("q"), "idx", "val"), "r")


def penetrate(running: SparseTensor, mode: str, factor: Factor) -> SparseTensor:
    """A further product on a tensor that has the rank mode: same shape, joined on index and rank."""
    f = factor.as_long().select(F.col("idx").alias(mode), F.col("r").cast("long").alias("r"), F.col("val").alias("w"))
    return running.with_rows(running.df.join(f, [mode, "r"]).select(*running.modes, (F.col("val") * F.col("w")).alias("val")))


def predict(factors: dict[str, Factor], cells: DataFrame) -> DataFrame:
    """The rank-R model at given cells: columns of ``cells`` and ``predicted``."""
    out, product = cells, None
    for m, f in factors.items():
        out = out.join(f.df.select(F.col("idx").alias(m), *[F.col(c).alias(f"{m}_{c}") for c in f.columns]), m)
        terms = [F.col(f"{m}_{c}") for c in f.columns]
        product = terms if product is None else [a * b for a, b in zip(product, terms, strict=True)]
    return out.select(*cells.columns, reduce(lambda a, b: a + b, product).alias("predicted"))


def hconcat(left: DataFrame, right: DataFrame, left_columns: int) -> DataFrame:
    """[P : Q] of sparse matrices ``row, col, val`` with equal rows."""
    return left.unionByName(right.select("row", (F.col("col") + left_columns).alias("col"), "val"))


def column_norms(factor: Factor) -> DataFrame:
    """``r, norm``: Euclidean norms of the columns, by one aggregate without keys."""
    row = factor.df.agg(*[F.sqrt(F.sum(F.col(c) * F.col(c))).alias(c) for c in factor.columns])
    return row.select(F.posexplode(F.array(*factor.columns)).alias("r", "norm"))


def normalize_columns(factor: Factor) -> tuple[Factor, list[float]]:
    """Unit columns and what they were divided by; zero columns stay."""
    norms = [r.norm for r in column_norms(factor).orderBy("r").collect()]
    scaled = factor.df.select("idx", *[(F.col(c) / (n or 1.0)).alias(c) for c, n in zip(factor.columns, norms, strict=True)])
    return Factor(scaled, factor.rank, factor.length), norms


def top_by(df: DataFrame, group: Column, weight: Column, tie: Column, k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(group).orderBy(weight.desc(), tie))).filter(F.col("rank") <= k)
