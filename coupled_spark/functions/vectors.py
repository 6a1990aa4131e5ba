"""Vector functions as Spark UDFs, aggregates and table functions.

Native expressions are what the engine itself uses; these are for users who keep
factors as arrays and want to write SQL over them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

# types as objects: nothing here needs a session when the module is read
VECTOR = T.ArrayType(T.DoubleType())
RANK_ROW = T.StructType([T.StructField("r", T.IntegerType()), T.StructField("val", T.DoubleType())])


def vec_dot(v: list[float], w: list[float]) -> float | None:
    return None if v is None or w is None else float(sum(a * b for a, b in zip(v, w, strict=True)))


@F.pandas_udf(VECTOR)
def vec_hadamard(v: pd.Series, w: pd.Series) -> pd.Series:
    return pd.Series([None if a is None or b is None else np.asarray(a) * np.asarray(b) for a, b in zip(v, w, strict=True)])


def vec_matmul(small: np.ndarray) -> Column:
    """A function of one array column: the row times a fixed R x R matrix."""

    @F.pandas_udf(VECTOR)
    def multiply(v: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(v.to_numpy()) @ small)) if len(v) else pd.Series([], dtype=object)

    return multiply


@F.pandas_udf(VECTOR)
def vec_sum(v: pd.Series) -> np.ndarray:
    """Grouped aggregate: the sum of a group's vectors. Rows of a group meet in one task, so keys must be many."""
    return np.sum(np.stack(v.to_numpy()), axis=0)


@F.udtf(returnType=RANK_ROW)
class RankRows:
    """One row a rank of a vector."""

    def eval(self, vec: list[float]) -> Iterator[tuple[int, float]]:
        yield from enumerate(vec or [])


@F.udtf(returnType=RANK_ROW)
class KhatriRaoRow:
    """One row a rank of the element-wise product of two factor rows."""

    def eval(self, u: list[float], w: list[float]) -> Iterator[tuple[int, float]]:
        for r, (a, b) in enumerate(zip(u or [], w or [], strict=True)):
            yield r, a * b


def register(spark: SparkSession) -> None:
    spark.udf.register("vec_dot", vec_dot, "double")
    spark.udf.register("vec_hadamard", vec_hadamard)
    spark.udf.register("vec_sum", vec_sum)
    spark.udtf.register("rank_rows", RankRows)
    spark.udtf.register("khatri_rao_row", KhatriRaoRow)
