"""The data model: coordinate tensors, side matrices, factors, coupled problems."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class SparseTensor:
    """One row a nonzero: a long column for each mode and a double ``val``.

    Absent cells are zero. ``lengths`` may state mode lengths that are larger than
    the largest index used; a mode that is not stated is as long as it is used.
    """

    df: DataFrame
    modes: tuple[str, ...]
    lengths: dict[str, int] = field(default_factory=dict)

    @staticmethod
    def from_frame(df: DataFrame, modes: list[str] | tuple[str, ...], value: Column | str, agg: str = "sum", lengths: dict[str, int] | None = None) -> SparseTensor:
        """Merge duplicate coordinates and drop zeros; one shuffle after partial sums."""
        value = F.col(value) if isinstance(value, str) else value
        merged = df.groupBy(*[F.col(m).cast("long").alias(m) for m in modes]).agg(getattr(F, agg)(value.cast("double")).cast("double").alias("val"))
        return SparseTensor(merged.filter("val <> 0"), tuple(modes), dict(lengths or {}))

    @property
    def order(self) -> int:
        return len(self.modes)

    def others(self, mode: str) -> tuple[str, ...]:
        return tuple(m for m in self.modes if m != mode)

    def with_rows(self, df: DataFrame, modes: tuple[str, ...] | None = None) -> SparseTensor:
        return replace(self, df=df, modes=self.modes if modes is None else modes)

    def nnz(self) -> int:
        return self.df.count()

    def idx(self) -> DataFrame:
        return self.df.select(*self.modes)

    def used_lengths(self) -> DataFrame:
        """One row: distinct indices used, a column a mode."""
        return self.df.agg(*[F.count_distinct(m).alias(m) for m in self.modes])

    def length(self, mode: str) -> int:
        if mode not in self.lengths:
            largest = self.df.agg(F.max(mode)).first()[0]
            self.lengths[mode] = 0 if largest is None else int(largest) + 1
        return self.lengths[mode]

    def density(self) -> float:
        return self.nnz() / reduce(lambda a, b: a * b, (float(self.length(m)) for m in self.modes), 1.0)

    def binarize(self) -> SparseTensor:
        return self.with_rows(self.df.withColumn("val", F.lit(1.0)))

    def slice(self, mode: str, index: int) -> SparseTensor:
        """Two modes stay of three: a filter that reaches the scan, and one column fewer."""
        return self.with_rows(self.df.filter(F.col(mode) == index).drop(mode), self.others(mode))

    def fiber(self, fixed: dict[str, int]) -> SparseTensor:
        kept = tuple(m for m in self.modes if m not in fixed)
        rows = self.df.filter(reduce(lambda a, b: a & b, [F.col(m) == i for m, i in fixed.items()]))
        return self.with_rows(rows.select(*kept, "val"), kept)

    def fro2(self) -> float:
        return float(self.df.agg(F.coalesce(F.sum(F.col("val") * F.col("val")), F.lit(0.0))).first()[0])


@dataclass(frozen=True)
class Factor:
    """A tall dense matrix in wide layout: ``idx`` and a double column ``f0..`` a rank.

    ``length`` rows when dense. ``rank`` small next to ``length``.
    """

    df: DataFrame
    rank: int
    length: int

    @property
    def columns(self) -> list[str]:
        return [f"f{r}" for r in range(self.rank)]

    def as_array(self) -> DataFrame:
        return self.df.select("idx", F.array(*self.columns).alias("vec"))

    def as_long(self) -> DataFrame:
        return self.df.select("idx", F.posexplode(F.array(*self.columns)).alias("r", "val"))

    @staticmethod
    def from_long(df: DataFrame, rank: int, length: int) -> Factor:
        wide = df.groupBy("idx").agg(*[F.sum(F.when(F.col("r") == r, F.col("val"))).alias(f"f{r}") for r in range(rank)])
        return Factor(wide.na.fill(0.0), rank, length)

    @staticmethod
    def from_array(df: DataFrame, rank: int, length: int) -> Factor:
        return Factor(df.select("idx", *[F.get("vec", F.lit(r)).alias(f"f{r}") for r in range(rank)]), rank, length)

    def bytes(self) -> int:
        return self.length * (self.rank + 1) * 8


@dataclass(frozen=True)
class SideMatrix:
    """A sparse matrix ``i, j, val`` that shares its rows with a mode of the tensor."""

    df: DataFrame
    n_columns: int

    def transpose(self) -> DataFrame:
        return self.df.select(F.col("j").alias("i"), F.col("i").alias("j"), "val")


@dataclass
class CoupledProblem:
    """A tensor and, for any of its modes, matrices coupled with it."""

    tensor: SparseTensor
    sides: dict[str, list[SideMatrix]] = field(default_factory=dict)

    def coupled(self) -> list[tuple[str, int]]:
        return [(m, k) for m in self.tensor.modes for k in range(len(self.sides.get(m, [])))]


@dataclass
class FactorSet:
    """Factors of the tensor by mode and of the side matrices by mode and place."""

    tensor: dict[str, Factor]
    side: dict[tuple[str, int], Factor] = field(default_factory=dict)
