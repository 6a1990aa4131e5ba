"""Keeping tensors and factors: written tables cut lineage and survive lost executors."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.model import CoupledProblem, Factor, FactorSet, SideMatrix, SparseTensor


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where all run in one process."""
    found, master = spark.conf.get("spark.checkpoint.dir", None), spark.sparkContext.master
    if not found and master != "local" and not master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return (found or "/tmp/coupled_spark_shared").rstrip("/")


_scratch: list[tuple[SparkSession, str]] = []


def scratch(spark: SparkSession, label: str) -> str:
    """A folder of its own under the shared one, removed when the driver's interpreter ends."""
    path = f"{shared_dir(spark)}/coupled_spark/{label}-{uuid.uuid4().hex}"
    _scratch.append((spark, path))
    return path


@atexit.register
def _clean() -> None:
    for spark, path in _scratch:
        try:
            target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
        except Exception:  # noqa: BLE001  the session may be gone by then
            return


def commit(df: DataFrame, label: str, path: str | None = None) -> DataFrame:
    """Write a version once and go on from what was written: the restart point of a sweep."""
    path = path or scratch(df.sparkSession, label)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def commit_factor(factor: Factor, label: str) -> Factor:
    return Factor(commit(factor.df, label), factor.rank, factor.length)


def stored(problem: CoupledProblem) -> CoupledProblem:
    """A problem whose tensor and matrices are written once: every use of them is a scan, not what made them."""
    tensor = SparseTensor(commit(problem.tensor.df.select(*problem.tensor.modes, "val"), "tensor"), problem.tensor.modes, dict(problem.tensor.lengths))
    return CoupledProblem(tensor, {m: [SideMatrix(commit(y.df.select("i", "j", "val"), "side"), y.n_columns) for y in ys] for m, ys in problem.sides.items()})


def save_tensor(tensor: SparseTensor, path: str, partition_by: str | None = None) -> None:
    writer = tensor.df.select(*tensor.modes, "val").write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)


def save_bucketed(tensor: SparseTensor, name: str, mode: str, buckets: int) -> None:
    """A copy of the tensor bucketed by one mode: joins and sums on that mode then need no exchange."""
    tensor.df.select(*tensor.modes, "val").write.mode("overwrite").bucketBy(buckets, mode).sortBy(mode).saveAsTable(name)


def load_tensor(spark: SparkSession, path: str, modes: tuple[str, ...]) -> SparseTensor:
    df = spark.read.parquet(path)
    return SparseTensor(df.select(*[F.col(m).cast("long").alias(m) for m in modes], "val"), modes)


def save_factors(factors: FactorSet, path: str) -> None:
    for mode, f in factors.tensor.items():
        f.df.write.mode("overwrite").parquet(f"{path}/tensor/{mode}")
    for (mode, k), f in factors.side.items():
        f.df.write.mode("overwrite").parquet(f"{path}/side/{mode}/{k}")


def load_factors(spark: SparkSession, path: str, tensor: dict[str, int], side: dict[tuple[str, int], int], rank: int) -> FactorSet:
    """Factors saved before; ``tensor`` and ``side`` give the lengths of what is to be read."""
    return FactorSet(
        {m: Factor(spark.read.parquet(f"{path}/tensor/{m}"), rank, n) for m, n in tensor.items()},
        {(m, k): Factor(spark.read.parquet(f"{path}/side/{m}/{k}"), rank, n) for (m, k), n in side.items()},
    )
