"""Cost formulas of the methods, and what Spark measured of a run."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable, Iterable
from dataclasses import dataclass
from math import prod

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def others_product(lengths: dict[str, int], mode: str) -> int:
    return prod(n for m, n in lengths.items() if m != mode)


def flops_sparse_vector(nnz: int) -> int:
    return 2 * nnz


def flops_dense_product(a: int, b: int, c: int) -> int:
    return 2 * a * b * c


def flops_order(order: str, nnz: int, side_nnz: int, lengths: dict[str, int], side_columns: int, mode: str, rank: int) -> int:
    """Sparse times dense a column at a time, and a dense product with the small inverse: of the result, or of what is multiplied."""
    dense_rows = lengths[mode] if order == "sparse_first" else others_product(lengths, mode) + side_columns
    return rank * flops_sparse_vector(nnz + side_nnz) + flops_dense_product(dense_rows, rank, rank)


def flops_mttkrp(strategy: str, order: int, nnz: int, rank: int) -> int:
    return (order if strategy == "reuse" else 2 * (order - 1)) * nnz * rank


def intermediate_values(strategy: str, order: int, nnz: int, rank: int, lengths: dict[str, int] | None = None, mode: str = "") -> int:
    """Values that live between the products of one update."""
    if strategy == "naive":
        return rank * others_product(lengths or {}, mode)
    return nnz * rank * (1 if strategy == "reuse" else order - 1)


def gram_emitted(strategy: str, length: int, rank: int, tasks: int) -> float:
    """Values a task sends on when it forms a Gram matrix."""
    return rank**2 if strategy == "per_partition" else length * rank**2 / tasks


def comm_block_sgd(machines: int, order: int, length: int, rank: int) -> int:
    return machines ** (order - 2) * order * length * rank


#: What Spark's errors say of memory that ran out.
OUT_OF_MEMORY = ("OutOfMemoryError", "UNABLE_TO_ACQUIRE_MEMORY", "Cannot allocate memory", "MemoryError", "maxResultSize")


@dataclass
class RunRecord:
    """One timed run: seconds and how it ended (ok, out of memory, out of time, refused, failed)."""

    workload: str
    method: str
    size: float
    seconds: float
    status: str
    rows: int | None = None


def timed(workload: str, method: str, size: float, run: Callable[[], int | None], limit_s: float = 86_400, spark: SparkSession | None = None) -> RunRecord:
    """Run and record. With a session, its jobs of this run are cancelled when the time is over; memory that ran out is a status, not an error."""
    began, over, ended = time.perf_counter(), threading.Event(), threading.Event()
    group = f"timed-{uuid.uuid4().hex}"

    def watch() -> None:
        if not ended.wait(limit_s):
            over.set()
            while not ended.wait(0.2):  # a run of many jobs is stopped at whichever comes next
                spark.sparkContext.cancelJobGroup(group)

    if spark is not None:
        spark.sparkContext.setJobGroup(group, f"{workload} {method} {size}", interruptOnCancel=True)
        threading.Thread(target=watch, daemon=True).start()
    try:
        rows, status = run(), "ok"
    except (MemoryError, OverflowError):
        rows, status = None, "o.o.m."
    except ValueError as e:
        rows, status = None, f"refused: {e}"
    except Exception as e:  # noqa: BLE001  told apart below, raised again if it is neither time nor memory
        rows, status = None, "o.o.m." if any(w in str(e) for w in OUT_OF_MEMORY) else "failed"
        if status == "failed" and not over.is_set():
            raise
    finally:
        ended.set()
        if spark is not None:
            for key in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel"):
                spark.sparkContext.setLocalProperty(key, None)
    seconds = time.perf_counter() - began
    return RunRecord(workload, method, size, seconds, "o.o.t." if over.is_set() or seconds > limit_s else status, rows)


def speedup(records: Iterable[RunRecord]) -> list[tuple[float, float, float]]:
    """Machines, speed-up against the fewest, and efficiency; a record's size is its machines."""
    ok = sorted((r for r in records if r.status == "ok"), key=lambda r: r.size)
    return [(r.size, ok[0].seconds / r.seconds, ok[0].seconds / r.seconds * ok[0].size / r.size) for r in ok]


def speed_ratio(baseline: RunRecord, ours: RunRecord) -> float:
    return baseline.seconds / ours.seconds


def reach(records: Iterable[RunRecord]) -> dict[str, float]:
    """The largest size that each method completed."""
    out: dict[str, float] = {}
    for r in records:
        if r.status == "ok":
            out[r.method] = max(out.get(r.method, r.size), r.size)
    return out


def measured_rows(df: DataFrame, label: str) -> tuple[DataFrame, Observation]:
    """``df`` with an observation of the rows that pass this point of the plan."""
    seen = Observation(label)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen
