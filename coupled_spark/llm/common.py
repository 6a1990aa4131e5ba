"""What the text operators share: the shared scratch folder, input reading, label folds."""

from __future__ import annotations

import atexit
import ctypes
import gc
import math
import uuid
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL_FALLBACK = "/tmp/coupled_spark_shared"
BUCKET_BITS = 32768  # fixed by Spark's bitmap functions
_written: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where all run in one process."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not _one_process(spark.sparkContext.master):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return (found or _LOCAL_FALLBACK).rstrip("/")


def _one_process(master: str) -> bool:
    return master == "local" or master.startswith("local[")


def _remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _clean() -> None:
    for spark, path in _written:
        try:
            _remove(spark, path)
        except Exception:  # noqa: BLE001  the session may be gone when the interpreter ends
            return


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back.

    This cuts lineage with a copy that survives the loss of any executor, and
    stops an expensive text pass from being run again by each consumer.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/coupled_spark/{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    with small_batches(spark):
        df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def settle(make: Callable[[], DataFrame], label: str) -> DataFrame:
    """Write the frame that ``make`` gives, and delete all that ``make`` has written on the way.

    The driver's garbage is collected as well, for the shuffles of deleted steps go with it.
    """
    before = len(_written)
    out = materialise(make(), label)
    done, _written[before:] = _written[before:-1], _written[-1:]
    for spark, path in done:
        _remove(spark, path)
    gc.collect()
    out.sparkSession.sparkContext._jvm.System.gc()
    return out


def plain(names: Iterable[str]) -> list[Column]:
    """Columns by their names as they are, dots included."""
    return [F.col(f"`{n.replace('`', '``')}`") for n in names]


def fold(id_col: str = "doc_id") -> Column:
    """crc32 of the decimal identifier modulo 4; fold 2 is held out everywhere."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)).cast("int")


#: What a worker process keeps from task to task: one operator's object at a time.
_held: dict = {}
_BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def hold(key, build: Callable):
    """An object that is dear to build, kept for later tasks until another operator comes along."""
    if key not in _held:
        _held.clear()
        _held[key] = build()
    return _held[key]


def give_back() -> None:
    """Hand freed memory back to the system: workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not every C library has it
        return


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1024) -> Iterator[None]:
    """Texts may be long: while a table is written, a batch holds a few MB of them, not 10,000 rows."""
    before = spark.conf.get(_BATCH_ROWS)
    if not 0 < int(before) <= rows:
        spark.conf.set(_BATCH_ROWS, str(rows))
    try:
        yield
    finally:
        spark.conf.set(_BATCH_ROWS, before)


def map_arrow(
    df: DataFrame,
    make: Callable[[], Callable[[pa.RecordBatch], Iterable[pa.RecordBatch] | pa.RecordBatch]],
    schema: str,
) -> DataFrame:
    """Run a batch function over Arrow batches; ``make`` builds its state once a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = set(_held)
        step = make()
        if set(_held) == before and not getattr(make, "holds", False):
            _held.clear()
        for batch in batches:
            if batch.num_rows:
                out = step(batch)
                if isinstance(out, pa.RecordBatch):
                    yield out
                else:
                    yield from out
        del step
        give_back()

    return df.mapInArrow(run, schema)


def slices(batch: pa.RecordBatch, column: str, most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """A batch in runs of rows with about ``most`` bytes of a column, at least one row each.

    What a task holds in numpy follows this, not the number of rows or their lengths.
    """
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    lo = held = 0
    for i, n in enumerate(sizes.tolist()):
        if held and held + n > most:
            yield batch.slice(lo, i - lo)
            lo, held = i, 0
        held += n
    if lo < batch.num_rows:
        yield batch.slice(lo)


def texts(batch: pa.RecordBatch, column: str) -> list[str]:
    """A column's strings, null as the empty string."""
    return [x or "" for x in batch.column(column).to_pylist()]


def utf8(column: Column) -> Column:
    """The bytes of a text, null as no bytes."""
    return F.coalesce(column.cast("binary"), F.lit(b""))


#: A filter's bitmaps are broadcast in at most so many parts, each of a bounded size.
FILTER_PARTS = 8


def filter_bits(n_rows: int, bits_per_row: int = 16) -> int:
    return max(BUCKET_BITS, 1 << math.ceil(math.log2(max(1, n_rows * bits_per_row))))


def with_bit(rows: DataFrame, bitmaps: DataFrame, cell: Column, bits: int, part_bits: int, name: str) -> DataFrame:
    """``rows`` with ``name``: whether the bit of ``cell`` (from 1) is set in ``bitmaps`` (bucket, bitmap).

    The bitmaps are broadcast in parts of ``part_bits`` / 8 bytes at most; of more than
    ``FILTER_PARTS`` such parts none is broadcast, and rows meet their bucket by a shuffle.
    """
    parts = -(-bits // part_bits)
    octet = F.conv(F.hex(F.expr("substring(__bitmap, cast(bitmap_bit_position(__cell) div 8 + 1 as int), 1)")), 16, 10).cast("int")
    bit = F.expr("shiftleft(1, cast(bitmap_bit_position(__cell) % 8 as int))")
    own = [*rows.columns]
    out = rows.withColumn("__cell", cell).withColumn("__at", F.expr("bitmap_bucket_number(__cell)")).withColumn("__set", F.lit(False))
    per_part = max(1, part_bits // BUCKET_BITS)
    for k in range(parts if parts <= FILTER_PARTS else 1):
        some = bitmaps.select(F.col("bucket").alias("__bucket"), F.col("bitmap").alias("__bitmap"))
        if parts > 1:
            some = some.filter((F.col("__bucket") - 1).between(k * per_part, (k + 1) * per_part - 1)) if parts <= FILTER_PARTS else some
        joined = out.join(F.broadcast(some) if parts <= FILTER_PARTS else some, F.col("__at") == F.col("__bucket"), "left")
        now = F.col("__set") | (F.col("__bitmap").isNotNull() & (octet.bitwiseAND(bit) != 0))
        out = joined.withColumn("__set", F.coalesce(now, F.lit(False))).drop("__bucket", "__bitmap")
    return out.select(*plain(own), F.col("__set").alias(name))


def _id_filter(rows: DataFrame, ids: DataFrame, id_col: str, part_bits: int) -> DataFrame | None:
    """``rows`` with ``__maybe``: false only where the identifier is surely not among ``ids``.

    A bitmap of 16 bits an identifier; None where it would not be broadcast.
    """
    bits = filter_bits(ids.count())
    if bits > FILTER_PARTS * part_bits:
        return None
    cell = F.pmod(F.xxhash64(*plain([id_col])), F.lit(bits)) + 1
    bitmaps = ids.select(cell.alias("c")).groupBy(F.expr("bitmap_bucket_number(c)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(c))").alias("bitmap"))
    return with_bit(rows, bitmaps, cell, bits, part_bits, "__maybe")


def maybe_ids(rows: DataFrame, ids: DataFrame, id_col: str, max_filter_bits: int = 1 << 27) -> DataFrame:
    """``rows`` with ``__maybe``; true for all where the filter would be too large."""
    tested = _id_filter(rows, ids, id_col, max_filter_bits)
    return rows.withColumn("__maybe", F.lit(True)) if tested is None else tested


def only_ids(rows: DataFrame, ids: DataFrame, id_col: str = "id", max_filter_bits: int = 1 << 27) -> DataFrame:
    """Rows that may be among ``ids``: a superset by bounded bitmaps or, beyond them, an exact join."""
    tested = _id_filter(rows, ids, id_col, max_filter_bits)
    return rows.join(ids, id_col, "left_semi") if tested is None else tested.filter("__maybe").drop("__maybe")


def without_ids(rows: DataFrame, ids: DataFrame, id_col: str = "doc_id", max_filter_bits: int = 1 << 27) -> DataFrame:
    """Rows that are not among ``ids``, exactly; rows that are surely not stay where they are."""
    tested = _id_filter(rows, ids, id_col, max_filter_bits)
    if tested is None:
        return rows.join(ids, id_col, "left_anti")
    checked = tested.filter("__maybe").drop("__maybe").join(ids, id_col, "left_anti")
    return tested.filter("not __maybe").drop("__maybe").unionByName(checked.select(*plain(rows.columns)))


def without_keys(rows: DataFrame, keys: DataFrame, of: dict[str, Column], part_bits: int = 1 << 27) -> DataFrame:
    """Rows whose values of ``of`` (by the names in ``keys``) are not among ``keys``; a null equals a null.

    The first of the keys is tested by bounded bitmaps: rows that cannot be among them do not move.
    """
    own, (first, *_) = rows.columns, of
    marked = rows.select(*plain(own), of[first].alias("__first"))
    tested = maybe_ids(marked, keys.select(F.col(first).alias("__first")), "__first", part_bits)
    near = tested.filter("__maybe").select(*plain(own), *[c.alias(f"{k}_own") for k, c in of.items()])
    alike = reduce(lambda a, b: a & b, [F.col(f"{k}_own").eqNullSafe(F.col(k)) for k in of])
    checked = near.join(keys, alike, "left_anti").select(*plain(own))
    return tested.filter("not __maybe").select(*plain(own)).unionByName(checked)
