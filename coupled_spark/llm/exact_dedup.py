"""Exact deduplication by two Bloom passes, in DataFrame functions alone.

Identifiers and SHA-256 digests are written once; texts never move. Pass one counts
how many rows fall on each cell of a Bloom filter and keeps, as bitmaps, the cells
that two rows or more have hit. Pass two tests every row: a row with a cell that
nobody else hit is unique and goes straight through; only the others are shuffled,
by digest, to be grouped exactly. Groups are summed before they are shuffled, and
their verdicts come back by a broadcast of checked size or by a join whose hot keys
adaptive execution can split, as both of its sides are read from storage.

The filter has about ``bits_per_row`` bits for each row. It is broadcast in up to
eight parts of ``max_broadcast_bits`` / 8 bytes; a larger one is joined by its bucket
number, a shuffle of identifiers and digests.

Defined cases: a null text counts as empty, and all empty texts are one group.
Of equal texts the row with the largest identifier stays (a null identifier is
the smallest). Rows that repeat identifier and text both carry the same verdict.
An empty table gives no rows. ``exact_dedup`` passes further columns through, except
that columns of the result's names are replaced; ``drop_copies`` returns all columns
as they came, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import filter_bits, materialise, plain, settle, table, utf8, with_bit, without_keys

_VERDICT = ("keep_id", "group_size", "kept", "text_sha256")
#: Verdicts of so many groups (about 70 bytes each) are broadcast; of more they are joined.
_BROADCAST_GROUPS = 200_000


def _cell(seed: int, bits: int):
    return F.pmod(F.xxhash64(F.col("__digest"), F.lit(seed)), F.lit(bits)) + 1


def _digest(text_col: str):
    return F.unhex(F.sha2(utf8(*plain([text_col])), 256))


def repeated_cells(digests: DataFrame, bits: int, hashes: int) -> DataFrame:
    """Bitmaps, by hash function and bucket, of the cells hit at least twice; counts are summed before they are shuffled."""
    cells = digests.select(F.explode(F.array(*[F.struct(F.lit(k).alias("k"), _cell(k, bits).alias("cell")) for k in range(hashes)])).alias("c"))
    crowded = cells.groupBy("c.k", "c.cell").agg(F.count("*").alias("hits")).filter("hits > 1")
    return crowded.groupBy("k", F.expr("bitmap_bucket_number(cell)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(cell))").alias("bitmap"))


def _judged(rows: DataFrame, keys: DataFrame, bits_per_row: int, hashes: int, max_broadcast_bits: int) -> DataFrame:
    """``rows`` (with ``__id`` and ``__digest``) and the verdicts that ``keys``, the same two columns of the same rows, give."""
    bits = filter_bits(keys.count(), bits_per_row)
    bitmaps = materialise(repeated_cells(keys.select("__digest"), bits, hashes), "cells")

    def tested(some: DataFrame) -> DataFrame:
        for k in range(hashes):
            some = with_bit(some, bitmaps.filter(F.col("k") == k), _cell(k, bits), bits, max_broadcast_bits, f"__hit{k}")
        return some.withColumn("__hit", F.expr(" and ".join(f"__hit{k}" for k in range(hashes)))).drop(*[f"__hit{k}" for k in range(hashes)])

    groups = tested(keys).filter("__hit").groupBy(F.col("__digest").alias("__group")).agg(F.max("__id").alias("__keep"), F.count("*").alias("__size"))
    groups = materialise(groups.filter("__size > 1"), "groups")
    near = F.broadcast(groups) if groups.count() <= _BROADCAST_GROUPS else groups
    seen = tested(rows)
    settled = seen.filter("__hit").join(near, F.col("__digest") == F.col("__group"), "left").drop("__group")
    through = seen.filter("not __hit").select("*", F.lit(None).cast(groups.schema["__keep"].dataType).alias("__keep"), F.lit(None).cast("long").alias("__size"))
    return settled.unionByName(through)


def exact_dedup(
    df: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    *,
    bits_per_row: int = 16,
    hashes: int = 2,
    max_broadcast_bits: int = 1 << 27,
) -> DataFrame:
    """Every input row with ``keep_id``, ``group_size``, ``kept`` and ``text_sha256``."""
    own = [c for c in df.columns if c not in _VERDICT]
    keys = _keys(df, id_col, text_col)
    rows = df.select(*plain(own), F.col(f"`{id_col}`").alias("__id"), _digest(text_col).alias("__digest"))
    return _judged(rows, keys, bits_per_row, hashes, max_broadcast_bits).select(*plain(own), *_verdict())


def exact_verdicts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, bits_per_row: int = 16, hashes: int = 2, max_broadcast_bits: int = 1 << 27) -> DataFrame:
    """``doc_id, keep_id, group_size, kept, text_sha256`` of every row: texts are read once."""
    keys = _keys(df, id_col, text_col)
    return _judged(keys, keys, bits_per_row, hashes, max_broadcast_bits).select(F.col("__id").alias("doc_id"), *_verdict())


def _keys(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return materialise(df.select(F.col(f"`{id_col}`").alias("__id"), _digest(text_col).alias("__digest")), "digests")


def _verdict() -> list[Column]:
    alone = F.col("__size").isNull()
    return [
        F.when(alone, F.col("__id")).otherwise(F.col("__keep")).alias("keep_id"),
        F.coalesce("__size", F.lit(1).cast("long")).alias("group_size"),
        (alone | F.col("__id").eqNullSafe(F.col("__keep"))).alias("kept"),
        F.lower(F.hex("__digest")).alias("text_sha256"),
    ]


def drop_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``df`` without the rows that are not kept; rows that are surely not among them stay where they are."""

    def dropped() -> DataFrame:
        found = exact_verdicts(df, id_col, text_col, **options).filter("not kept")
        return found.select(F.col("doc_id").alias("__id"), F.unhex("text_sha256").alias("__digest")).distinct()

    return without_keys(df, settle(dropped, "copies"), {"__id": F.col(f"`{id_col}`"), "__digest": _digest(text_col)})


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return settle(lambda: exact_verdicts(table(spark, sf_dir, "documents")), "exact")


ORACLE = """
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
