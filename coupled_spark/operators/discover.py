"""Reading concepts from factors: top entries, seasons, links among users."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coupled_spark.model import Factor, SideMatrix
from coupled_spark.operators.als import with_signs

#: An entry counts as present in a column by a rank of at most this, and within its first tenth.
PRESENT_AT = 50


def present_rank(factor: Factor, present_at: int = PRESENT_AT) -> int:
    return max(1, min(present_at, factor.length // 10))


def ranked(factor: Factor, k: int, parts: int = 16) -> DataFrame:
    """``r, idx, val, rank`` of the ``k`` largest entries of every column, ties by index.

    A column counts with its largest entry positive. It is as long as its mode: ranks are taken within hash parts of it first,
    and only each part's leaders meet.
    """
    long = with_signs(factor).as_long()
    order = (F.col("val").desc(), F.col("idx"))
    local = long.withColumn("part", F.pmod(F.xxhash64("idx"), F.lit(parts))).withColumn("rank", F.row_number().over(Window.partitionBy("r", "part").orderBy(*order))).filter(F.col("rank") <= k)
    return local.select("r", "idx", "val").withColumn("rank", F.row_number().over(Window.partitionBy("r").orderBy(*order))).filter(F.col("rank") <= k)


def presence(factor: Factor, present_at: int = PRESENT_AT) -> DataFrame:
    """``idx, share``: in which share of columns an entry is among the first ``present_rank``."""
    return ranked(factor, present_rank(factor, present_at)).groupBy("idx").agg((F.count("*") / F.lit(float(factor.rank))).alias("share"))


def top_entries(factor: Factor, k: int, max_presence: float = 0.8, present_at: int = PRESENT_AT) -> DataFrame:
    """``concept, rank, idx, weight``, after entries that are high in nearly every column are left out."""
    general = presence(factor, present_at).filter(F.col("share") > max_presence).select("idx")
    # k more entries than are asked for, for each general one that may go
    pool = ranked(factor, k + present_at).join(general, "idx", "left_anti")
    again = F.row_number().over(Window.partitionBy("r").orderBy(F.col("val").desc(), F.col("idx")))
    return pool.withColumn("rank", again).filter(F.col("rank") <= k).select(F.col("r").alias("concept"), "rank", "idx", F.col("val").alias("weight"))


def top_concepts(factors: dict[str, Factor], labels: dict[str, DataFrame], k: int = 5, max_presence: float = 0.8, present_at: int = PRESENT_AT) -> DataFrame:
    """``concept, mode, rank, key, weight`` over all factors; ``labels`` maps a mode to ``idx, key``."""
    out = []
    for mode, f in factors.items():
        top = top_entries(f, k, max_presence, present_at)
        if mode in labels:
            top = top.join(labels[mode].select("idx", F.col("key").cast("string").alias("key")), "idx", "left")
        else:
            top = top.withColumn("key", F.col("idx").cast("string"))
        out.append(top.select("concept", F.lit(mode).alias("mode"), "rank", "key", "weight"))
    return reduce(DataFrame.unionByName, out)


def temporal_profile(time: Factor) -> DataFrame:
    """``r, idx, score``: every month of a time factor relative to its column's largest, which is positive."""
    long = with_signs(time).as_long()
    best = long.groupBy("r").agg(F.max("val").alias("best"))
    return long.join(F.broadcast(best), "r").select("r", "idx", (F.col("val") / F.col("best")).alias("score"))


def seasonality(profile: DataFrame) -> DataFrame:
    """``r, peak_to_mean``: how far a concept's best month of the year stands over its average one."""
    by_month = profile.groupBy("r", F.pmod("idx", F.lit(12)).alias("month")).agg(F.avg("score").alias("score"))
    return by_month.groupBy("r").agg((F.max("score") / F.avg("score")).alias("peak_to_mean"))


def linked_share(users: Factor, links: SideMatrix, k: int = 20) -> DataFrame:
    """``concept, pairs, linked, share``: linked pairs among each concept's ``k`` highest users."""
    top = ranked(users, k).select("r", "idx")
    a, b = top.withColumnRenamed("idx", "i"), top.withColumnRenamed("idx", "j")
    pairs = a.join(b, "r").filter("i < j")  # k^2 pairs a concept
    found = links.df.select("i", "j").distinct().withColumn("hit", F.lit(1))
    counted = pairs.join(found, ["i", "j"], "left").groupBy(F.col("r").alias("concept")).agg(F.count("*").alias("pairs"), F.count("hit").alias("linked"))
    return counted.select("concept", "pairs", "linked", (F.col("linked") / F.col("pairs")).alias("share"))
