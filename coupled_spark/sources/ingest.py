"""Tensors and side matrices from relational tables and coordinate files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coupled_spark.model import SideMatrix, SparseTensor


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def month_index(date: Column, first_year: int = 1995) -> Column:
    return (12 * (F.year(date) - first_year) + F.month(date) - 1).cast("long")


def dictionary(df: DataFrame, key: str) -> DataFrame:
    """``idx, key``: dense numbers by ascending key, for modes of few distinct values."""
    return df.select(F.col(key).alias("key")).distinct().select((F.row_number().over(Window.orderBy("key")) - 1).cast("long").alias("idx"), "key")


def dictionary_at_scale(df: DataFrame, key: str) -> DataFrame:
    """The same numbers without one task that sorts all keys: ranks within range partitions, and offsets.

    What reaches the driver is one count a partition.
    """
    from coupled_spark.sources.store import commit

    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    spread = commit(df.select(F.col(key).alias("key")).distinct().repartitionByRange(parts, "key").select("key", F.spark_partition_id().alias("part")), "dictionary")
    counts = sorted((r.part, r.n) for r in spread.groupBy("part").agg(F.count("*").alias("n")).collect())
    offsets, total = [], 0
    for part, n in counts:
        offsets.append((part, total))
        total += n
    offset = spark.createDataFrame(offsets, "part int, before long")
    rank = F.row_number().over(Window.partitionBy("part").orderBy("key")) - 1
    return spread.withColumn("rank", rank).join(F.broadcast(offset), "part").select((F.col("before") + F.col("rank")).alias("idx"), "key")


def places_at_scale(df: DataFrame, name: str, *order: Column) -> DataFrame:
    """``df`` with each row's place from 1 up in a total order, nulls as ``order`` puts them; without one task that sorts all rows."""
    from coupled_spark.sources.store import commit

    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    spread = commit(df.repartitionByRange(parts, *order).withColumn("__part", F.spark_partition_id()), "places")
    offsets, total = [], 0
    for part, n in sorted((r["__part"], r.n) for r in spread.groupBy("__part").agg(F.count("*").alias("n")).collect()):
        offsets.append((part, total))
        total += n
    offset = spark.createDataFrame(offsets, "__part int, __before long")
    rank = F.row_number().over(Window.partitionBy("__part").orderBy(*order))
    return spread.withColumn("__rank", rank).join(F.broadcast(offset), "__part").select(*df.columns, (F.col("__before") + F.col("__rank")).alias(name))


def customer_part_month(spark: SparkSession, sf_dir: str, agg: str = "sum") -> SparseTensor:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("part"), month_index(F.col("l_shipdate")).alias("month"), "l_quantity")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("customer"))
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    lengths = {"customer": table(spark, sf_dir, "customer").count(), "part": table(spark, sf_dir, "part").count(), "month": 83}
    return SparseTensor.from_frame(rows, ("customer", "part", "month"), "l_quantity", agg, lengths)


def part_supplier_month(spark: SparkSession, sf_dir: str) -> SparseTensor:
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supplier"), month_index(F.col("l_shipdate")).alias("month"), "l_quantity")
    return SparseTensor.from_frame(rows, ("part", "supplier", "month"), "l_quantity", lengths={"part": table(spark, sf_dir, "part").count(), "supplier": table(spark, sf_dir, "supplier").count(), "month": 83})


def type_nation_month(spark: SparkSession, sf_dir: str) -> SparseTensor:
    """The dense end: few part types and nations, every month."""
    part = table(spark, sf_dir, "part")
    types = F.broadcast(dictionary(part, "p_type"))
    lines = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", month_index(F.col("l_shipdate")).alias("month"), "l_quantity")
    coded = part.select("p_partkey", "p_type").join(types, F.col("p_type") == F.col("key")).select("p_partkey", F.col("idx").alias("type"))
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("nation"))
    rows = lines.join(coded, F.col("l_partkey") == F.col("p_partkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return SparseTensor.from_frame(rows, ("type", "nation", "month"), "l_quantity", lengths={"type": 6, "nation": 25, "month": 83})


def user_type_day(spark: SparkSession, sf_dir: str) -> SparseTensor:
    events = table(spark, sf_dir, "events")
    kinds = F.broadcast(dictionary(events, "event_type"))
    rows = events.select(F.col("user_id").alias("user"), "event_type", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day")).join(kinds, F.col("event_type") == F.col("key"))
    rows = rows.select("user", F.col("idx").alias("type"), "day", F.lit(1.0).alias("one"))
    return SparseTensor.from_frame(rows, ("user", "type", "day"), "one", lengths={"user": table(spark, sf_dir, "customer").count(), "type": 5, "day": 30})


def user_type_day_key(spark: SparkSession, sf_dir: str) -> SparseTensor:
    """As ``user_type_day``, with the number in the event's JSON as a fourth mode."""
    events = table(spark, sf_dir, "events")
    kinds = F.broadcast(dictionary(events, "event_type"))
    rows = events.join(kinds, F.col("event_type") == F.col("key")).select(F.col("user_id").alias("user"), F.col("idx").alias("type"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day"), F.get_json_object("props", "$.k").cast("long").alias("k"), F.lit(1.0).alias("one"))
    return SparseTensor.from_frame(rows, ("user", "type", "day", "k"), "one", lengths={"user": table(spark, sf_dir, "customer").count(), "type": 5, "day": 30, "k": 100})


def higher_order(spark: SparkSession, sf_dir: str, order: int) -> SparseTensor:
    """Customer, part, month, then supplier, order priority and return flag for orders 4 to 6."""
    line, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    priority, flag = F.broadcast(dictionary(orders, "o_orderpriority")), F.broadcast(dictionary(line, "l_returnflag"))
    rows = line.join(orders, line.l_orderkey == orders.o_orderkey)
    rows = rows.join(priority.select(F.col("idx").alias("priority"), F.col("key").alias("pk")), F.col("o_orderpriority") == F.col("pk")).join(flag.select(F.col("idx").alias("flag"), F.col("key").alias("fk")), F.col("l_returnflag") == F.col("fk"))
    rows = rows.select(F.col("o_custkey").alias("customer"), F.col("l_partkey").alias("part"), month_index(F.col("l_shipdate")).alias("month"), F.col("l_suppkey").alias("supplier"), "priority", "flag", "l_quantity")
    lengths = {"customer": table(spark, sf_dir, "customer").count(), "part": table(spark, sf_dir, "part").count(), "month": 83, "supplier": table(spark, sf_dir, "supplier").count(), "priority": 5, "flag": 3}
    modes = ("customer", "part", "month", "supplier", "priority", "flag")[:order]
    return SparseTensor.from_frame(rows, modes, "l_quantity", lengths=lengths)


def customer_nation(spark: SparkSession, sf_dir: str) -> SideMatrix:
    c = table(spark, sf_dir, "customer")
    return SideMatrix(c.select(F.col("c_custkey").alias("i"), F.col("c_nationkey").cast("long").alias("j"), F.lit(1.0).alias("val")), 25)


def part_category(spark: SparkSession, sf_dir: str, brand: bool = True) -> SideMatrix:
    """Part by type and, behind the types, by brand."""
    part = table(spark, sf_dir, "part")
    types, brands = F.broadcast(dictionary(part, "p_type")), F.broadcast(dictionary(part, "p_brand"))
    one = F.lit(1.0).alias("val")
    by_type = part.join(types, F.col("p_type") == F.col("key")).select(F.col("p_partkey").alias("i"), F.col("idx").alias("j"), one)
    if not brand:
        return SideMatrix(by_type, 6)
    by_brand = part.join(brands, F.col("p_brand") == F.col("key")).select(F.col("p_partkey").alias("i"), (F.col("idx") + 6).alias("j"), one)
    return SideMatrix(by_type.unionByName(by_brand), 31)


def neighbour_links(spark: SparkSession, sf_dir: str, reach: int = 3) -> SideMatrix:
    """Symmetric links of customers that follow each other by key within nation and segment."""
    c = table(spark, sf_dir, "customer")
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("c_custkey")
    ahead = c.select("c_custkey", F.array(*[F.lead("c_custkey", k).over(w) for k in range(1, reach + 1)]).alias("ahead"))
    ahead = ahead.select("c_custkey", F.explode("ahead").alias("o")).filter("o is not null")
    both = ahead.select(F.explode(F.array(F.struct(F.col("c_custkey").alias("i"), F.col("o").alias("j")), F.struct(F.col("o").alias("i"), F.col("c_custkey").alias("j")))).alias("p"))
    return SideMatrix(both.select("p.i", "p.j", F.lit(1.0).alias("val")), c.count())


def read_coordinate_text(spark: SparkSession, path: str, modes: tuple[str, ...], one_based: bool = False) -> SparseTensor:
    """White-space separated indices and a value a line."""
    parts = F.split(F.trim("value"), r"\s+")
    shift = 1 if one_based else 0
    rows = spark.read.text(path).filter(F.trim("value") != "").select(*[(F.get(parts, F.lit(k)).cast("long") - shift).alias(m) for k, m in enumerate(modes)], F.get(parts, F.lit(len(modes))).cast("double").alias("v"))
    return SparseTensor.from_frame(rows, modes, "v")


def coordinate_schema(modes: tuple[str, ...]) -> T.StructType:
    return T.StructType([T.StructField(m, T.LongType(), False) for m in modes] + [T.StructField("val", T.DoubleType(), False)])
