"""The relational surface around the methods: scans, joins, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coupled_spark.queries.tensor import MONTH, T1, T2B, f_, t1, t2b
from coupled_spark.sources.ingest import coordinate_schema, month_index, places_at_scale, table
from coupled_spark.sources.store import scratch

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


# ---- scans and sinks -------------------------------------------------------------------


@query("q60_scan_parquet", "SELECT l_orderkey, l_quantity FROM lineitem")
def q60(spark, d):
    return table(spark, d, "lineitem").select("l_orderkey", "l_quantity")


@query("q61_scan_roundtrip", f"WITH {T2B} SELECT f AS format, type, nation, month, val FROM t2b, (VALUES ('csv'), ('json'), ('orc')) g(f)")
def q61(spark, d):
    cells = t2b(spark, d)
    out = None
    for kind in ("csv", "json", "orc"):
        path = scratch(spark, kind)
        cells.df.select(*cells.modes, "val").write.format(kind).save(path)
        back = spark.read.schema(coordinate_schema(cells.modes)).format(kind).load(path).select(F.lit(kind).alias("format"), *cells.modes, "val")
        out = back if out is None else out.unionByName(back)
    return out


@query("q62_scan_pushdown", f"SELECT {MONTH} AS month, count(*) AS n FROM lineitem WHERE {MONTH} = 5 AND l_quantity > 25 GROUP BY 1")
def q62(spark, d):
    path = scratch(spark, "by-month")
    table(spark, d, "lineitem").select("l_quantity", month_index(F.col("l_shipdate")).alias("month")).write.partitionBy("month").parquet(path)
    return spark.read.parquet(path).filter("month = 5 and l_quantity > 25").groupBy(F.col("month").cast("long").alias("month")).agg(F.count("*").alias("n"))


# ---- projections and predicates ----------------------------------------------------------


@query("q63_project_exprs", "SELECT l_orderkey, l_quantity * 2 AS doubled, CAST(l_quantity AS BIGINT) AS whole FROM lineitem")
def q63(spark, d):
    return table(spark, d, "lineitem").select("l_orderkey", (F.col("l_quantity") * 2).alias("doubled"), F.col("l_quantity").cast("long").alias("whole"))


@query("q64_filter_predicates", "SELECT p_partkey FROM part WHERE (p_size BETWEEN 5 AND 20 OR p_brand IN ('Brand#11', 'Brand#12')) AND NOT p_name LIKE '%0' AND regexp_matches(p_type, '^[A-S]') AND p_type IS NOT DISTINCT FROM p_type")
def q64(spark, d):
    p = table(spark, d, "part")
    return p.filter((F.col("p_size").between(5, 20) | F.col("p_brand").isin("Brand#11", "Brand#12")) & ~F.col("p_name").like("%0") & F.col("p_type").rlike("^[A-S]") & F.col("p_type").eqNullSafe(F.col("p_type"))).select("p_partkey")


@query("q65_case_when", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 2 WHEN o_totalprice > 100000 THEN 1 ELSE 0 END AS band FROM orders")
def q65(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.when(F.col("o_totalprice") > 200000, 2).when(F.col("o_totalprice") > 100000, 1).otherwise(0).alias("band"))


@query("q66_null_handling", "SELECT c_custkey, coalesce(u.n, -1) AS n, nullif(c_nationkey, 3) AS nation, u.n IS NULL AS absent FROM customer LEFT JOIN (SELECT user_id, count(*) AS n FROM events GROUP BY 1) u ON c_custkey = user_id")
def q66(spark, d):
    u = table(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    c = table(spark, d, "customer").join(u, F.col("c_custkey") == F.col("user_id"), "left")
    return c.select("c_custkey", F.coalesce("n", F.lit(-1)).alias("n"), F.nullif(F.col("c_nationkey"), F.lit(3)).alias("nation"), F.col("n").isNull().alias("absent"))


@query("q67_sample_hash", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE (l_orderkey * 31 + l_linenumber * 7) % 100 < 10")
def q67(spark, d):
    return table(spark, d, "lineitem").filter(F.pmod(F.col("l_orderkey") * 31 + F.col("l_linenumber") * 7, F.lit(100)) < 10).select("l_orderkey", "l_linenumber", "l_partkey")


@query("q68_drop_duplicates", "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")
def q68(spark, d):
    return table(spark, d, "lineitem").select("l_partkey", "l_suppkey").dropDuplicates()


# ---- joins ------------------------------------------------------------------------------


def _line_orders(spark, d, hint):
    line, orders = table(spark, d, "lineitem"), table(spark, d, "orders")
    j = line.join(orders.hint(hint), line.l_orderkey == orders.o_orderkey)
    return j.groupBy("o_custkey").agg(F.sum("l_quantity").alias("quantity"))


LINE_ORDERS = "SELECT o_custkey, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"
query("q70_join_inner_hash", LINE_ORDERS)(lambda spark, d: _line_orders(spark, d, "shuffle_hash"))


@query("q71_join_sortmerge", "SELECT p_type, sum(l_quantity) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def q71(spark, d):
    line, part = table(spark, d, "lineitem"), table(spark, d, "part")
    return line.join(part.hint("merge"), line.l_partkey == part.p_partkey).groupBy("p_type").agg(F.sum("l_quantity").alias("quantity"))


@query("q72_join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def q72(spark, d):
    s, n, r = table(spark, d, "supplier"), table(spark, d, "nation"), table(spark, d, "region")
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("s_suppkey", "n_name", "r_name")


# Whole customers and whole orders; rows without a partner come from the price.
for _name, _how, _sql in (("q73_join_left", "left", "LEFT"), ("q74_join_full", "full", "FULL"), ("q74b_join_right", "right", "RIGHT")):

    @query(_name, f"SELECT c_custkey, o_orderkey FROM customer {_sql} JOIN orders ON c_custkey = o_custkey AND o_totalprice > 300000")
    def _outer(spark, d, how=_how):
        c, o = table(spark, d, "customer"), table(spark, d, "orders")
        return c.join(o, (c.c_custkey == o.o_custkey) & (o.o_totalprice > 300000), how).select("c_custkey", "o_orderkey")


@query("q75_join_semi", "SELECT event_id FROM events WHERE user_id IN (SELECT c_custkey FROM customer WHERE c_nationkey < 5)")
def q75(spark, d):
    e, c = table(spark, d, "events"), table(spark, d, "customer").filter("c_nationkey < 5")
    return e.join(c, e.user_id == c.c_custkey, "left_semi").select("event_id")


@query("q76_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000)")
def q76(spark, d):
    c, o = table(spark, d, "customer"), table(spark, d, "orders").filter("o_totalprice > 150000")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@query("q77_join_cross", "SELECT r_name, c_mktsegment FROM region, (SELECT DISTINCT c_mktsegment FROM customer)")
def q77(spark, d):
    return table(spark, d, "region").select("r_name").crossJoin(table(spark, d, "customer").select("c_mktsegment").distinct())


@query("q78_join_theta", "SELECT a.p_size AS small, b.p_size AS large FROM (SELECT DISTINCT p_size FROM part) a JOIN (SELECT DISTINCT p_size FROM part) b ON a.p_size < b.p_size")
def q78(spark, d):
    s = table(spark, d, "part").select("p_size").distinct()
    return s.select(F.col("p_size").alias("small")).join(s.select(F.col("p_size").alias("large")), F.col("small") < F.col("large"))


@query("q79_join_range", "WITH b AS (SELECT range AS k, DATE '2024-01-01' + CAST(range * 7 AS INT) AS lo, DATE '2024-01-01' + CAST(range * 7 + 7 AS INT) AS hi FROM range(5)) SELECT k, count(*) AS n FROM b JOIN events ON CAST(ts AS DATE) >= lo AND CAST(ts AS DATE) < hi GROUP BY k")
def q79(spark, d):
    b = spark.range(5).select(F.col("id").alias("k"), F.expr("date_add(date'2024-01-01', cast(id * 7 as int))").alias("lo"), F.expr("date_add(date'2024-01-01', cast(id * 7 + 7 as int))").alias("hi"))
    e = table(spark, d, "events").select(F.col("ts").cast("date").alias("day"))
    return e.join(F.broadcast(b), (F.col("day") >= F.col("lo")) & (F.col("day") < F.col("hi"))).groupBy("k").agg(F.count("*").alias("n"))


@query("q80_join_asof", "WITH o AS (SELECT o_custkey AS u, o_orderdate + INTERVAL 8 YEAR AS moved, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) SELECT event_id, o_orderkey FROM events ASOF LEFT JOIN o ON user_id = u AND ts >= moved")
def q80(spark, d):
    """One sort of both sides together: the last order seen so far goes with each event."""
    o = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("u"), F.expr("o_orderdate + interval 8 years").alias("at")).agg(F.max("o_orderkey").alias("o_orderkey"))
    left = table(spark, d, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("at"), "event_id", F.lit(None).cast("long").alias("o_orderkey"), F.lit(1).alias("late"))
    right = o.select("u", F.col("at").cast("timestamp_ntz").alias("at"), F.lit(None).cast("long").alias("event_id"), "o_orderkey", F.lit(0).alias("late"))
    w = Window.partitionBy("u").orderBy("at", "late").rowsBetween(Window.unboundedPreceding, 0)
    return left.unionByName(right).withColumn("seen", F.last("o_orderkey", ignorenulls=True).over(w)).filter("late = 1").select("event_id", F.col("seen").alias("o_orderkey"))


@query("q81_join_self", "SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND b.c_custkey BETWEEN a.c_custkey + 1 AND a.c_custkey + 100")
def q81(spark, d):
    """Keys that lie at most 100 apart are in one stretch of 100 keys or in neighbouring ones, so the stretch is a join key, too."""
    c = table(spark, d, "customer").withColumn("stretch", F.expr("(c_custkey - pmod(c_custkey, 100)) div 100"))
    a = c.select(F.col("c_custkey").alias("a"), "c_nationkey", "c_mktsegment", F.explode(F.array("stretch", F.col("stretch") + 1)).alias("stretch"))
    b = c.select(F.col("c_custkey").alias("b"), "c_nationkey", "c_mktsegment", "stretch")
    return a.join(b, ["stretch", "c_nationkey", "c_mktsegment"]).filter((F.col("b") > F.col("a")) & (F.col("b") <= F.col("a") + 100)).select("a", "b")


@query("q82_join_skewed", "SELECT event_type, weight, count(*) AS n FROM events JOIN (SELECT event_type AS t, length(event_type) AS weight FROM events GROUP BY ALL) k ON event_type = t GROUP BY 1, 2")
def q82(spark, d):
    """Five keys hold all rows: the small side is copied to salts, so that a key is spread over tasks."""
    salts = 8
    e = table(spark, d, "events").select("event_type", F.pmod(F.xxhash64("event_id"), F.lit(salts)).alias("salt"))
    k = table(spark, d, "events").select("event_type").distinct().withColumn("weight", F.length("event_type").cast("long"))
    copies = k.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return e.join(copies.hint("shuffle_hash"), ["event_type", "salt"]).groupBy("event_type", "weight").agg(F.count("*").alias("n"))


@query("q82b_join_multi", "SELECT p_brand, s_nationkey, o_orderpriority, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL")
def q82b(spark, d):
    line, o, p, s = (table(spark, d, n) for n in ("lineitem", "orders", "part", "supplier"))
    j = line.join(o, line.l_orderkey == o.o_orderkey).join(p, line.l_partkey == p.p_partkey).join(s, line.l_suppkey == s.s_suppkey)
    return j.groupBy("p_brand", "s_nationkey", "o_orderpriority").agg(F.sum("l_quantity").alias("quantity"))


# ---- aggregates --------------------------------------------------------------------------


@query("q83_agg_hash", "SELECT l_returnflag, sum(l_quantity) AS s, count(*) AS n, round(avg(l_quantity), 6) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY 1")
def q83(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum("l_quantity").alias("s"), F.count("*").alias("n"), F.round(F.avg("l_quantity"), 6).alias("a"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@query("q84_agg_sort", "SELECT o_custkey, string_agg(DISTINCT o_orderpriority, ',' ORDER BY o_orderpriority) AS priorities, max(o_orderkey) AS last_order FROM orders GROUP BY 1")
def q84(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_set("o_orderpriority")), ",").alias("priorities"), F.max_by("o_orderkey", "o_orderkey").alias("last_order"))


@query("q85_agg_two_phase", "SELECT l_partkey, sum(l_quantity) AS s FROM lineitem GROUP BY 1")
def q85(spark, d):
    part = table(spark, d, "lineitem").withColumn("bucket", F.pmod(F.xxhash64("l_orderkey"), F.lit(8))).groupBy("l_partkey", "bucket").agg(F.sum("l_quantity").alias("s"))
    return part.groupBy("l_partkey").agg(F.sum("s").alias("s"))


@query("q86_agg_distinct", "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, sum(DISTINCT l_quantity) AS s FROM lineitem")
def q86(spark, d):
    return table(spark, d, "lineitem").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"), F.sum_distinct("l_quantity").alias("s"))


@query("q87_rollup", "SELECT o_orderpriority, o_orderstatus, grouping(o_orderpriority, o_orderstatus)::BIGINT AS gid, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderpriority, o_orderstatus)")
def q87(spark, d):
    return table(spark, d, "orders").rollup("o_orderpriority", "o_orderstatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")).select("o_orderpriority", "o_orderstatus", "gid", "n")


@query("q88_cube", "SELECT l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::BIGINT AS gid, sum(l_quantity) AS s FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def q88(spark, d):
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.sum("l_quantity").alias("s"))


def _sql(name: str, text: str, views: tuple[str, ...], sql: str | None = None) -> None:
    """A query that is SQL text in Spark, too."""

    def run(spark, d):
        for v in views:
            table(spark, d, v).createOrReplaceTempView(v)
        return spark.sql(text)

    query(name, sql or text)(run)


_sql("q89_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())", ("lineitem",))
_sql("q90_agg_filter", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(*) AS n FROM events GROUP BY user_id", ("events",))


ALL_NATIONS = range(25)


@query("q91_pivot", f"WITH {T2B} SELECT type, " + ", ".join(f"sum(val) FILTER (nation = {n}) AS n{n}" for n in ALL_NATIONS) + " FROM t2b GROUP BY type")
def q91(spark, d):
    wide = t2b(spark, d).df.groupBy("type").pivot("nation", list(ALL_NATIONS)).agg(F.sum("val"))
    return wide.select("type", *[F.col(str(n)).alias(f"n{n}") for n in ALL_NATIONS])


@query("q91b_unpivot", f"WITH {T2B} SELECT type, 'n' || nation AS name, sum(val) AS val FROM t2b GROUP BY ALL")
def q91b(spark, d):
    return q91(spark, d).unpivot("type", [f"n{n}" for n in ALL_NATIONS], "name", "val").filter("val is not null")


@query("q92_approx_distinct")
def q92(spark, d):
    return table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_orderkey").alias("orders"))


@query("q93_percentiles", "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY 1")
def q93(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


@query("q94_stats", "SELECT round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS vp, round(corr(l_quantity, l_partkey), 6) AS r, round(covar_samp(l_quantity, l_partkey), 4) AS cov FROM lineitem")
def q94(spark, d):
    return table(spark, d, "lineitem").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("vp"), F.round(F.corr("l_quantity", "l_partkey"), 6).alias("r"), F.round(F.covar_samp("l_quantity", "l_partkey"), 4).alias("cov"))


@query("q95_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def q95(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n > 12")


@query("q96_agg_global", f"SELECT sum({f_(0, 0, 'c_custkey')} * {f_(0, 0, 'c_custkey')}) AS g00, sum({f_(0, 0, 'c_custkey')} * {f_(0, 1, 'c_custkey')}) AS g01, sum({f_(0, 1, 'c_custkey')} * {f_(0, 1, 'c_custkey')}) AS g11 FROM customer")
def q96(spark, d):
    from coupled_spark.functions.start import dyadic

    a = table(spark, d, "customer").select(dyadic(F.col("c_custkey"), 0, 0).alias("a"), dyadic(F.col("c_custkey"), 0, 1).alias("b"))
    return a.agg(F.sum(F.col("a") * F.col("a")).alias("g00"), F.sum(F.col("a") * F.col("b")).alias("g01"), F.sum(F.col("b") * F.col("b")).alias("g11"))


@query("q97_bool_bit", "SELECT event_type, bool_and(value >= 0) AS all_positive, bool_or(user_id = 0) AS any_zero, count_if(user_id % 2 = 0)::BIGINT AS even, bit_xor(user_id) AS x FROM events GROUP BY 1")
def q97(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.bool_and(F.col("value") >= 0).alias("all_positive"), F.bool_or(F.col("user_id") == 0).alias("any_zero"), F.count_if(F.col("user_id") % 2 == 0).alias("even"), F.bit_xor("user_id").alias("x"))


# ---- windows, sorts, top-k, sets ----------------------------------------------------------


@query("q100_rank_family", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w2 AS rk, dense_rank() OVER w2 AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), w2 AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def q100(spark, d):
    w, w2 = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, d, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w2).cast("long").alias("rk"), F.dense_rank().over(w2).cast("long").alias("dr"))


@query("q101_lag_lead", "SELECT c_custkey, lag(c_custkey) OVER w AS before, lead(c_custkey, 2) OVER w AS after FROM customer WINDOW w AS (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_custkey)")
def q101(spark, d):
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("c_custkey")
    return table(spark, d, "customer").select("c_custkey", F.lag("c_custkey").over(w).alias("before"), F.lead("c_custkey", 2).over(w).alias("after"))


@query("q102_running_sum", "SELECT o_orderkey, count(*) OVER w AS n, (sum(o_orderkey) OVER w)::BIGINT AS s FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)")
def q102(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "orders").select("o_orderkey", F.count("*").over(w).alias("n"), F.sum("o_orderkey").over(w).alias("s"))


DAYS = "SELECT user_id, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, event_id FROM events"


@query("q103_range_frame", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY day RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS n FROM ({DAYS})")
def q103(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("day").rangeBetween(-3, 0)).alias("n"))


@query("q104_ntile_percent_rank", "SELECT p_partkey, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_retailprice, p_partkey)")
def q104(spark, d):
    w = Window.partitionBy("p_type").orderBy("p_retailprice", "p_partkey")
    return table(spark, d, "part").select("p_partkey", F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("q105_first_last_nth", "SELECT o_orderkey, first_value(o_orderkey) OVER w AS f, last_value(o_orderkey) OVER w AS l, nth_value(o_orderkey, 2) OVER w AS s FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def q105(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "orders").select("o_orderkey", F.first("o_orderkey").over(w).alias("f"), F.last("o_orderkey").over(w).alias("l"), F.nth_value("o_orderkey", 2).over(w).alias("s"))


@query("q106_moving_avg", f"SELECT month, round(avg(s) OVER (ORDER BY month ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS mean FROM (SELECT {MONTH} AS month, sum(l_quantity) AS s FROM lineitem GROUP BY 1)")
def q106(spark, d):
    by_month = table(spark, d, "lineitem").groupBy(month_index(F.col("l_shipdate")).alias("month")).agg(F.sum("l_quantity").alias("s"))
    return by_month.select("month", F.round(F.avg("s").over(Window.orderBy("month").rowsBetween(-1, 1)), 6).alias("mean"))


TOKENS = "SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z0-9]+')) AS token FROM documents"


@query("q107_dense_index", f"SELECT row_number() OVER (ORDER BY token) - 1 AS idx, token AS key FROM (SELECT DISTINCT token FROM ({TOKENS}) WHERE token <> '')")
def q107(spark, d):
    from coupled_spark.sources.ingest import dictionary_at_scale

    tokens = table(spark, d, "documents").select(F.explode(F.split(F.lower("text"), "[^a-z0-9]+")).alias("token")).filter("token <> ''")
    return dictionary_at_scale(tokens, "token")


@query("q108_sort_nulls", "SELECT c_custkey, n, row_number() OVER (ORDER BY n ASC NULLS LAST, c_custkey) AS place FROM customer LEFT JOIN (SELECT user_id, count(*) AS n FROM events GROUP BY 1) u ON c_custkey = user_id")
def q108(spark, d):
    u = table(spark, d, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    c = table(spark, d, "customer").join(u, F.col("c_custkey") == F.col("user_id"), "left").select("c_custkey", "n")
    return places_at_scale(c, "place", F.asc_nulls_last("n"), F.asc("c_custkey"))


@query("q109_limit_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def q109(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("q110_topk_per_group", "SELECT c_mktsegment, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) <= 3")
def q110(spark, d):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, d, "customer").withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("c_mktsegment", "c_custkey")


@query("q111_offset", "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 20 OFFSET 40")
def q111(spark, d):
    return table(spark, d, "part").select("p_partkey").orderBy("p_partkey").offset(40).limit(20)


def _nations(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))


def _customers_and_users(spark, d):
    return table(spark, d, "customer").select(F.col("c_custkey").alias("k")), table(spark, d, "events").select(F.col("user_id").alias("k"))


# The nations of all customers and suppliers are the same, so EXCEPT takes customers without events.
NATIONS, ACTIVE = ("SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"), ("SELECT c_custkey AS k FROM customer", "SELECT user_id AS k FROM events")
for _name, _op, _f, _pair, _sides in (
    ("q112_union_all", "UNION ALL", lambda a, b: a.unionByName(b), NATIONS, _nations),
    ("q113_union_distinct", "UNION", lambda a, b: a.unionByName(b).distinct(), NATIONS, _nations),
    ("q114_intersect", "INTERSECT", lambda a, b: a.intersect(b), NATIONS, _nations),
    ("q114b_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b), NATIONS, _nations),
    ("q115_except", "EXCEPT", lambda a, b: a.subtract(b), ACTIVE, _customers_and_users),
    ("q116_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b), NATIONS, _nations),
):
    query(_name, f" {_op} ".join(_pair))(lambda spark, d, f=_f, sides=_sides: f(*sides(spark, d)))


# ---- scalar functions ------------------------------------------------------------------------


@query("q120_string", "SELECT p_partkey, upper(p_type) AS u, lower(p_brand) AS l, substring(p_name, 1, 4) AS s, split_part(p_brand, '#', 2) AS b, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, regexp_replace(p_name, '[aeiou]', '_', 'g') AS blanked, concat_ws('-', p_type, p_brand) AS joined, length(trim(p_name)) AS len, lpad(CAST(p_size AS VARCHAR), 5, '0') AS padded FROM part")
def q120(spark, d):
    return table(spark, d, "part").select(
        "p_partkey", F.upper("p_type").alias("u"), F.lower("p_brand").alias("l"), F.substring("p_name", 1, 4).alias("s"), F.get(F.split("p_brand", "#"), F.lit(1)).alias("b"),
        F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.regexp_replace("p_name", "[aeiou]", "_").alias("blanked"), F.concat_ws("-", "p_type", "p_brand").alias("joined"), F.length(F.trim("p_name")).cast("long").alias("len"), F.lpad(F.col("p_size").cast("string"), 5, "0").alias("padded"),
    )


@query("q121_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS trunc, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH, '%Y-%m') AS next_month, strftime(last_day(CAST(o_orderdate AS DATE)), '%Y-%m-%d') AS last, 12 * (year(o_orderdate) - 1995) + month(o_orderdate) - 1 AS idx FROM orders")
def q121(spark, d):
    o, day = table(spark, d, "orders"), F.col("o_orderdate").cast("date")
    return o.select("o_orderkey", F.year(day).cast("long").alias("y"), F.month(day).cast("long").alias("m"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("trunc"), F.datediff(day, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.add_months(day, 1), "yyyy-MM").alias("next_month"), F.date_format(F.last_day(day), "yyyy-MM-dd").alias("last"), month_index(day).alias("idx"))


@query("q122_math", "SELECT l_orderkey, l_linenumber, l_partkey, abs(l_quantity - 25) AS a, round(sqrt(l_quantity), 6) AS r, round(pow(l_quantity, 2), 2) AS p, round(ln(l_quantity), 6) AS lg, (l_partkey - 50) % 7 + CASE WHEN (l_partkey - 50) % 7 < 0 THEN 7 ELSE 0 END AS m, greatest(l_partkey, l_suppkey) AS g, least(l_partkey, l_suppkey) AS l, sign(l_quantity - 25)::DOUBLE AS s FROM lineitem")
def q122(spark, d):
    q = F.col("l_quantity")
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.abs(q - 25).alias("a"), F.round(F.sqrt(q), 6).alias("r"), F.round(F.pow(q, F.lit(2)), 2).alias("p"), F.round(F.log(q), 6).alias("lg"), F.pmod(F.col("l_partkey") - 50, F.lit(7)).alias("m"), F.greatest("l_partkey", "l_suppkey").alias("g"), F.least("l_partkey", "l_suppkey").alias("l"), F.signum(q - 25).alias("s"))


@query("q123_array", "SELECT vec_id, len(embedding) AS n, round(embedding[3]::DOUBLE, 5) AS third, list_contains(embedding, embedding[1]) AS holds, round(list_sum(embedding[1:4]), 4) AS four, round(list_sort(embedding)[1]::DOUBLE, 5) AS least FROM embeddings")
def q123(spark, d):
    e = F.col("embedding")
    return table(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(F.element_at(e, 3).cast("double"), 5).alias("third"), F.array_contains(e, F.element_at(e, 1)).alias("holds"), F.round(F.aggregate(F.slice(e, 1, 4), F.lit(0.0), lambda a, x: a + x), 4).alias("four"), F.round(F.element_at(F.sort_array(e), 1).cast("double"), 5).alias("least"))


@query("q124_array_hof", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS squared, len(list_filter(embedding, lambda x: x > 0)) AS positive, len(list_filter(embedding, lambda x: x > 2)) > 0 AS any_large FROM embeddings")
def q124(spark, d):
    e = F.col("embedding")
    return table(spark, d, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(e, e, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("squared"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), F.exists(e, lambda x: x > 2).alias("any_large"))


@query("q125_map", "SELECT p_partkey, 'brand=' || p_brand || ';type=' || p_type AS flat, p_type AS t, 2::BIGINT AS n FROM part")
def q125(spark, d):
    m = F.create_map(F.lit("brand"), F.col("p_brand"), F.lit("type"), F.col("p_type"))
    p = table(spark, d, "part").select("p_partkey", m.alias("m"))
    flat = F.array_join(F.transform(F.sort_array(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k))), ";")
    return p.select("p_partkey", flat.alias("flat"), F.element_at("m", F.lit("type")).alias("t"), F.size("m").cast("long").alias("n"))


@query("q126_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def q126(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("q127_struct", "SELECT o_custkey, max(o_orderdate) AS last, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS last_key FROM orders GROUP BY 1")
def q127(spark, d):
    best = table(spark, d, "orders").groupBy("o_custkey").agg(F.max(F.struct("o_orderdate", "o_orderkey")).alias("m"))
    return best.select("o_custkey", F.col("m.o_orderdate").alias("last"), F.col("m.o_orderkey").alias("last_key"))


@query("q128_explode", "SELECT vec_id, unnest(range(len(embedding))) AS r, round(unnest(embedding)::DOUBLE, 6) AS val FROM embeddings")
def q128(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("r", "v")).select("vec_id", F.col("r").cast("long").alias("r"), F.round(F.col("v").cast("double"), 6).alias("val"))


@query("q129_collect", "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderdate, o_orderkey) AS keys FROM orders GROUP BY 1")
def q129(spark, d):
    g = table(spark, d, "orders").groupBy("o_custkey").agg(F.sort_array(F.collect_list(F.struct("o_orderdate", "o_orderkey"))).alias("s"))
    return g.select("o_custkey", F.array_join(F.transform("s", lambda x: x["o_orderkey"].cast("string")), ",").alias("keys"))


@query("q130_hash_bucket", "SELECT l_partkey % 16 AS bucket, count(*) AS n FROM lineitem GROUP BY 1")
def q130(spark, d):
    return table(spark, d, "lineitem").groupBy(F.pmod("l_partkey", F.lit(16)).alias("bucket")).agg(F.count("*").alias("n"))


@query("q131_decimal_cast", "SELECT l_orderkey, l_linenumber, l_partkey, CAST(l_partkey AS DECIMAL(38,0)) * 1000000000000 + l_suppkey AS wide FROM lineitem")
def q131(spark, d):
    wide = (F.col("l_partkey").cast("decimal(20,0)") * F.lit(1000000000000).cast("decimal(13,0)") + F.col("l_suppkey").cast("decimal(20,0)")).cast("decimal(38,0)")
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", wide.alias("wide"))


@query("q132_interval", "SELECT o_orderkey, o_orderdate + INTERVAL 36 HOUR AS later, date_diff('hour', o_orderdate, o_orderdate + INTERVAL 36 HOUR) AS hours FROM orders")
def q132(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", "o_orderdate", F.expr("o_orderdate + interval 36 hours").alias("later"))
    return o.select("o_orderkey", "later", F.expr("timestampdiff(HOUR, o_orderdate, later)").alias("hours"))


@query("q133_tokens", f"SELECT doc_id, token, count(*) AS n FROM ({TOKENS}) WHERE token <> '' GROUP BY ALL")
def q133(spark, d):
    return table(spark, d, "documents").select("doc_id", F.explode(F.split(F.lower("text"), "[^a-z0-9]+")).alias("token")).filter("token <> ''").groupBy("doc_id", "token").agg(F.count("*").alias("n"))


# ---- SQL surface ---------------------------------------------------------------------------------


_sql("q152_sql_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)", ("orders",))
_sql("q153_sql_exists_in", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F') AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey < 3) AND NOT EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey AND event_type = 'click')", ("customer", "orders", "nation", "events"))
_sql("q154_sql_lateral", "SELECT n_name, k FROM nation, LATERAL (SELECT n_nationkey * 2 AS k) t", ("nation",))


@query("q64b_idx_semi", f"WITH {T1} SELECT customer, part, month FROM t1 WHERE customer IN (SELECT c_custkey FROM customer WHERE c_nationkey = 3)")
def q64b(spark, d) -> DataFrame:
    c = table(spark, d, "customer").filter("c_nationkey = 3").select(F.col("c_custkey").alias("customer"))
    return t1(spark, d).idx().join(c, "customer", "left_semi")
