"""Queries of the factorization methods on the given tables, with SQL for the same rows.

All factors start from portable dyadic values, so that sums of products are exact
in doubles and need no rounding; what follows an inverse is rounded on both sides.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import cache, reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.functions.start import SIDE_SLOT, dyadic_sql, hash_factor, key_factor, start
from coupled_spark.model import CoupledProblem, Factor, FactorSet, SparseTensor
from coupled_spark.operators import algebra, baselines, discover
from coupled_spark.operators.als import coupled_als, cp_als, sweep
from coupled_spark.operators.gram import gram, gram_frame, hadamard_grams, pinv_small
from coupled_spark.operators.mttkrp import mttkrp, running_rows
from coupled_spark.operators.update import all_grams, objective, side_product, update_matrix_factor, update_tensor_factor
from coupled_spark.plans import cost
from coupled_spark.plans.planner import plan_mttkrp
from coupled_spark.sources import ingest
from coupled_spark.sources.store import commit, stored

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


# ---- the tensors in SQL -------------------------------------------------------

MONTH = "CAST(12 * (year(l_shipdate) - 1995) + month(l_shipdate) - 1 AS BIGINT)"
T1 = f"t1 AS (SELECT o_custkey AS customer, l_partkey AS part, {MONTH} AS month, sum(l_quantity) AS val FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL HAVING sum(l_quantity) <> 0)"
T2 = f"t2 AS (SELECT l_partkey AS part, l_suppkey AS supplier, {MONTH} AS month, sum(l_quantity) AS val FROM lineitem GROUP BY ALL HAVING sum(l_quantity) <> 0)"
TYPES = "ptype AS (SELECT p_type AS key, row_number() OVER (ORDER BY p_type) - 1 AS idx FROM (SELECT DISTINCT p_type FROM part))"
BRANDS = "pbrand AS (SELECT p_brand AS key, row_number() OVER (ORDER BY p_brand) - 1 AS idx FROM (SELECT DISTINCT p_brand FROM part))"
T2B = f"{TYPES}, t2b AS (SELECT idx AS type, CAST(s_nationkey AS BIGINT) AS nation, {MONTH} AS month, sum(l_quantity) AS val FROM lineitem JOIN part ON l_partkey = p_partkey JOIN ptype ON p_type = key JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL HAVING sum(l_quantity) <> 0)"
T3 = "etype AS (SELECT event_type AS key, row_number() OVER (ORDER BY event_type) - 1 AS idx FROM (SELECT DISTINCT event_type FROM events)), t3 AS (SELECT user_id AS \"user\", idx AS type, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, CAST(count(*) AS DOUBLE) AS val FROM events JOIN etype ON event_type = key GROUP BY ALL)"
HIGH = f"prio AS (SELECT o_orderpriority AS key, row_number() OVER (ORDER BY o_orderpriority) - 1 AS idx FROM (SELECT DISTINCT o_orderpriority FROM orders)), flagd AS (SELECT l_returnflag AS key, row_number() OVER (ORDER BY l_returnflag) - 1 AS idx FROM (SELECT DISTINCT l_returnflag FROM lineitem)), t6 AS (SELECT o_custkey AS customer, l_partkey AS part, {MONTH} AS month, l_suppkey AS supplier, prio.idx AS priority, flagd.idx AS flag, l_quantity AS val FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN prio ON o_orderpriority = prio.key JOIN flagd ON l_returnflag = flagd.key)"
YCN = "ycn AS (SELECT c_custkey AS i, CAST(c_nationkey AS BIGINT) AS j, 1.0::DOUBLE AS val FROM customer)"
SLOTS = {"customer": 0, "part": 1, "month": 2}


def f_(slot: int, r: int, idx: str) -> str:
    return dyadic_sql(idx, slot, r)


def mttkrp_sql(tensor: str, modes: list[str], mode: str, rank: int) -> str:
    """Sums of products of the tensor's values with the other modes' starting factors."""
    terms = [" * ".join(["val", *[f_(modes.index(m), r, f'"{m}"') for m in modes if m != mode]]) for r in range(rank)]
    return f'SELECT "{mode}" AS idx, ' + ", ".join(f"sum({t}) AS f{r}" for r, t in enumerate(terms)) + f' FROM {tensor} GROUP BY "{mode}"'


@cache
def t1(spark: SparkSession, sf_dir: str) -> SparseTensor:
    return ingest.customer_part_month(spark, sf_dir)


@cache
def t2(spark: SparkSession, sf_dir: str) -> SparseTensor:
    return ingest.part_supplier_month(spark, sf_dir)


@cache
def t2b(spark: SparkSession, sf_dir: str) -> SparseTensor:
    return ingest.type_nation_month(spark, sf_dir)


@cache
def t3(spark: SparkSession, sf_dir: str) -> SparseTensor:
    return ingest.user_type_day(spark, sf_dir)


def starts(tensor: SparseTensor, rank: int) -> dict[str, Factor]:
    return start(CoupledProblem(tensor), rank).tensor


def problem_cn(spark: SparkSession, sf_dir: str) -> CoupledProblem:
    return CoupledProblem(t1(spark, sf_dir), {"customer": [ingest.customer_nation(spark, sf_dir)]})


# ---- the tensor and its algebra -------------------------------------------------


@query("q01_tensor_build", f"WITH {T1} SELECT * FROM t1")
def q01(spark, d):
    return t1(spark, d).df


def _stats(tensor: SparseTensor, name: str) -> DataFrame:
    used = tensor.df.agg(F.count("*").alias("nnz"), *[F.count_distinct(m).alias(f"n{k}") for k, m in enumerate(tensor.modes)])
    size = reduce(lambda a, b: a * b, [F.col(f"n{k}").cast("double") for k in range(3)])
    return used.select(F.lit(name).alias("tensor"), "nnz", "n0", "n1", "n2", F.round(F.col("nnz") / size * 1e6, 3).alias("density_ppm"))


def _stats_sql(name: str, modes: tuple[str, ...]) -> str:
    d = [f'count(DISTINCT "{m}")' for m in modes]
    return f"SELECT '{name}' AS tensor, count(*) AS nnz, {d[0]} AS n0, {d[1]} AS n1, {d[2]} AS n2, round(count(*) / ({d[0]}::DOUBLE * {d[1]} * {d[2]}) * 1e6, 3) AS density_ppm FROM {name}"


@query("q02_tensor_stats", f"WITH {T1}, {T2}, {T2B}, {T3} " + " UNION ALL ".join(_stats_sql(n, m) for n, m in (("t1", ("customer", "part", "month")), ("t2", ("part", "supplier", "month")), ("t2b", ("type", "nation", "month")), ("t3", ("user", "type", "day")))))
def q02(spark, d):
    return reduce(DataFrame.unionByName, [_stats(f(spark, d), n) for f, n in ((t1, "t1"), (t2, "t2"), (t2b, "t2b"), (t3, "t3"))])


@query("q03_bin", f"WITH {T1} SELECT customer, part, month, 1.0::DOUBLE AS val FROM t1")
def q03(spark, d):
    return t1(spark, d).binarize().df


@query("q04_slice", f"WITH {T1} SELECT customer, part, val FROM t1 WHERE month = 12")
def q04(spark, d):
    return t1(spark, d).slice("month", 12).df


@query("q05_fiber", f"WITH {T1} SELECT part, val FROM t1 WHERE customer = 1 AND month = 12")
def q05(spark, d):
    return t1(spark, d).fiber({"customer": 1, "month": 12}).df


@query("q06_matricize", f"WITH {T2} SELECT supplier AS row, part * 83 + month AS col, val FROM t2")
def q06(spark, d):
    return algebra.matricize(t2(spark, d), "supplier")


@query("q07_fold", f"WITH {T2} SELECT * FROM t2")
def q07(spark, d):
    return algebra.fold(algebra.matricize(t2(spark, d), "supplier"), t2(spark, d), "supplier").df


LINES = f"SELECT CAST(l_linenumber AS BIGINT) - 1 AS i, {MONTH} AS j, sum(l_quantity) AS val FROM lineitem GROUP BY ALL"
KINDS = "SELECT t.idx AS i, b.idx AS j, CAST(count(*) AS DOUBLE) AS val FROM part JOIN ptype t ON p_type = t.key JOIN pbrand b ON p_brand = b.key GROUP BY ALL"


@query("q08_kron", f"WITH {TYPES}, {BRANDS}, a AS ({LINES}), b AS ({KINDS}) SELECT a.i * (SELECT count(key) FROM ptype) + b.i AS i, a.j * (SELECT count(key) FROM pbrand) + b.j AS j, a.val * b.val AS val FROM a, b")
def q08(spark, d):
    """Quantities by line number and month, times parts by type and brand."""
    line, part = ingest.table(spark, d, "lineitem"), ingest.table(spark, d, "part")
    a = line.groupBy((F.col("l_linenumber").cast("long") - 1).alias("i"), ingest.month_index(F.col("l_shipdate")).alias("j")).agg(F.sum("l_quantity").alias("val"))
    types, brands = (ingest.dictionary(part.filter(F.col(k).isNotNull()), k) for k in ("p_type", "p_brand"))
    named = part.join(F.broadcast(types), F.col("p_type") == F.col("key")).select("p_brand", F.col("idx").alias("i")).join(F.broadcast(brands), F.col("p_brand") == F.col("key"))
    b = named.groupBy("i", F.col("idx").alias("j")).agg(F.count("*").cast("double").alias("val"))
    return algebra.kron(commit(a, "kron_a"), commit(b, "kron_b"), types.count(), brands.count())


@query("q09_khatri_rao", f"WITH a AS (SELECT {MONTH} AS idx, sum(l_quantity) AS f0, CAST(count(*) AS DOUBLE) AS f1 FROM lineitem GROUP BY 1), b AS (SELECT CAST(c_nationkey AS BIGINT) AS idx, CAST(count(*) AS DOUBLE) AS f0, CAST(count(*) FILTER (c_acctbal > 0) AS DOUBLE) AS f1 FROM customer GROUP BY 1) SELECT a.idx * 25 + b.idx AS idx, a.f0 * b.f0 AS f0, a.f1 * b.f1 AS f1 FROM a, b")
def q09(spark, d):
    """Quantities and lines by month, customers and those in credit by nation."""
    a = ingest.table(spark, d, "lineitem").groupBy(ingest.month_index(F.col("l_shipdate")).alias("idx")).agg(F.sum("l_quantity").alias("f0"), F.count("*").cast("double").alias("f1"))
    b = ingest.table(spark, d, "customer").groupBy(F.col("c_nationkey").cast("long").alias("idx")).agg(F.count("*").cast("double").alias("f0"), F.count_if(F.col("c_acctbal") > 0).cast("double").alias("f1"))
    return algebra.khatri_rao(Factor(a, 2, 83), Factor(b, 2, 25)).df


@query("q10_hadamard", f"WITH {T1} SELECT * FROM t1")
def q10(spark, d):
    return algebra.hadamard(t1(spark, d), t1(spark, d).binarize()).df


def _vector(spark: SparkSession, n: int, slot: int) -> DataFrame:
    return hash_factor(spark, n, 1, slot).df.select("idx", F.col("f0").alias("val"))


@query("q11_mode_vec", f"WITH {T1} SELECT customer, part, sum(val * {f_(2, 0, 'month')}) AS val FROM t1 GROUP BY ALL")
def q11(spark, d):
    return algebra.mode_vec(t1(spark, d), "month", _vector(spark, 83, 2)).df


def _projection(spark: SparkSession, n: int) -> DataFrame:
    return hash_factor(spark, n, 3, 1).as_long().select(F.col("r").alias("q"), "idx", "val")


@query("q12_mode_mat", f"WITH {T2} SELECT part, supplier, q::BIGINT AS q, sum(val * CASE q WHEN 0 THEN {f_(1, 0, 'month')} WHEN 1 THEN {f_(1, 1, 'month')} ELSE {f_(1, 2, 'month')} END) AS val FROM t2, range(3) g(q) GROUP BY ALL")
def q12(spark, d):
    return algebra.mode_mat(t2(spark, d), "month", _projection(spark, 83)).df


@query("q13_mode_vec_had", f"WITH {T2} SELECT part, supplier, month, val * {f_(2, 0, 'month')} AS val FROM t2")
def q13(spark, d):
    return algebra.mode_vec_hadamard(t2(spark, d), "month", _vector(spark, 83, 2)).df


@query("q14_mode_mat_had", f"WITH {T2} SELECT part, supplier, month, q::BIGINT AS q, val * CASE q WHEN 0 THEN {f_(1, 0, 'month')} WHEN 1 THEN {f_(1, 1, 'month')} ELSE {f_(1, 2, 'month')} END AS val FROM t2, range(3) g(q)")
def q14(spark, d):
    return algebra.mode_mat_hadamard(t2(spark, d), "month", _projection(spark, 83)).df


@query("q15_collapse", f"WITH {T1} SELECT customer, part, sum(val) AS val FROM t1 GROUP BY ALL")
def q15(spark, d):
    return algebra.collapse(t1(spark, d), "month").df


@query("q16_multi_collapse", f"WITH {T1} SELECT customer, sum(val) AS val FROM t1 GROUP BY ALL")
def q16(spark, d):
    return algebra.multi_collapse(t1(spark, d), ("part", "month")).df


@query("q17_identity_collapse", "SELECT 0::BIGINT AS differing")
def q17(spark, d):
    product = algebra.mode_mat(t2(spark, d), "month", _projection(spark, 83)).df
    expanded = algebra.collapse(algebra.mode_mat_hadamard(t2(spark, d), "month", _projection(spark, 83)), "month").df
    return product.exceptAll(expanded).unionByName(expanded.exceptAll(product)).agg(F.count("*").alias("differing"))


@query("q18_penetrate", f"WITH {T2B} SELECT type, nation, month, r::BIGINT AS r, val * CASE r WHEN 0 THEN {f_(1, 0, 'nation')} * {f_(2, 0, 'month')} ELSE {f_(1, 1, 'nation')} * {f_(2, 1, 'month')} END AS val FROM t2b, range(2) g(r)")
def q18(spark, d):
    f = starts(t2b(spark, d), 2)
    out = algebra.penetrate(algebra.expand(t2b(spark, d), "nation", f["nation"]), "month", f["month"])
    return out.df.select("type", "nation", "month", "r", "val")


# ---- matricized tensor times Khatri-Rao --------------------------------------------

T1_MODES = ["customer", "part", "month"]
for _k, _mode in enumerate(T1_MODES):
    query(f"q19_mttkrp_reuse_m{_k + 1}", f"WITH {T1} {mttkrp_sql('t1', T1_MODES, _mode, 3)}")(lambda spark, d, m=_mode: mttkrp(t1(spark, d), starts(t1(spark, d), 3), m).df)
query("q20_mttkrp_independent", f"WITH {T1} {mttkrp_sql('t1', T1_MODES, 'customer', 3)}")(lambda spark, d: mttkrp(t1(spark, d), starts(t1(spark, d), 3), "customer", "independent").df)
query("q21_mttkrp_naive", f"WITH {T2B} {mttkrp_sql('t2b', ['type', 'nation', 'month'], 'type', 3)}")(lambda spark, d: mttkrp(t2b(spark, d), starts(t2b(spark, d), 3), "type", "naive").df)


@query("q22_mttkrp_layouts", "SELECT 0::BIGINT AS differing")
def q22(spark, d):
    t, f = t1(spark, d), starts(t1(spark, d), 3)
    pairs = [baselines.mttkrp_difference(t, f, "customer", {"layout": "wide"}, {"layout": other}) for other in ("long", "array", "arrow")]
    return reduce(DataFrame.unionByName, pairs).agg(F.count("*").alias("differing"))


query("q22b_mttkrp_rank80", f"WITH {T1} {mttkrp_sql('t1', T1_MODES, 'customer', 80)}")(lambda spark, d: mttkrp(t1(spark, d), starts(t1(spark, d), 80), "customer").df)
query("q23_mttkrp_eager", f"WITH {T1} {mttkrp_sql('t1', T1_MODES, 'customer', 3)}")(lambda spark, d: mttkrp(t1(spark, d), starts(t1(spark, d), 3), "customer", eager=True).df)

for _n in (4, 5, 6):
    _modes = ["customer", "part", "month", "supplier", "priority", "flag"][:_n]

    def _higher(spark, d, n=_n):
        t = ingest.higher_order(spark, d, n)
        return mttkrp(t, starts(t, 2), "customer").df

    query(f"q24_mttkrp_order{_n}", f"WITH {HIGH} {mttkrp_sql('t6', _modes, 'customer', 2)}")(_higher)


# ---- small matrices and updates ------------------------------------------------------

YB = "SELECT i AS idx, " + ", ".join(f"sum(val * {f_(SIDE_SLOT, r, 'j')}) AS f{r}" for r in range(3)) + " FROM ycn GROUP BY i"


@query("q25_side_product", f"WITH {YCN} {YB}")
def q25(spark, d):
    p = problem_cn(spark, d)
    return side_product(p.sides["customer"][0], start(p, 3).side["customer", 0], p.tensor.length("customer")).df


GRAM_SQL = "WITH v AS (SELECT DISTINCT c_custkey AS i FROM customer WHERE c_custkey IS NOT NULL), c AS (" + " UNION ALL ".join(f"SELECT {p} AS p, {q} AS q, sum({f_(0, p, 'i')} * {f_(0, q, 'i')}) AS val FROM v" for p in range(4) for q in range(4)) + ") SELECT p::INT AS p, q::INT AS q, val FROM c"
for _name, _s in (("q26_gram_partition", "per_partition"), ("q27_gram_per_row", "per_row"), ("q28_gram_self_join", "self_join"), ("q28b_gram_native", "native")):
    query(_name, GRAM_SQL)(lambda spark, d, s=_s: gram_frame(key_factor(ingest.table(spark, d, "customer"), "c_custkey", 4, 0), s).select("p", "q", "val"))


def _small(spark: SparkSession, m: np.ndarray, what: str) -> DataFrame:
    return spark.createDataFrame([(what, p, q, float(m[p, q])) for p in range(len(m)) for q in range(len(m))], "what string, p int, q int, val double")


def gram_sql(slot: int, p: int, q: int, n: str) -> str:
    return f"(SELECT sum({f_(slot, p, 'range')} * {f_(slot, q, 'range')}) FROM range({n}))"


N_PART, N_CUST = "(SELECT count(*) FROM part)", "(SELECT count(*) FROM customer)"
V_CELLS = {(p, q): f"{gram_sql(1, p, q, N_PART)} * {gram_sql(2, p, q, '83')}" for p in range(2) for q in range(2)}


@query("q29_grams_hadamard", " UNION ALL ".join(f"SELECT '{w}' AS what, {p}::INT AS p, {q}::INT AS q, {v}{f' + {gram_sql(SIDE_SLOT, p, q, "25")}' if w == 'coupled' else ''} AS val" for w in ("plain", "coupled") for (p, q), v in V_CELLS.items()))
def q29(spark, d):
    p = problem_cn(spark, d)
    g = all_grams(start(p, 2))
    tensor = {m: g[m] for m in p.tensor.modes}
    return _small(spark, hadamard_grams(tensor, "customer"), "plain").unionByName(_small(spark, hadamard_grams(tensor, "customer", [g["customer", 0]]), "coupled"))


def v_sql(coupled: bool) -> str:
    cells = {k: v + (f" + {gram_sql(SIDE_SLOT, *k, '25')}" if coupled else "") for k, v in V_CELLS.items()}
    return f"v AS (SELECT {cells[0, 0]} AS a, {cells[0, 1]} AS b, {cells[1, 1]} AS c), w AS (SELECT c / (a * c - b * b) AS i00, -b / (a * c - b * b) AS i01, a / (a * c - b * b) AS i11 FROM v)"


@query("q30_pinv_small", f"WITH {v_sql(False)}, x AS (SELECT 0 AS p, 0 AS q, i00 AS val FROM w UNION ALL SELECT 0, 1, i01 FROM w UNION ALL SELECT 1, 0, i01 FROM w UNION ALL SELECT 1, 1, i11 FROM w) SELECT 'inverse' AS what, p::INT AS p, q::INT AS q, round(val * 1e6, 6) AS val FROM x")
def q30(spark, d):
    t = t1(spark, d)
    g = {m: gram(f) for m, f in starts(t, 2).items()}
    return _small(spark, pinv_small(hadamard_grams(g, "customer")) * 1e6, "inverse").withColumn("val", F.round("val", 6))


def update_sql(coupled: bool) -> str:
    """The customer factor after one update, every customer present."""
    side = f" UNION ALL SELECT i, val * {f_(SIDE_SLOT, 0, 'j')}, val * {f_(SIDE_SLOT, 1, 'j')} FROM ycn" if coupled else ""
    rows = f"m AS (SELECT idx, sum(f0) AS m0, sum(f1) AS m1 FROM (SELECT customer AS idx, val * {f_(1, 0, 'part')} * {f_(2, 0, 'month')} AS f0, val * {f_(1, 1, 'part')} * {f_(2, 1, 'month')} AS f1 FROM t1 UNION ALL SELECT c_custkey, 0, 0 FROM customer{side}) GROUP BY idx)"
    return f"{T1}, {YCN}, {v_sql(coupled)}, {rows}, upd AS (SELECT idx, m0 * i00 + m1 * i01 AS f0, m0 * i01 + m1 * i11 AS f1 FROM m, w)"


def rounded(f: Factor, digits: int = 6) -> DataFrame:
    return f.df.select("idx", *[(F.round(c, digits) + 0.0).alias(c) for c in f.columns])


ROUNDED = "SELECT idx, round(f0, 6) + 0.0 AS f0, round(f1, 6) + 0.0 AS f1"


@query("q31_update_tensor_factor", f"WITH {update_sql(True)} {ROUNDED} FROM upd")
def q31(spark, d):
    p = problem_cn(spark, d)
    return rounded(update_tensor_factor(p, start(p, 2), "customer"))


@query("q32_update_tensor_plain", f"WITH {update_sql(False)} {ROUNDED} FROM upd")
def q32(spark, d):
    p = CoupledProblem(t1(spark, d))
    return rounded(update_tensor_factor(p, start(p, 2), "customer"))


@query("q33_update_matrix_factor", f"WITH {YCN}, g AS (SELECT {gram_sql(0, 0, 0, N_CUST)} AS a, {gram_sql(0, 0, 1, N_CUST)} AS b, {gram_sql(0, 1, 1, N_CUST)} AS c), m AS (SELECT j AS idx, sum(val * {f_(0, 0, 'i')}) AS m0, sum(val * {f_(0, 1, 'i')}) AS m1 FROM ycn GROUP BY j) SELECT range AS idx, round((coalesce(m0, 0) * c - coalesce(m1, 0) * b) / (a * c - b * b), 6) + 0.0 AS f0, round((coalesce(m1, 0) * a - coalesce(m0, 0) * b) / (a * c - b * b), 6) + 0.0 AS f1 FROM range(25) LEFT JOIN m ON idx = range, g")
def q33(spark, d):
    p = problem_cn(spark, d)
    return rounded(update_matrix_factor(p.sides["customer"][0], start(p, 2).tensor["customer"]))


@query("q34_sparse_first_vs_dense_first", "SELECT 0.0::DOUBLE AS largest_difference")
def q34(spark, d):
    p = CoupledProblem(t2b(spark, d))
    f = start(p, 2)
    one, two = (update_tensor_factor(p, f, "type", order=o) for o in ("sparse_first", "dense_first"))
    both = one.as_long().join(two.as_long().withColumnRenamed("val", "other"), ["idx", "r"])
    return both.agg((F.round(F.max(F.abs(F.col("val") - F.col("other"))), 6) + 0.0).alias("largest_difference"))


@query(
    "q35_objective",
    f"WITH {T1}, {YCN}, x AS (SELECT sum(val * val) AS n FROM t1), "
    f"c AS (SELECT sum(val * ({' + '.join(' * '.join(f_(k, r, m) for k, m in enumerate(T1_MODES)) for r in range(2))})) AS n FROM t1), "
    f"g AS (SELECT {' + '.join(f'{gram_sql(0, p, q, N_CUST)} * {gram_sql(1, p, q, N_PART)} * {gram_sql(2, p, q, '83')}' for p in range(2) for q in range(2))} AS n), "
    f"y AS (SELECT sum(val * val) - 2 * sum(val * ({' + '.join(f'{f_(0, r, 'i')} * {f_(SIDE_SLOT, r, 'j')}' for r in range(2))})) AS n FROM ycn), "
    f"h AS (SELECT {' + '.join(f'{gram_sql(0, p, q, N_CUST)} * {gram_sql(SIDE_SLOT, p, q, '25')}' for p in range(2) for q in range(2))} AS n) "
    "SELECT part, round(squared, 3) AS squared, round(sqrt(squared), 3) AS norm FROM (SELECT 'tensor' AS part, x.n - 2 * c.n + g.n AS squared FROM x, c, g UNION ALL SELECT 'customer/0', y.n + h.n FROM y, h UNION ALL SELECT 'total', x.n - 2 * c.n + g.n + y.n + h.n FROM x, c, g, y, h)",
)
def q35(spark, d):
    p = problem_cn(spark, d)
    losses = objective(p, start(p, 2))
    return spark.createDataFrame([(k, round(v, 3), round(v**0.5, 3)) for k, v in losses.items()], "part string, squared double, norm double")


def sweep_sql() -> str:
    """A whole sweep of rank 2, update after update: every factor, its Gram matrix and the next one's products from it."""
    steps, table_of = [], {"customer": "s0", "part": "s1", "month": "s2", "nation": "sn"}
    sizes = {"customer": N_CUST, "part": N_PART, "month": "83", "nation": "25"}
    for (mode, name), slot in zip(table_of.items(), (0, 1, 2, SIDE_SLOT), strict=True):
        steps.append(f"{name} AS (SELECT range AS idx, {f_(slot, 0, 'range')} AS f0, {f_(slot, 1, 'range')} AS f1 FROM range({sizes[mode]}))")

    def grams(name: str) -> str:
        return f"g_{name} AS (SELECT sum(f0 * f0) AS a, sum(f0 * f1) AS b, sum(f1 * f1) AS c FROM {name})"

    steps += [grams(x) for x in table_of.values()]
    for k, mode in enumerate(T1_MODES):
        p, q = (table_of[m] for m in T1_MODES if m != mode)
        pm, qm = (m for m in T1_MODES if m != mode)
        side = k == 0
        plus = {c: f" + n.{c}" if side else "" for c in "abc"}
        steps.append(f"v{k} AS (SELECT " + ", ".join(f"p.{c} * q.{c}{plus[c]} AS {c}" for c in "abc") + f" FROM g_{p} p, g_{q} q{', g_sn n' if side else ''})")
        rows = f"SELECT t.{mode} AS idx, val * p.f0 * q.f0 AS f0, val * p.f1 * q.f1 AS f1 FROM t1 t JOIN {p} p ON p.idx = t.{pm} JOIN {q} q ON q.idx = t.{qm} UNION ALL SELECT range, 0, 0 FROM range({sizes[mode]})"
        rows += " UNION ALL SELECT i, val * sn.f0, val * sn.f1 FROM ycn JOIN sn ON sn.idx = j" if side else ""
        steps.append(f"m{k} AS (SELECT idx, sum(f0) AS m0, sum(f1) AS m1 FROM ({rows}) GROUP BY idx)")
        steps.append(f"a{k} AS (SELECT idx, (m0 * c - m1 * b) / (a * c - b * b) AS f0, (m1 * a - m0 * b) / (a * c - b * b) AS f1 FROM m{k}, v{k})")
        table_of[mode] = f"a{k}"
        steps.append(grams(f"a{k}"))
    steps.append("mn AS (SELECT idx, sum(f0) AS m0, sum(f1) AS m1 FROM (SELECT j AS idx, val * x.f0 AS f0, val * x.f1 AS f1 FROM ycn JOIN a0 x ON x.idx = i UNION ALL SELECT range, 0, 0 FROM range(25)) GROUP BY idx)")
    steps.append("an AS (SELECT idx, (m0 * c - m1 * b) / (a * c - b * b) AS f0, (m1 * a - m0 * b) / (a * c - b * b) AS f1 FROM mn, g_a0)")
    out = " UNION ALL ".join(f"SELECT '{m}' AS factor, idx, {r}::INT AS r, round(f{r}, 4) + 0.0 AS val FROM {x}" for m, x in (("customer", "a0"), ("part", "a1"), ("month", "a2"), ("nation", "an")) for r in range(2))
    return f"WITH {T1}, {YCN}, {', '.join(steps)} {out}"


@query("q36_als_one_sweep", sweep_sql())
def q36(spark, d):
    p = problem_cn(spark, d)
    factors = start(p, 2)
    factors = FactorSet(dict(factors.tensor), dict(factors.side))
    sweep(stored(p), factors, all_grams(factors))
    named = [*factors.tensor.items(), ("nation", factors.side["customer", 0])]
    return reduce(DataFrame.unionByName, [f.as_long().select(F.lit(m).alias("factor"), "idx", "r", (F.round("val", 4) + 0.0).alias("val")) for m, f in named])


query("q37_als_fit_history")(lambda spark, d: coupled_als(problem_cn(spark, d), 3, max_iter=5).history_frame(spark))


@query("q38_cp_als")
def q38(spark, d):
    fit = cp_als(t2b(spark, d), 3, max_iter=5)
    return spark.createDataFrame([(r, float(n), fit.history[-1]["total"]) for r, n in enumerate(fit.norms)], "r int, norm double, loss double")


@query("q39_predict", f"WITH {T1} SELECT customer, part, month, {' + '.join(' * '.join(f_(k, r, m) for k, m in enumerate(T1_MODES)) for r in range(2))} AS predicted FROM t1")
def q39(spark, d):
    return algebra.predict(starts(t1(spark, d), 2), t1(spark, d).idx())


@query("q40_norms", f"WITH {T1} SELECT 'tensor' AS what, 0::INT AS r, sum(val * val) AS val FROM t1 UNION ALL " + " UNION ALL ".join(f"SELECT 'customer', {r}::INT, round(sqrt({gram_sql(0, r, r, N_CUST)}), 6)" for r in range(3)))
def q40(spark, d):
    t = t1(spark, d)
    whole = t.df.agg(F.sum(F.col("val") * F.col("val")).alias("val")).select(F.lit("tensor").alias("what"), F.lit(0).alias("r"), "val")
    return whole.unionByName(algebra.column_norms(starts(t, 3)["customer"]).select(F.lit("customer").alias("what"), "r", F.round("norm", 6).alias("val")))


# ---- discovery ----------------------------------------------------------------------


@query("q41_top_concepts")
def q41(spark, d):
    fit = coupled_als(problem_cn(spark, d), 3, max_iter=1)
    names = ingest.table(spark, d, "customer").select(F.col("c_custkey").alias("idx"), F.col("c_name").alias("key"))
    return discover.top_concepts(fit.factors.tensor, {"customer": names}, k=5)


def ranked_sql(slot: int, rank: int, n: str, k: int | str) -> str:
    rows = " UNION ALL ".join(f"SELECT {r} AS r, range AS idx, {f_(slot, r, 'range')} AS val FROM range({n})" for r in range(rank))
    return f"long AS ({rows}), rk AS (SELECT *, row_number() OVER (PARTITION BY r ORDER BY val DESC, idx) AS rank FROM long), top AS (SELECT * FROM rk WHERE rank <= {k})"


@query("q42_generic_entries", f"WITH {ranked_sql(0, 4, N_CUST, f'greatest(1, least(50, {N_CUST} // 10))')} SELECT idx, count(*) / 4.0::DOUBLE AS share FROM top GROUP BY idx")
def q42(spark, d):
    return discover.presence(hash_factor(spark, ingest.table(spark, d, "customer").count(), 4, 0))


@query("q43_temporal_profile", f"WITH long AS ({' UNION ALL '.join(f'SELECT {r} AS r, range AS idx, {f_(2, r, "range")} AS val FROM range(83)' for r in range(3))}) SELECT r::INT AS r, idx, round(val / max(val) OVER (PARTITION BY r), 6) AS score FROM long")
def q43(spark, d):
    return discover.temporal_profile(hash_factor(spark, 83, 3, 2)).select("r", "idx", F.round("score", 6).alias("score"))


@query("q43b_seasonality", f"WITH long AS ({' UNION ALL '.join(f'SELECT {r} AS r, range AS idx, {f_(2, r, "range")} AS val FROM range(83)' for r in range(3))}), score AS (SELECT r, idx, val / max(val) OVER (PARTITION BY r) AS score FROM long), months AS (SELECT r, idx % 12 AS month, avg(score) AS score FROM score GROUP BY ALL) SELECT r::INT AS r, round(max(score) / avg(score), 6) AS peak_to_mean FROM months GROUP BY r")
def q43b(spark, d):
    return discover.seasonality(discover.temporal_profile(hash_factor(spark, 83, 3, 2))).select("r", F.round("peak_to_mean", 6).alias("peak_to_mean"))


YCC = "ahead AS (SELECT c_custkey AS a, unnest([lead(c_custkey, 1) OVER w, lead(c_custkey, 2) OVER w, lead(c_custkey, 3) OVER w]) AS b FROM customer WINDOW w AS (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_custkey)), ycc AS (SELECT a AS i, b AS j, 1.0::DOUBLE AS val FROM ahead WHERE b IS NOT NULL UNION ALL SELECT b, a, 1.0 FROM ahead WHERE b IS NOT NULL)"


@query("q44_links_build", f"WITH {YCC} SELECT * FROM ycc")
def q44(spark, d):
    return ingest.neighbour_links(spark, d).df


@query("q45_linked_share", f"WITH {YCC}, {ranked_sql(0, 3, N_CUST, 20)}, p AS (SELECT x.r, x.idx AS i, y.idx AS j FROM top x JOIN top y ON x.r = y.r AND x.idx < y.idx) SELECT r::INT AS concept, count(*) AS pairs, count(l.i) AS linked, count(l.i) / count(*)::DOUBLE AS share FROM p LEFT JOIN (SELECT DISTINCT i, j FROM ycc) l USING (i, j) GROUP BY r")
def q45(spark, d):
    return discover.linked_share(hash_factor(spark, ingest.table(spark, d, "customer").count(), 3, 0), ingest.neighbour_links(spark, d), 20)


# ---- costs -----------------------------------------------------------------------------

R10 = 10
SIZES_SQL = f"WITH {T1}, s AS (SELECT (SELECT count(*) FROM t1) AS z, {N_CUST} AS n0, {N_PART} AS n1, 83 AS n2)"


def _sizes(spark: SparkSession, d: str) -> tuple[int, dict[str, int]]:
    t = t1(spark, d)
    return t.nnz(), {m: t.length(m) for m in t.modes}


@query("q46_cost_order", SIZES_SQL + " " + " UNION ALL ".join(f"SELECT '{m}' AS mode, 2 * (z + {y}) * 10 + 2 * {n} * 100 AS sparse_first, 2 * (z + {y}) * 10 + 2 * ({o} + {j}) * 100 AS dense_first FROM s" for m, n, o, y, j in (("customer", "n0", "n1 * n2", "n0", 25), ("part", "n1", "n0 * n2", 0, 0), ("month", "n2", "n0 * n1", 0, 0))))
def q46(spark, d):
    z, n = _sizes(spark, d)
    rows = [(m, cost.flops_order("sparse_first", z, n[m] if m == "customer" else 0, n, 25 if m == "customer" else 0, m, R10), cost.flops_order("dense_first", z, n[m] if m == "customer" else 0, n, 25 if m == "customer" else 0, m, R10)) for m in n]
    return spark.createDataFrame(rows, "mode string, sparse_first long, dense_first long")


@query("q47_cost_mttkrp", SIZES_SQL + " SELECT 'reuse' AS strategy, 3 * z * 10 AS flops, z * 10 AS live FROM s UNION ALL SELECT 'independent', 4 * z * 10, 2 * z * 10 FROM s UNION ALL SELECT 'naive', NULL, 10 * n1 * n2 FROM s")
def q47(spark, d):
    z, n = _sizes(spark, d)
    rows = [(s, cost.flops_mttkrp(s, 3, z, R10) if s != "naive" else None, cost.intermediate_values(s, 3, z, R10, n, "customer")) for s in ("reuse", "independent", "naive")]
    return spark.createDataFrame(rows, "strategy string, flops long, live long")


@query("q48_cost_gram", f"SELECT 'per_row' AS strategy, {N_CUST} * 100 / 4.0::DOUBLE AS emitted UNION ALL SELECT 'per_partition', 100.0::DOUBLE")
def q48(spark, d):
    n = ingest.table(spark, d, "customer").count()
    return spark.createDataFrame([(s, float(cost.gram_emitted(s, n, R10, 4))) for s in ("per_row", "per_partition")], "strategy string, emitted double")


@query("q49_cost_comm", f"SELECT m AS machines, n AS modes, (pow(m, n - 2) * n * {N_PART} * 10)::BIGINT AS moved FROM (VALUES (4::BIGINT), (10), (40)) a(m), (VALUES (3::BIGINT), (4), (5), (6)) b(n)")
def q49(spark, d):
    n = ingest.table(spark, d, "part").count()
    return spark.createDataFrame([(m, k, cost.comm_block_sgd(m, k, n, R10)) for m in (4, 10, 40) for k in (3, 4, 5, 6)], "machines long, modes long, moved long")


# ---- baselines ------------------------------------------------------------------------


@query("q50_block_strata", f"WITH {T2B} SELECT type, nation, month, val, type % 3 AS block, ((nation % 3 - type % 3 + 3) % 3) * 3 + (month % 3 - type % 3 + 3) % 3 AS stratum FROM t2b")
def q50(spark, d):
    return baselines.block_strata(t2b(spark, d), 3)


@query("q51_block_sgd")
def q51(spark, d):
    _, history = baselines.block_sgd(CoupledProblem(t2b(spark, d)), 2, blocks=2, epochs=5)
    return spark.createDataFrame([(h["epoch"], h["loss"], h["strata"], h["rows_moved"]) for h in history], "epoch int, loss double, strata int, rows_moved long")


@query(
    "q52_gradient_frames",
    f"WITH {T1}, {YCN}, v AS (SELECT {', '.join(f'{V_CELLS[p, q]} + {gram_sql(SIDE_SLOT, p, q, "25")} AS v{p}{q}' for p in range(2) for q in range(2))}), "
    f"m AS (SELECT idx, sum(f0) AS m0, sum(f1) AS m1 FROM (SELECT customer AS idx, val * {f_(1, 0, 'part')} * {f_(2, 0, 'month')} AS f0, val * {f_(1, 1, 'part')} * {f_(2, 1, 'month')} AS f1 FROM t1 UNION ALL SELECT i, val * {f_(SIDE_SLOT, 0, 'j')}, val * {f_(SIDE_SLOT, 1, 'j')} FROM ycn) GROUP BY idx) "
    f"SELECT idx, {', '.join(f'round({f_(0, 0, "idx")} * v0{q} + {f_(0, 1, "idx")} * v1{q} - m{q}, 3) AS f{q}' for q in range(2))} FROM m, v",
)
def q52(spark, d):
    p = problem_cn(spark, d)
    return rounded(baselines.gradient_frames(p, start(p, 2))["customer"], 3)


@query("q53_gradient_opt")
def q53(spark, d):
    _, history = baselines.gradient_opt(CoupledProblem(t2b(spark, d)), 2, max_iter=5)
    return spark.createDataFrame([(k, v) for k, v in enumerate(history)], "iter int, loss double")


@query("q54_hconcat", f"WITH {T1}, {YCN} SELECT customer AS row, part * 83 + month AS col, val FROM t1 UNION ALL SELECT i, {N_PART} * 83 + j, val FROM ycn")
def q54(spark, d):
    t, y = t1(spark, d), ingest.customer_nation(spark, d)
    return algebra.hconcat(algebra.matricize(t, "customer"), y.df.select(F.col("i").alias("row"), F.col("j").alias("col"), "val"), t.length("part") * 83)


ORDER_MODES = ("customer", "part", "month", "supplier", "priority", "flag")


@query("q_bench_intermediate", f"WITH {HIGH} " + " UNION ALL ".join(f"SELECT '{m}' AS method, {n}::INT AS n_modes, {k} * count(*)::BIGINT AS live_values FROM (SELECT DISTINCT {', '.join(ORDER_MODES[:n])} FROM t6)" for n in (3, 4, 5, 6) for m, k in (("reuse", 2), ("independent", 2 * (n - 1)))))
def q_bench_intermediate(spark, d):
    """Counted, not by formula: values between the products of one customer update at rank 2, by method and order."""
    out = []
    for n in (3, 4, 5, 6):
        t = ingest.higher_order(spark, d, n)
        f = starts(t, 2)
        reuse = running_rows(t, f, plan_mttkrp(t, f, "customer")).select(F.array("f0", "f1").alias("v"))
        apart = reduce(DataFrame.unionByName, [algebra.expand(t, m, f[m]).df.select(F.array("val").alias("v")) for m in t.others("customer")])
        for method, rows in (("reuse", reuse), ("independent", apart)):
            out.append(rows.agg(F.sum(F.size("v")).cast("long").alias("live_values")).select(F.lit(method).alias("method"), F.lit(n).alias("n_modes"), "live_values"))
    return reduce(DataFrame.unionByName, out)
