"""Queries of user-defined functions, SQL text, streams, generated data and discovery workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coupled_spark.functions import vectors
from coupled_spark.functions.start import dyadic
from coupled_spark.model import CoupledProblem, Factor, SideMatrix, SparseTensor
from coupled_spark.operators import discover
from coupled_spark.operators.als import coupled_als
from coupled_spark.operators.gram import gram_frame
from coupled_spark.plans import sqlapi
from coupled_spark.queries.relational import TOKENS
from coupled_spark.queries.tensor import MONTH, T1, T1_MODES, T2B, T3, YCC, f_, mttkrp_sql, starts, t1, t2b, t3, update_sql
from coupled_spark.sources import ingest
from coupled_spark.sources.ingest import table
from coupled_spark.streaming import stream

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


# ---- user-defined functions ------------------------------------------------------------------

def _vectors(spark, d) -> DataFrame:
    """Of every customer the key, the nation and two vectors made of the key, null without one."""
    key = F.col("c_custkey")
    vec = lambda slot: F.when(key.isNotNull(), F.array(*[dyadic(key, slot, r) for r in range(3)]))
    return table(spark, d, "customer").select(key.alias("idx"), F.col("c_nationkey").alias("nation"), vec(0).alias("vec"), vec(1).alias("other"))


@query("q140_udf_scalar", f"SELECT c_custkey AS idx, {' + '.join(f'{f_(0, r, "c_custkey")} * {f_(1, r, "c_custkey")}' for r in range(3))} AS dot FROM customer")
def q140(spark, d):
    vectors.register(spark)
    return _vectors(spark, d).select("idx", F.expr("vec_dot(vec, other)").alias("dot"))


@query("q141_pandas_udf", f"SELECT c_custkey AS idx, {', '.join(f'{f_(0, r, "c_custkey")} * {f_(1, r, "c_custkey")} AS v{r}' for r in range(3))} FROM customer")
def q141(spark, d):
    made = _vectors(spark, d).select("idx", vectors.vec_hadamard("vec", "other").alias("v"))
    return made.select("idx", *[F.get("v", F.lit(r)).alias(f"v{r}") for r in range(3)])


@query("q142_udaf_vecsum", f"SELECT c_nationkey AS nation, {', '.join(f'sum({f_(0, r, "c_custkey")}) AS v{r}' for r in range(3))} FROM customer GROUP BY 1")
def q142(spark, d):
    summed = _vectors(spark, d).filter("idx IS NOT NULL").groupBy("nation").agg(vectors.vec_sum("vec").alias("v"))
    return summed.select("nation", *[F.get("v", F.lit(r)).alias(f"v{r}") for r in range(3)])


@query("q143_udtf_rank_rows", " UNION ALL ".join(f"SELECT c_custkey AS idx, {r}::INT AS r, {f_(0, r, 'c_custkey')} AS val FROM customer" for r in range(3)))
def q143(spark, d):
    vectors.register(spark)
    _vectors(spark, d).createOrReplaceTempView("vector_rows")
    return spark.sql("SELECT idx, r, val FROM vector_rows, LATERAL rank_rows(coalesce(vec, array_repeat(CAST(NULL AS DOUBLE), 3)))")


@query("q144_map_in_arrow", "SELECT p::INT AS p, q::INT AS q, sum(CASE p WHEN 0 THEN {0} WHEN 1 THEN {1} ELSE {2} END * CASE q WHEN 0 THEN {0} WHEN 1 THEN {1} ELSE {2} END) AS val FROM customer, range(3) a(p), range(3) b(q) GROUP BY 1, 2".format(*[f_(0, r, "c_custkey") for r in range(3)]))
def q144(spark, d):
    return gram_frame(Factor.from_array(_vectors(spark, d).filter("idx IS NOT NULL"), 3, 0), "per_partition").select("p", "q", "val")


@query("q145_apply_in_arrow", f"WITH {T2B} SELECT type, nation, sum(val) AS val FROM t2b GROUP BY ALL")
def q145(spark, d):
    import pyarrow as pa

    def collapse(group: pa.Table) -> pa.Table:
        return group.group_by(["type", "nation"]).aggregate([("val", "sum")]).rename_columns(["type", "nation", "val"])

    return t2b(spark, d).df.groupBy("type", "nation").applyInArrow(collapse, "type long, nation long, val double")


# ---- SQL text -----------------------------------------------------------------------------------


@query("q150_sql_mttkrp", f"WITH {T1} {mttkrp_sql('t1', T1_MODES, 'part', 2)}")
def q150(spark, d):
    return sqlapi.run_mttkrp(spark, t1(spark, d), starts(t1(spark, d), 2), "part")


@query("q151_sql_cte_subquery", f"WITH {update_sql(False)} SELECT idx, round(f0, 6) + 0.0 AS f0, round(f1, 6) + 0.0 AS f1 FROM upd WHERE idx IN (SELECT customer FROM t1)")
def q151(spark, d):
    t = t1(spark, d)
    f = starts(t, 2)
    sqlapi.run_mttkrp(spark, t, f, "customer").createOrReplaceTempView("update_m")
    cells = {n: " * ".join(f"(SELECT sum(f{p} * f{q}) FROM tensor_cells_{m})" for m in ("part", "month")) for n, p, q in (("a", 0, 0), ("b", 0, 1), ("c", 1, 1))}
    spark.sql("SELECT " + ", ".join(f"{v} AS {n}" for n, v in cells.items())).createOrReplaceTempView("update_v")
    return spark.sql(sqlapi.sql_update_rank2("update_m", "update_v")).select("idx", (F.round("f0", 6) + 0.0).alias("f0"), (F.round("f1", 6) + 0.0).alias("f1"))


# ---- streams -----------------------------------------------------------------------------------


def _times(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("q160_stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def q160(spark, d):
    return _times(stream.tumbling(spark, d))


@query("q161_stream_sliding", "SELECT strftime(date_trunc('day', ts) - to_days(CAST(k AS INT)), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(2) g(k) GROUP BY ALL")
def q161(spark, d):
    return _times(stream.sliding(spark, d))


@query("q162_stream_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 12 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k")
def q162(spark, d):
    return _times(stream.sessions(spark, d))


@query("q163_stream_dedup", "SELECT DISTINCT event_id, user_id, event_type FROM events")
def q163(spark, d):
    return stream.deduplicated(spark, d)


@query("q165_stream_static_join", "SELECT event_id, c_nationkey AS nation FROM events JOIN customer ON user_id = c_custkey")
def q165(spark, d):
    return stream.with_customers(spark, d)


@query("q166_stream_stream_join", "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def q166(spark, d):
    return stream.followed(spark, d, "click", "purchase")


@query("q167_stream_stateful", "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")
def q167(spark, d):
    return stream.running_nonzeros(spark, d)


@query("q168_stream_foreachbatch")
def q168(spark, d):
    fits = stream.merge_increments(spark, d)
    return spark.createDataFrame([(k, f.history[0]["total"], f.history[-1]["total"]) for k, f in enumerate(fits)], "batch int, before double, after double")


# ---- generated data -----------------------------------------------------------------------------


@query("q170_random_source", "SELECT count(DISTINCT c_custkey) AS n, true AS in_range FROM customer")
def q170(spark, d):
    """A random tensor over the keys of customers, parts and suppliers, with as many cells as customers."""
    from coupled_spark.sources.random_source import RandomTensorSource

    spark.dataSource.register(RandomTensorSource)
    keys = [("customer", "c_custkey"), ("part", "p_partkey"), ("supplier", "s_suppkey")]
    names = [ingest.dictionary_at_scale(table(spark, d, t).filter(F.col(k).isNotNull()), k) for t, k in keys]
    lengths = [n.count() for n in names]
    df = spark.read.format("random_tensor").option("lengths", ",".join(map(str, lengths))).option("nnz", str(lengths[0])).load()
    for k, ((_, key), n) in enumerate(zip(keys, names, strict=True)):
        df = df.join(n.select(F.col("idx").alias(f"m{k}"), F.col("key").alias(key)), f"m{k}", "left")
    real = [F.col(key).isNotNull() for _, key in keys]
    return df.agg(F.count("*").alias("n"), F.coalesce(F.bool_and(real[0] & real[1] & real[2] & (F.col("val") >= 1)), F.lit(True)).alias("in_range"))


# ---- discovery workloads, and the tensors they read ------------------------------------------------

#: Sweeps of every fit here.
SWEEPS = 5


def publications(spark, d) -> CoupledProblem:
    """Part by supplier by the supplier's nation, as papers, authors and institutions; parts by category."""
    line, s = table(spark, d, "lineitem"), table(spark, d, "supplier")
    rows = line.join(s, line.l_suppkey == s.s_suppkey).select(F.col("l_partkey").alias("part"), F.col("l_suppkey").alias("supplier"), F.col("s_nationkey").cast("long").alias("nation"), F.lit(1.0).alias("one"))
    lengths = {"part": table(spark, d, "part").count(), "supplier": s.count(), "nation": 25}
    return CoupledProblem(SparseTensor.from_frame(rows, ("part", "supplier", "nation"), "one", lengths=lengths), {"part": [ingest.part_category(spark, d)]})


def ratings(spark, d) -> CoupledProblem:
    """Customer by part by month with mean quantity as the score; parts by type."""
    return CoupledProblem(ingest.customer_part_month(spark, d, "avg"), {"part": [ingest.part_category(spark, d, brand=False)]})


def reviews(spark, d) -> CoupledProblem:
    """Customer by part by month; links among customers, and parts by category."""
    return CoupledProblem(t1(spark, d), {"customer": [ingest.neighbour_links(spark, d)], "part": [ingest.part_category(spark, d)]})


YPT = "ypt AS (SELECT p_partkey AS i, t.idx AS j, 1.0::DOUBLE AS val FROM part JOIN ptype t ON p_type = t.key)"
BR = "pbrand AS (SELECT p_brand AS key, row_number() OVER (ORDER BY p_brand) - 1 AS idx FROM (SELECT DISTINCT p_brand FROM part))"
TY = "ptype AS (SELECT p_type AS key, row_number() OVER (ORDER BY p_type) - 1 AS idx FROM (SELECT DISTINCT p_type FROM part))"


def _side_rows(side: SideMatrix, name: str) -> DataFrame:
    return side.df.select(F.lit(name).alias("what"), "i", "j", "val")


@query("q_disc_publications_input", "SELECT l_partkey AS part, l_suppkey AS supplier, CAST(s_nationkey AS BIGINT) AS nation, CAST(count(*) AS DOUBLE) AS val FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL")
def disc_publications_input(spark, d):
    return publications(spark, d).tensor.df


@query("q_disc_ratings_input", f"SELECT o_custkey AS customer, l_partkey AS part, {MONTH} AS month, round(avg(l_quantity), 6) AS val FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
def disc_ratings_input(spark, d):
    return ratings(spark, d).tensor.df.withColumn("val", F.round("val", 6))


@query("q_disc_reviews_input", f"WITH {YCC}, {TY}, {BR}, {YPT} SELECT 'links' AS what, i, j, val FROM ycc UNION ALL SELECT 'category', i, j, val FROM ypt UNION ALL SELECT 'category', p_partkey, b.idx + 6, 1.0 FROM part JOIN pbrand b ON p_brand = b.key")
def disc_reviews_input(spark, d):
    p = reviews(spark, d)
    return _side_rows(p.sides["customer"][0], "links").unionByName(_side_rows(p.sides["part"][0], "category"))


def _concepts(spark, problem: CoupledProblem, labels: dict[str, DataFrame], rank: int = 3, sweeps: int = SWEEPS, k: int = 5) -> DataFrame:
    fit = coupled_als(problem, rank, max_iter=sweeps)
    return discover.top_concepts(fit.factors.tensor, labels, k)


def _part_names(spark, d) -> DataFrame:
    return table(spark, d, "part").select(F.col("p_partkey").alias("idx"), F.col("p_name").alias("key"))


query("q_disc_publications")(lambda spark, d: _concepts(spark, publications(spark, d), {"part": _part_names(spark, d)}))
query("q_disc_ratings")(lambda spark, d: _concepts(spark, ratings(spark, d), {"part": _part_names(spark, d)}))
query("q_disc_reviews")(lambda spark, d: _concepts(spark, reviews(spark, d), {"part": _part_names(spark, d)}))


@query("q_temporal_profile")
def temporal_profile(spark, d):
    """Of the fit with links among customers and categories of parts."""
    fit = coupled_als(reviews(spark, d), 2, max_iter=SWEEPS)
    return discover.temporal_profile(fit.factors.tensor["month"])


@query("q_coupled_vs_plain")
def coupled_vs_plain(spark, d):
    """Linked share of the first customers of each concept, of fits with and without side matrices from one start."""
    p, out = reviews(spark, d), []
    for name, problem in (("coupled", p), ("plain", CoupledProblem(p.tensor))):
        users = coupled_als(problem, 3, max_iter=SWEEPS).factors.tensor["customer"]
        out.append(discover.linked_share(users, p.sides["customer"][0], 20).select(F.lit(name).alias("fit"), "*"))
    return out[0].unionByName(out[1])


@query("q_extra_events_input", f"WITH {T3} SELECT * FROM t3")
def extra_events_input(spark, d):
    return t3(spark, d).df


@query("q_extra_events")
def extra_events(spark, d):
    users = SideMatrix(table(spark, d, "customer").join(table(spark, d, "events").select(F.col("user_id").alias("c_custkey")).distinct(), "c_custkey", "left_semi").select(F.col("c_custkey").alias("i"), F.col("c_nationkey").cast("long").alias("j"), F.lit(1.0).alias("val")), 25)
    return coupled_als(CoupledProblem(t3(spark, d), {"user": [users]}), 3, max_iter=SWEEPS).history_frame(spark)


@query("q_extra_events_keys_input", f"WITH {T3.split(', t3 AS')[0]} SELECT user_id AS \"user\", idx AS type, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, CAST(regexp_extract(props, '[0-9]+') AS BIGINT) AS k, CAST(count(*) AS DOUBLE) AS val FROM events JOIN etype ON event_type = key GROUP BY ALL")
def extra_events_keys_input(spark, d):
    return ingest.user_type_day_key(spark, d).df


@query("q_extra_events_keys")
def extra_events_keys(spark, d):
    return coupled_als(CoupledProblem(ingest.user_type_day_key(spark, d)), 3, max_iter=SWEEPS).history_frame(spark)


def _token_tensor(rows: DataFrame, modes: tuple[str, ...]) -> SparseTensor:
    """``modes`` of a table with a text: token ids come from the dictionary of all tokens."""
    spread = rows.withColumn("token", F.explode(F.split(F.lower("text"), "[^a-z0-9]+"))).filter("token <> ''")
    names = ingest.dictionary_at_scale(spread, "token").select(F.col("key").alias("token"), F.col("idx").alias("token_id"))
    counted = spread.join(names, "token").select(*[F.col("token_id" if m == "token" else m).alias(m) for m in modes], F.lit(1.0).alias("one"))
    return SparseTensor.from_frame(counted, modes, "one")


@query("q_extra_docs_input", f"WITH tok AS ({TOKENS}), names AS (SELECT token, row_number() OVER (ORDER BY token) - 1 AS id FROM (SELECT DISTINCT token FROM tok) WHERE token <> ''), src AS (SELECT source, row_number() OVER (ORDER BY source) - 1 AS sid FROM (SELECT DISTINCT source FROM documents)) SELECT doc_id AS doc, id AS token, sid AS source, CAST(count(*) AS DOUBLE) AS val FROM tok JOIN names USING (token) JOIN documents USING (doc_id) JOIN src USING (source) GROUP BY ALL")
def extra_docs_input(spark, d):
    docs = table(spark, d, "documents")
    sources = F.broadcast(ingest.dictionary(docs, "source").select(F.col("key").alias("source"), F.col("idx").alias("source_id")))
    rows = docs.join(sources, "source").select(F.col("doc_id").alias("doc"), F.col("source_id").alias("source"), "text")
    return _token_tensor(rows, ("doc", "token", "source")).df


@query("q_extra_docs")
def extra_docs(spark, d):
    labels = table(spark, d, "labels")
    both = labels.select(F.col("doc_id").alias("i"), F.explode(F.array(F.struct(F.lit(0).cast("long").alias("j"), F.col("quality").cast("double").alias("val")), F.struct(F.lit(1).cast("long").alias("j"), F.col("toxic").cast("double").alias("val")))).alias("c")).select("i", "c.j", "c.val").filter("val <> 0")
    tensor = SparseTensor(extra_docs_input(spark, d), ("doc", "token", "source"))
    return coupled_als(CoupledProblem(tensor, {"doc": [SideMatrix(both, 2)]}), 2, max_iter=SWEEPS).history_frame(spark)


@query("q_extra_convs_input", "WITH tok AS (SELECT conv_id, role, unnest(regexp_split_to_array(lower(text), '[^a-z0-9]+')) AS token FROM conversations), names AS (SELECT token, row_number() OVER (ORDER BY token) - 1 AS id FROM (SELECT DISTINCT token FROM tok) WHERE token <> ''), roles AS (SELECT role, row_number() OVER (ORDER BY role) - 1 AS rid FROM (SELECT DISTINCT role FROM conversations)) SELECT conv_id AS conv, rid AS role, id AS token, CAST(count(*) AS DOUBLE) AS val FROM tok JOIN names USING (token) JOIN roles USING (role) GROUP BY ALL")
def extra_convs_input(spark, d):
    conv = table(spark, d, "conversations")
    roles = F.broadcast(ingest.dictionary(conv, "role").select(F.col("key").alias("role"), F.col("idx").alias("role_id")))
    rows = conv.join(roles, "role").select(F.col("conv_id").alias("conv"), F.col("role_id").alias("role"), "text")
    return _token_tensor(rows, ("conv", "role", "token")).df


query("q_extra_convs")(lambda spark, d: coupled_als(CoupledProblem(SparseTensor(extra_convs_input(spark, d), ("conv", "role", "token"))), 2, max_iter=SWEEPS).history_frame(spark))

PAGE = "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS domain, regexp_extract(url, '^[a-z]+://[^/]+/([^/?#]*)', 1) AS path FROM pages"


@query("q_extra_pages_input", f"WITH p AS ({PAGE}), dom AS (SELECT domain, row_number() OVER (ORDER BY domain) - 1 AS did FROM (SELECT DISTINCT domain FROM p)), pa AS (SELECT path, row_number() OVER (ORDER BY path) - 1 AS pid FROM (SELECT DISTINCT path FROM p)) SELECT page_id AS page, did AS domain, pid AS path, 1.0::DOUBLE AS val FROM p JOIN dom USING (domain) JOIN pa USING (path)")
def extra_pages_input(spark, d):
    p = table(spark, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("domain"), F.regexp_extract("url", "^[a-z]+://[^/]+/([^/?#]*)", 1).alias("path"))
    dom = ingest.dictionary_at_scale(p, "domain").select(F.col("key").alias("domain"), F.col("idx").alias("did"))
    pa = ingest.dictionary_at_scale(p, "path").select(F.col("key").alias("path"), F.col("idx").alias("pid"))
    rows = p.join(dom, "domain").join(pa, "path").select(F.col("page_id").alias("page"), F.col("did").alias("domain"), F.col("pid").alias("path"), F.lit(1.0).alias("one"))
    return SparseTensor.from_frame(rows, ("page", "domain", "path"), "one", "max").df


query("q_extra_pages")(lambda spark, d: coupled_als(CoupledProblem(SparseTensor(extra_pages_input(spark, d), ("page", "domain", "path"))), 2, max_iter=SWEEPS).history_frame(spark))


@query("q_extra_embed_input", "SELECT vec_id AS vec, dim, round(v::DOUBLE, 6) AS val FROM (SELECT vec_id, unnest(range(len(embedding))) AS dim, unnest(embedding) AS v FROM embeddings) WHERE v <> 0")
def extra_embed_input(spark, d):
    e = table(spark, d, "embeddings").select(F.col("vec_id").alias("vec"), F.posexplode("embedding").alias("dim", "v"))
    return SparseTensor.from_frame(e, ("vec", "dim"), "v").df.withColumn("val", F.round("val", 6))


@query("q_extra_embed")
def extra_embed(spark, d):
    """A tensor of two modes: plain matrix factorization, coupled with the labels."""
    labels = SideMatrix(table(spark, d, "embeddings").select(F.col("vec_id").alias("i"), F.col("label").cast("long").alias("j"), F.lit(1.0).alias("val")), 10)
    return coupled_als(CoupledProblem(SparseTensor(extra_embed_input(spark, d), ("vec", "dim")), {"vec": [labels]}), 3, max_iter=SWEEPS).history_frame(spark)
