"""Queries of the relational surface that prepares features. Where one text serves both engines it is the query and its
own twin; Spark's plan for it is what the DataFrame API would give."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import encode
from ..matrix import Matrix
from ..operators import products as ops
from ..sources import io
from . import fixtures as fx

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _run(spark, sf, sql):
    _register(spark, sf, sql)
    return spark.sql(sql)


def _register(spark, sf, sql):
    import re

    for t in TABLES:
        if re.search(rf"\b{t}\b", sql):
            fx.table(spark, sf, t).createOrReplaceTempView(t)
    return True


def both(name: str, sql: str, twin: str | None = None) -> None:
    def run(spark, sf):
        return _run(spark, sf, sql)

    run.__name__ = name
    QUERIES[name], ORACLES[name] = run, twin or sql


# -- sources ----------------------------------------------------------------------------------------------------------
from .matrices import cells_sql  # noqa: E402


@query(cells_sql(["l_quantity", "l_tax * 100"], "l_orderkey", "lineitem", digits=4))
def scan_lineitem_matrix(spark, sf):
    m = io.read_matrix(spark, f"{sf}/lineitem.parquet", "l_orderkey", ["l_quantity", "l_tax"]) @ np.diag([1.0, 100.0])
    return m.cells().withColumn("v", F.round("v", 4) + 0.0)


@query(cells_sql(["s_acctbal"], "s_suppkey", "supplier WHERE s_acctbal > 0"))
def scan_sql_supplier(spark, sf):
    return io.from_query(spark, "SELECT s_suppkey, s_acctbal FROM {s} WHERE s_acctbal > 0", "s_suppkey", ["s_acctbal"], s=fx.table(spark, sf, "supplier")).cells()


@query("SELECT CAST(i AS BIGINT) AS i, CAST(j AS INT) AS j, CAST(i * 3 + j AS DOUBLE) AS v FROM range(4) t(i), range(3) u(j)")
def scan_local(spark, sf):
    return Matrix.from_local(spark, np.arange(12.0).reshape(4, 3)).cells()


@query("SELECT vec_id AS i, CAST(generate_subscripts(embedding, 1) - 1 AS INT) AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings")
def scan_embeddings(spark, sf):
    return fx.emb(spark, sf).cells()


# -- projections and filters ------------------------------------------------------------------------------------------
both("proj_wide20", "SELECT " + ", ".join(f"{fx.dbl(e)} + 0.0 AS c{i}" for i, e in enumerate([*fx.FEATURES, fx.TARGET])) + " FROM lineitem")
both("filter_lineitem_range", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_discount < 0.05 AND NOT l_linestatus = 'F'")
both("filter_docs_like", "SELECT doc_id, lang FROM documents WHERE text LIKE '%tion%' AND lang <> 'de'")
both("filter_events_in", "SELECT event_id FROM events WHERE event_type IN ('view', 'purchase') AND props IS NOT NULL")
both("filter_null_safe", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality <=> 1", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS NOT DISTINCT FROM 1")
both("filter_rlike", "SELECT p_partkey FROM part WHERE p_brand RLIKE '[13]$'", "SELECT p_partkey FROM part WHERE regexp_matches(p_brand, '[13]$')")
both("proj_case_priority", "SELECT o_orderkey, CASE WHEN o_orderpriority LIKE '1%' THEN 'high' WHEN o_orderpriority LIKE '2%' THEN 'high' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'P'), 'none') AS status FROM orders")


@query("SELECT l_orderkey, CASE WHEN l_returnflag = 'A' THEN 1.0 ELSE 0.0 END AS l_returnflag_A, CASE WHEN l_returnflag = 'N' THEN 1.0 ELSE 0.0 END AS l_returnflag_N FROM lineitem".replace("1.0", "CAST(1 AS DOUBLE)").replace("0.0", "CAST(0 AS DOUBLE)"))
def encode_onehot_returnflag(spark, sf):
    return encode.one_hot(fx.table(spark, sf, "lineitem").select("l_orderkey", "l_returnflag"), "l_returnflag", ["A", "N", "R"], drop="R").drop("l_returnflag")


@query("SELECT c_custkey, CAST(dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS INT) AS c_mktsegment_idx FROM customer")
def encode_index_segment(spark, sf):
    return encode.index_encode(fx.table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), "c_mktsegment")[0].select("c_custkey", "c_mktsegment_idx")


@query("SELECT p_partkey, CAST('0x' || substr(md5('0/' || p_name), 1, 7) AS BIGINT) % 1024 AS p_name_hash FROM part")
def encode_hash_terms(spark, sf):
    return encode.hash_encode(fx.table(spark, sf, "part").select("p_partkey", "p_name"), "p_name", 1024).drop("p_name")


@query("SELECT p_partkey, CAST(CASE WHEN p_retailprice >= 1500 THEN 3 WHEN p_retailprice >= 1200 THEN 2 WHEN p_retailprice >= 1000 THEN 1 ELSE 0 END AS INT) AS p_retailprice_bin FROM part")
def encode_bins_price(spark, sf):
    return encode.bin_encode(fx.table(spark, sf, "part").select("p_partkey", "p_retailprice"), "p_retailprice", [1000, 1200, 1500]).drop("p_retailprice")


@query("SELECT p_partkey, CAST(p_size AS BIGINT) * p_size AS p_size_p_size, p_size * p_partkey AS p_size_p_partkey, p_partkey * p_partkey AS p_partkey_p_partkey FROM part")
def encode_polynomial(spark, sf):
    df = fx.table(spark, sf, "part").select("p_partkey", F.col("p_size").cast("long").alias("p_size"))
    return encode.polynomial(df, ["p_size", "p_partkey"]).drop("p_size")


both("sample_mod", "SELECT o_orderkey FROM orders WHERE o_orderkey % 10 = 3")
_PREP = "SELECT p_partkey AS i, CAST({j} AS INT) AS j, round({e}, 6) + 0.0 AS v FROM (SELECT *, {c} AS x FROM part)"


def _prep(name, f, e, c=("CAST(p_size AS DOUBLE)", "p_retailprice")):
    def run(spark, sf):
        m = Matrix.from_df(fx.table(spark, sf, "part"), "p_partkey", ["p_size", "p_retailprice"])
        return f(m).cells().withColumn("v", F.round("v", 6) + 0.0)

    run.__name__ = name
    QUERIES[name] = run
    ORACLES[name] = " UNION ALL ".join(_PREP.format(j=j, e=e, c=x) for j, x in enumerate(c))


_prep("prep_standardize", encode.standardize, "(x - avg(x) OVER ()) / stddev_samp(x) OVER ()")
_prep("prep_minmax", encode.min_max, "(x - min(x) OVER ()) / (max(x) OVER () - min(x) OVER ())")
_prep("prep_l2norm", encode.l2_rows, "x / sqrt(p_size * p_size + p_retailprice * p_retailprice)")


@query("SELECT doc_id, coalesce(quality, round(avg(quality) OVER (), 6)) AS q FROM documents LEFT JOIN labels USING (doc_id)")
def prep_impute(spark, sf):
    df = fx.table(spark, sf, "documents").select("doc_id").join(fx.table(spark, sf, "labels").select("doc_id", F.col("quality").cast("double").alias("q")), "doc_id", "left")
    return encode.impute(df, ["q"]).withColumn("q", F.round("q", 6))


both("dedupe_orders", "SELECT o_custkey, min(o_orderkey) AS o_orderkey FROM orders GROUP BY o_custkey")


# -- joins ------------------------------------------------------------------------------------------------------------
both("join_lineitem_orders", "SELECT l_orderkey, l_linenumber, l_partkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F'")
both("join_bcast_nation", "SELECT /*+ BROADCAST(n) */ c_custkey, n_name, r_name FROM customer JOIN nation n ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
both("join_shuffle_hash", "SELECT /*+ SHUFFLE_HASH(c) */ o_orderkey, c_mktsegment FROM orders JOIN customer c ON o_custkey = c_custkey")
both("join_sort_merge", "SELECT /*+ MERGE(c) */ c_mktsegment, count(*) AS n FROM orders JOIN customer c ON o_custkey = c_custkey GROUP BY c_mktsegment")
both("join_left_labels", "SELECT d.doc_id, l.quality, l.toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
both("join_right_labels", "SELECT d.doc_id, l.quality FROM (SELECT * FROM labels WHERE toxic = 1) l RIGHT JOIN documents d ON d.doc_id = l.doc_id")
both("join_full_sparse_add", "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) + coalesce(b.n, 0) AS n FROM (SELECT l_suppkey AS k, count(*) AS n FROM lineitem WHERE l_quantity < 3 GROUP BY l_suppkey) a FULL OUTER JOIN (SELECT s_suppkey AS k, count(*) AS n FROM supplier WHERE s_acctbal < 0 GROUP BY s_suppkey) b ON a.k = b.k")
both("join_semi_labeled", "SELECT doc_id FROM documents LEFT SEMI JOIN labels USING (doc_id)", "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")
both("join_anti_unlabeled", "SELECT doc_id FROM documents LEFT ANTI JOIN labels USING (doc_id)", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")
both("join_theta_parts", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey AND a.n_nationkey > b.n_nationkey")
both("join_cross_region", "SELECT r_name, n_name FROM region CROSS JOIN nation")
_BINS = "(VALUES (0, 900.0, 1100.0), (1, 1100.0, 1400.0), (2, 1400.0, 9999.0)) b(id, lo, hi)"


@query(f"SELECT p_partkey, id FROM part JOIN {_BINS} ON p_retailprice >= lo AND p_retailprice < hi")
def join_range_bins(spark, sf):
    """A band join as an equi join: each interval is dealt to the cells of width 100 that it meets."""
    bins = spark.createDataFrame([(0, 900.0, 1100.0), (1, 1100.0, 1400.0), (2, 1400.0, 9999.0)], "id int, lo double, hi double")
    cells = bins.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / 100), F.floor(F.col("hi") / 100))))
    p = fx.table(spark, sf, "part").select("p_partkey", "p_retailprice", F.floor(F.col("p_retailprice") / 100).alias("cell"))
    return p.join(cells, "cell").where("p_retailprice >= lo AND p_retailprice < hi").select("p_partkey", "id")


@query("WITH p AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), v AS (SELECT user_id, ts, max(event_id) AS e FROM events WHERE event_type = 'view' GROUP BY ALL) SELECT p.event_id, v.e AS last_view FROM p ASOF LEFT JOIN v ON p.user_id = v.user_id AND p.ts >= v.ts")
def join_asof_events(spark, sf):
    """The last view at or before each purchase of the same user: both kinds in one order, last value carried on."""
    ev = fx.table(spark, sf, "events").where("event_type IN ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return ev.withColumn("last_view", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "last_view")


both("join_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOURS WHERE a.event_type = 'click'", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click'")
both("cooc_basket", "SELECT a.l_partkey AS p, b.l_partkey AS q, count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY a.l_partkey, b.l_partkey HAVING count(*) >= 2")


@query("SELECT l_returnflag, count(*) AS n FROM lineitem JOIN (SELECT DISTINCT l_returnflag AS f, 1 AS one FROM lineitem) ON l_returnflag = f GROUP BY l_returnflag")
def join_salted(spark, sf):
    """A join on few heavy keys, salted: the small side is repeated per salt."""
    li = fx.table(spark, sf, "lineitem").select("l_returnflag", F.pmod(F.xxhash64("l_orderkey"), F.lit(8)).alias("salt"))
    flags = li.select("l_returnflag").distinct().withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    return li.join(flags.hint("merge"), ["l_returnflag", "salt"]).groupBy("l_returnflag").agg(F.count("*").alias("n"))


# -- aggregations -----------------------------------------------------------------------------------------------------
both("rows_from_cells", "SELECT l_orderkey, array_join(array_sort(collect_list(l_partkey)), ',') AS parts FROM lineitem GROUP BY l_orderkey", "SELECT l_orderkey, array_to_string(list_sort(list(l_partkey)), ',') AS parts FROM lineitem GROUP BY l_orderkey")
both("agg_colstats", "SELECT sum(l_quantity) AS s, count(*) AS n, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi, round(avg(l_discount), 8) AS m, round(variance(l_quantity), 6) AS v, round(stddev(l_quantity), 6) AS sd, round(covar_samp(l_quantity, l_extendedprice), 2) AS c FROM lineitem")
both("agg_moments", "SELECT round(skewness(l_extendedprice), 4) AS sk, round(kurtosis(l_extendedprice), 4) AS ku, round(covar_pop(l_quantity, l_tax), 6) AS cp FROM lineitem", "SELECT round(m3 / pow(m2, 1.5), 4) AS sk, round(m4 / (m2 * m2) - 3, 4) AS ku, cp FROM (SELECT avg(pow(x - m, 2)) AS m2, avg(pow(x - m, 3)) AS m3, avg(pow(x - m, 4)) AS m4, any_value(cp) AS cp FROM (SELECT l_extendedprice AS x, avg(l_extendedprice) OVER () AS m, (SELECT round(covar_pop(l_quantity, l_tax), 6) FROM lineitem) AS cp FROM lineitem))")
both("agg_corr", "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 8) AS c FROM lineitem GROUP BY l_returnflag")
both("agg_regr_simple", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS b, round(regr_intercept(l_extendedprice, l_quantity), 3) AS a, round(regr_r2(l_extendedprice, l_quantity), 8) AS r2 FROM lineitem")
both("agg_distinct_parts", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY l_returnflag")
both("agg_conditional", "SELECT o_orderpriority, sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END) AS f, count(*) FILTER (WHERE o_totalprice > 150000) AS big FROM orders GROUP BY o_orderpriority".replace("sum(CASE", "CAST(sum(CASE").replace("ELSE 0 END)", "ELSE 0 END) AS BIGINT)"))
both("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
both("agg_cube", "SELECT l_returnflag, l_linestatus, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS g, sum(l_quantity) AS q FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
both("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
both("agg_percentile", "SELECT l_returnflag, percentile(l_quantity, 0.5) AS med, percentile(l_extendedprice, 0.9) AS p90 FROM lineitem GROUP BY l_returnflag".replace("percentile(l_extendedprice, 0.9)", "round(percentile(l_extendedprice, 0.9), 4)"), "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS med, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY l_returnflag")
both("agg_max_by", "SELECT o_custkey, max_by(o_orderkey, o_totalprice) AS top, min_by(o_orderkey, o_totalprice) AS low FROM orders GROUP BY o_custkey", "SELECT o_custkey, arg_max(o_orderkey, o_totalprice) AS top, arg_min(o_orderkey, o_totalprice) AS low FROM orders GROUP BY o_custkey")
both("agg_having", "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey HAVING sum(l_quantity) > 1000")


@query("SELECT o_orderpriority, CAST(count(*) FILTER (o_orderstatus = 'F') AS BIGINT) AS F, CAST(count(*) FILTER (o_orderstatus = 'O') AS BIGINT) AS O, CAST(count(*) FILTER (o_orderstatus = 'P') AS BIGINT) AS P FROM orders GROUP BY o_orderpriority")
def pivot_status(spark, sf):
    return fx.table(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)


@query(" UNION ALL ".join(f"SELECT p_partkey AS i, '{c}' AS name, CAST({c} AS DOUBLE) AS v FROM part" for c in ("p_size", "p_retailprice")))
def unpivot_wide(spark, sf):
    return fx.table(spark, sf, "part").select(F.col("p_partkey").alias("i"), F.col("p_size").cast("double").alias("p_size"), "p_retailprice").unpivot("i", ["p_size", "p_retailprice"], "name", "v")


@query("SELECT label, CAST(j AS INT) AS j, round(sum(v), 5) AS v FROM (SELECT label, generate_subscripts(embedding, 1) - 1 AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings) GROUP BY label, j")
def agg_vector_sum(spark, sf):
    """Packed vectors summed by group: partial sums in each task, so a hot group never meets whole."""
    return encode.vector_sum(fx.table(spark, sf, "embeddings"), "label", "embedding", 64).select("label", F.posexplode("s").alias("j", "v")).withColumn("v", F.round("v", 5))


@query("SELECT label, CAST(j AS INT) AS j, round(sum(v), 9) AS v FROM (SELECT label, generate_subscripts(embedding, 1) - 1 AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings) GROUP BY label, j")
def agg_compensated_sum(spark, sf):
    """The same with compensated (Neumaier) partial sums."""
    got = encode.vector_sum(fx.table(spark, sf, "embeddings"), "label", "embedding", 64, compensated=True)
    return got.select("label", F.posexplode("s").alias("j", "v")).withColumn("v", F.round("v", 9))


@query(fx.product_sql(fx.LINE4[:3], fx.LINE4[:3], "lineitem"))
def sql_gram_call(spark, sf):
    """A Gram matrix called from SQL: a table function sums the products of its task's rows, SQL adds its cells."""
    from ..functions.sql import register

    register(spark)
    fx.table(spark, sf, "lineitem").selectExpr("array(" + ", ".join(f"CAST({c} AS DOUBLE)" for c in fx.LINE4[:3]) + ") AS r").createOrReplaceTempView("sql_gram_rows")
    return spark.sql("SELECT CAST(i AS BIGINT) AS i, j, sum(v) + 0.0 AS v FROM gram_cells(TABLE(SELECT r FROM sql_gram_rows)) GROUP BY i, j")


@query("SELECT true AS distinct_ok, true AS quantile_ok, true AS sketch_ok, true AS kll_ok")
def agg_approximate(spark, sf):
    """Approximate aggregates within their error bounds of the exact ones."""
    li = fx.table(spark, sf, "lineitem")
    r = li.agg(F.approx_count_distinct("l_partkey", 0.02).alias("d"), F.countDistinct("l_partkey").alias("ed"), F.percentile_approx("l_quantity", 0.5, 10000).alias("q"), F.percentile("l_quantity", F.lit(0.5)).alias("eq"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("h"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_quantity"), F.lit(0.5).cast("double")).alias("k"))
    near = lambda a, b, t: F.abs(F.col(a) / F.col(b) - 1) < t
    return r.select(near("d", "ed", 0.1).alias("distinct_ok"), (F.abs(F.col("q") - F.col("eq")) <= 1).alias("quantile_ok"), near("h", "ed", 0.1).alias("sketch_ok"), (F.abs(F.col("k") - F.col("eq")) <= 2).alias("kll_ok"))


# -- windows, sorts, sets ---------------------------------------------------------------------------------------------
_W = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)"
both("win_rank_rows", f"SELECT o_orderkey, CAST(row_number() {_W} AS INT) AS rn, CAST(rank() {_W} AS INT) AS rk, CAST(dense_rank() {_W} AS INT) AS dr FROM orders")
both("win_rank_fractions", f"SELECT o_orderkey, round(percent_rank() {_W}, 8) AS pr, round(cume_dist() {_W}, 8) AS cd, CAST(ntile(3) {_W} AS INT) AS nt FROM orders")
both("win_lag_events", "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev, lag(value, 2, 0.0) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS v2 FROM events".replace("0.0)", "CAST(0 AS DOUBLE))"))
both("win_lead", f"SELECT o_orderkey, lead(o_orderkey) {_W} AS nxt, first_value(o_orderkey) {_W} AS fst, nth_value(o_orderkey, 2) {_W} AS snd FROM orders")
both("win_running_sum", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS s FROM events")
both("win_sliding_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS m FROM events")
both("win_range_value", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_totalprice RANGE BETWEEN 50000 PRECEDING AND 50000 FOLLOWING) AS n FROM orders")


@query("SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) - 1 AS ordinal FROM orders")
def win_row_ordinal(spark, sf):
    """Dense ordinals of a total order from per-partition counts of a range-sorted frame: no single-partition window."""
    return io.rekey(fx.table(spark, sf, "orders").select("o_orderkey").repartitionByRange(8, "o_orderkey").sortWithinPartitions("o_orderkey"))


_AR = "(SELECT round(value) AS y, round(lag(value, 1) OVER w) AS l1, round(lag(value, 2) OVER w) AS l2 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE l2 IS NOT NULL"


@query(fx.solve_sql(fx.normal_sql(["l1", "l2", "1.0"], ["y"], _AR, 1.0), 3))
def win_autoregressive_ridge(spark, sf):
    from ..algorithms.ridge import ridge
    from .matrices import betas

    df = encode.lagged(fx.table(spark, sf, "events"), ["ts", "event_id"], "value", 2, "user_id")
    return betas(spark, ridge(Matrix.from_df(df, None, [F.round("lag1"), F.round("lag2"), F.round("value")]), 1.0).beta)


both("sort_global", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC NULLS LAST, c_custkey")
both("topk_orders", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
_A, _B = "SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 49", "SELECT l_partkey AS k FROM lineitem WHERE l_discount > 0.09"
both("set_union", f"{_A} UNION {_B}")
both("set_union_all", f"{_A} UNION ALL {_B}")
both("set_intersect", f"{_A} INTERSECT {_B}")
both("set_intersect_all", f"{_A} INTERSECT ALL {_B}")
both("set_except", f"{_A} EXCEPT {_B}")
both("set_except_all", f"{_A} EXCEPT ALL {_B}")

# -- scalar functions -------------------------------------------------------------------------------------------------
both("fn_math", "SELECT p_partkey, abs(p_size - 25) AS a, round(sqrt(p_retailprice), 8) AS b, round(exp(p_size / 10.0), 6) AS c, round(ln(p_retailprice), 9) AS d, round(power(p_size, 1.5), 6) AS e, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS g, greatest(p_size, 10) AS h, least(p_size, 10) AS i FROM part")
both("fn_string_docs", "SELECT doc_id, length(text) AS n, upper(lang) AS u, substring(source, 4) AS s, concat_ws('-', lang, source) AS c, instr(text, 'the') AS p, trim(replace(lang, 'e', ' ')) AS t, translate(lang, 'ef', 'xy') AS x FROM documents".replace("length(text) AS n", "CAST(length(text) AS BIGINT) AS n").replace("instr(text, 'the') AS p", "CAST(instr(text, 'the') AS BIGINT) AS p"))
both("fn_date_lineitem", "SELECT l_orderkey, year(l_shipdate) AS y, month(l_shipdate) AS m, day(l_shipdate) AS d, quarter(l_shipdate) AS q, CAST(CAST(date_trunc('month', l_shipdate) AS DATE) AS STRING) AS t, CAST(datediff(CAST(l_shipdate AS DATE), DATE '1995-01-01') AS BIGINT) AS n FROM lineitem".replace("year(", "CAST(year(").replace("AS y", "AS INT) AS y").replace("month(l_shipdate) AS m", "CAST(month(l_shipdate) AS INT) AS m").replace("day(l_shipdate) AS d", "CAST(day(l_shipdate) AS INT) AS d").replace("quarter(l_shipdate)", "CAST(quarter(l_shipdate) AS INT)"))
ORACLES["fn_date_lineitem"] = QUERIES and ORACLES["fn_date_lineitem"].replace("datediff(CAST(l_shipdate AS DATE), DATE '1995-01-01')", "date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))")
both("fn_array_norm", "SELECT vec_id, round(sqrt(aggregate(embedding, CAST(0 AS DOUBLE), (s, x) -> s + CAST(x AS DOUBLE) * x)), 5) AS n FROM embeddings", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x))), 5) AS n FROM embeddings")
both("fn_array_dot", "SELECT vec_id, round(aggregate(zip_with(embedding, reverse(embedding), (x, y) -> CAST(x AS DOUBLE) * y), CAST(0 AS DOUBLE), (s, x) -> s + x), 5) AS d FROM embeddings", "SELECT vec_id, round(list_sum(list_transform(list_zip(embedding, list_reverse(embedding)), lambda z: CAST(z[1] AS DOUBLE) * z[2])), 5) AS d FROM embeddings")
both("fn_array_slice", "SELECT vec_id, CAST(size(slice(embedding, 3, 4)) AS BIGINT) AS n, round(CAST(element_at(slice(embedding, 3, 4), 2) AS DOUBLE), 6) AS v, array_contains(transform(slice(embedding, 1, 2), x -> x > 0), true) AS p FROM embeddings", "SELECT vec_id, len(embedding[3:6]) AS n, round(CAST(embedding[4] AS DOUBLE), 6) AS v, list_contains(list_transform(embedding[1:2], lambda x: x > 0), true) AS p FROM embeddings")
both("fn_map_terms", "SELECT p_partkey, k, v FROM part LATERAL VIEW explode(map_from_arrays(array('size', 'seven'), array(p_size, CAST(p_partkey % 7 AS INT)))) t AS k, v", "SELECT p_partkey, 'size' AS k, p_size AS v FROM part UNION ALL SELECT p_partkey, 'seven', CAST(p_partkey % 7 AS INT) FROM part")
both("fn_json_props", "SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k, from_json(props, 'k INT').k AS k2 FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS k2 FROM events")
both("fn_struct", "SELECT n_nationkey, s.a AS a, s.b AS b FROM (SELECT n_nationkey, named_struct('a', n_name, 'b', n_regionkey) AS s FROM nation)", "SELECT n_nationkey, n_name AS a, n_regionkey AS b FROM nation")
both("fn_md5", "SELECT doc_id, md5(text) AS m, sha2(text, 256) AS s FROM documents", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
both("fn_null", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.toxic, 0) AS t, if(l.quality IS NULL, 'none', 'some') AS i, try_divide(1, l.toxic) AS r FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", "SELECT d.doc_id, coalesce(l.quality, -1) AS q, nullif(l.toxic, 0) AS t, CASE WHEN l.quality IS NULL THEN 'none' ELSE 'some' END AS i, CASE WHEN l.toxic <> 0 THEN 1.0 / l.toxic END AS r FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
both("fn_html_tags", "SELECT page_id, CAST(regexp_count(html, '<p>') AS BIGINT) AS p, CAST(length(regexp_replace(html, '<[^>]*>', '')) AS BIGINT) AS n FROM pages", "SELECT page_id, CAST(len(regexp_extract_all(html, '<p>')) AS BIGINT) AS p, CAST(length(regexp_replace(html, '<[^>]*>', '', 'g')) AS BIGINT) AS n FROM pages")
both("fn_chat_roles", "SELECT role, count(*) AS n, max(turn) AS t, CAST(sum(length(text)) AS BIGINT) AS c FROM conversations GROUP BY role")
both("fn_bench_terms", "SELECT item_id, CAST(size(split(trim(text), '[ \\n]+')) AS BIGINT) AS n FROM benchmark".replace("\\n", "\\\\n"), "SELECT item_id, CAST(len(string_split_regex(trim(text), '[ \\n]+')) AS BIGINT) AS n FROM benchmark")


# -- user functions ---------------------------------------------------------------------------------------------------
@query("SELECT CAST(i AS BIGINT) AS i, CAST(j AS INT) AS j, CAST(3 * i + j AS DOUBLE) AS v FROM range(5) t(i), range(3) u(j)")
def udtf_matrix_cells(spark, sf):
    """A table function that lays rows out as cells, callable from SQL."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="i: bigint, j: int, v: double")
    class MatrixCells:
        def eval(self, key: int, row: list):
            for j, v in enumerate(row):
                yield key, j, float(v)

    spark.udtf.register("matrix_cells", MatrixCells)
    spark.range(5).select("id", F.expr("array(3 * id, 3 * id + 1, 3 * id + 2)").alias("r")).createOrReplaceTempView("udtf_rows")
    return spark.sql("SELECT c.* FROM udtf_rows, LATERAL matrix_cells(id, r) c")


@query("SELECT p_partkey, round(1 / (1 + exp(-(p_size - 25.0) / 10)), 8) AS s FROM part")
def udf_sigmoid(spark, sf):
    @F.pandas_udf("double")
    def sigmoid(x: pd.Series) -> pd.Series:
        return 1 / (1 + np.exp(-x))

    spark.udf.register("sigmoid", sigmoid)
    return fx.table(spark, sf, "part").select("p_partkey", F.round(sigmoid((F.col("p_size") - 25.0) / 10), 8).alias("s"))


@query("SELECT o_orderstatus, sum({0} * {2}) AS v FROM orders GROUP BY o_orderstatus".format(*map(fx.dbl, fx.ORD3)))
def udf_cogroup_cross(spark, sf):
    """A cross product of two lineages met by cogrouped blocks of a bounded number of rows."""
    import pyarrow as pa

    o = fx.table(spark, sf, "orders")
    buckets = -(-o.count() // 100_000)  # so a cogroup has about so many rows at any size
    o = o.withColumn("b", F.pmod(F.xxhash64("o_orderkey"), F.lit(buckets)))
    x = o.select("o_orderstatus", "b", F.col("o_orderkey").alias("k"), F.expr(fx.ORD3[0]).cast("double").alias("x"))
    y = o.select("o_orderstatus", "b", F.col("o_orderkey").alias("k"), F.expr(fx.ORD3[2]).cast("double").alias("y"))

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        a, b = a.sort_by("k"), b.sort_by("k")
        return pa.table({"o_orderstatus": a.column("o_orderstatus").slice(0, 1), "v": pa.array([float(a.column("x").to_numpy() @ b.column("y").to_numpy())])})

    return x.groupBy("o_orderstatus", "b").cogroup(y.groupBy("o_orderstatus", "b")).applyInArrow(meet, "o_orderstatus string, v double").groupBy("o_orderstatus").agg(F.sum("v").alias("v"))
