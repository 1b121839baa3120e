"""Queries of the algorithms written in the expression language, and of the streams."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..algorithms import als as als_
from ..algorithms import bayes, cooc, factor
from ..operators import products as ops
from ..streaming import gram as stream
from . import fixtures as fx
from .matrices import LINE4_X as _x4
from .matrices import rounded

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


# -- naive Bayes ------------------------------------------------------------------------------------------------------
def _counts(spark, sf):
    return bayes.term_counts(fx.table(spark, sf, "documents"), "doc_id", "text")


def _langs(spark, sf, where):
    return fx.table(spark, sf, "documents").where(where).select(F.col("doc_id").alias("doc"), F.col("lang").alias("label"))


def _nb_ctes(labels: str, complement: bool = False) -> str:
    t = "sum(coalesce(p.t, 0)) OVER (PARTITION BY g.term) - coalesce(p.t, 0)" if complement else "coalesce(p.t, 0)"
    return f"""words AS (SELECT doc_id AS doc, unnest(string_split_regex(lower(text), '[ \\t\\n\\r]+')) AS term FROM documents),
tf AS (SELECT doc, term, CAST(count(*) AS DOUBLE) AS tf FROM words WHERE regexp_full_match(term, '[a-z]+') GROUP BY ALL),
labels_ AS ({labels}), train AS (SELECT * FROM labels_ WHERE doc % 5 <> 0),
per AS (SELECT label, term, sum(tf) AS t FROM tf JOIN train USING (doc) GROUP BY ALL),
g AS (SELECT c.label, v.term FROM (SELECT DISTINCT label FROM train) c, (SELECT DISTINCT term FROM per) v),
f AS (SELECT g.label, g.term, {t} AS t FROM g LEFT JOIN per p ON p.label = g.label AND p.term = g.term),
w AS (SELECT label, term, ln((t + 1.0) / (sum(t) OVER (PARTITION BY label) + (SELECT count(DISTINCT term) FROM per))) AS w FROM f),
prior AS (SELECT label, ln(count(*) / sum(count(*)) OVER ()) AS prior FROM train GROUP BY label)"""


def _nb_pred(complement: bool) -> str:
    s = "-sum(tf * w)" if complement else "sum(tf * w) + any_value(prior)"
    return f"s AS (SELECT doc, w.label, round({s}, 6) AS s FROM tf JOIN labels_ l USING (doc) JOIN w USING (term) JOIN prior ON prior.label = w.label WHERE doc % 5 = 0 GROUP BY doc, w.label), best AS (SELECT doc, label FROM (SELECT *, row_number() OVER (PARTITION BY doc ORDER BY s DESC, label) AS r FROM s) WHERE r = 1), usual AS (SELECT label FROM prior ORDER BY round(prior, 6) DESC, label LIMIT 1), pred AS (SELECT l.doc, coalesce(b.label, (SELECT label FROM usual)) AS label FROM labels_ l LEFT JOIN best b USING (doc) WHERE l.doc % 5 = 0)"


_LANG = "SELECT doc_id AS doc, lang AS label FROM documents"
_QUAL = "SELECT doc_id AS doc, quality AS label FROM labels"


@query(f"WITH {_nb_ctes(_LANG)} SELECT label, term, round(w, 6) AS w FROM w")
def nb_weights_lang(spark, sf):
    w, _ = bayes.fit(_counts(spark, sf), _langs(spark, sf, "doc_id % 5 <> 0"))
    return rounded(w, 6, "w")


@query(f"WITH {_nb_ctes(_LANG)}, {_nb_pred(False)} SELECT doc, label FROM pred")
def nb_predict_lang(spark, sf):
    counts, train, held = _counts(spark, sf), _langs(spark, sf, "doc_id % 5 <> 0"), _langs(spark, sf, "doc_id % 5 = 0")
    return bayes.predict(counts, bayes.fit(counts, train), held.select("doc"))


@query(f"WITH {_nb_ctes(_LANG, True)}, {_nb_pred(True)} SELECT doc, label FROM pred")
def nb_complement_lang(spark, sf):
    counts, train, held = _counts(spark, sf), _langs(spark, sf, "doc_id % 5 <> 0"), _langs(spark, sf, "doc_id % 5 = 0")
    return bayes.predict(counts, bayes.fit(counts, train, variant="complement"), held.select("doc"), "complement")


@query(f"WITH {_nb_ctes(_QUAL)}, {_nb_pred(False)} SELECT doc, label FROM pred")
def nb_quality(spark, sf):
    labels = fx.table(spark, sf, "labels").select(F.col("doc_id").alias("doc"), F.col("quality").alias("label"))
    counts = _counts(spark, sf)
    return bayes.predict(counts, bayes.fit(counts, labels.where("doc % 5 <> 0")), labels.where("doc % 5 = 0").select("doc"))


_TFIDF = _nb_ctes(_LANG).replace("labels_ AS", "dfs AS (SELECT term, count(*) AS df FROM tf GROUP BY term), tfidf AS (SELECT doc, term, tf * ln((SELECT count(DISTINCT doc) FROM tf) / df) AS tf FROM tf JOIN dfs USING (term)), labels_ AS").replace("FROM tf JOIN train", "FROM tfidf JOIN train")


@query(f"WITH {_TFIDF} SELECT label, term, round(w / sum(abs(w)) OVER (PARTITION BY label), 9) AS w FROM w")
def nb_tfidf_weight_norm(spark, sf):
    """Weights from tf-idf instead of counts, normalised by class."""
    w, _ = bayes.fit(bayes.tfidf(_counts(spark, sf)), _langs(spark, sf, "doc_id % 5 <> 0"), weight_norm=True)
    return rounded(w, 9, "w")


_ROLE = f"{_nb_ctes('SELECT conv_id || CHR(45) || turn AS doc, role AS label FROM conversations')}, {_nb_pred(False)}"
for _old, _new in (("doc_id AS doc, unnest", "conv_id || '-' || turn AS doc, unnest"), ("FROM documents", "FROM conversations"), ("l.doc %", "doc %"), ("doc %", "CAST(split_part(doc, '-', 1) AS BIGINT) %")):
    _ROLE = _ROLE.replace(_old, _new)


@query(f"WITH {_ROLE} SELECT doc, label FROM pred")
def nb_role(spark, sf):
    """Who speaks, by the turns of other conversations."""
    turns = fx.table(spark, sf, "conversations").withColumn("doc", F.concat_ws("-", "conv_id", "turn"))
    counts, labels = bayes.term_counts(turns, "doc", "text"), turns.select("doc", "conv_id", F.col("role").alias("label"))
    return bayes.predict(counts, bayes.fit(counts, labels.where("conv_id % 5 <> 0").drop("conv_id")), labels.where("conv_id % 5 = 0").select("doc"))


_CONF = f"WITH {_nb_ctes(_LANG)}, {_nb_pred(False)}, conf AS (SELECT t.label AS truth, p.label AS predicted, count(*) AS n FROM labels_ t JOIN pred p USING (doc) GROUP BY ALL) "


@query(_CONF + "SELECT * FROM conf")
def nb_confusion(spark, sf):
    return bayes.confusion(nb_predict_lang(spark, sf), _langs(spark, sf, "true"))


@query(_CONF + "SELECT truth, round(sum(CASE WHEN truth = predicted THEN n ELSE 0 END) / sum(n), 6) AS recall FROM conf GROUP BY ROLLUP (truth)")
def nb_recall(spark, sf):
    return rounded(bayes.accuracy(nb_confusion(spark, sf)), 6, "recall")


# -- co-occurrence ----------------------------------------------------------------------------------------------------
def _basket(spark, sf):
    return cooc.binarize(fx.table(spark, sf, "lineitem"), "l_orderkey", "l_partkey")


_SCORES = {"count": "n", "cosine": "n / sqrt(CAST(ni AS DOUBLE) * nj)", "jaccard": "n / CAST(ni + nj - n AS DOUBLE)"}
_X = lambda e: f"(CASE WHEN {e} > 0 THEN ({e}) * ln({e}) ELSE 0.0 END)"
_SCORES["llr"] = "greatest(0.0, 2 * (" + " + ".join(map(_X, ("n", "ni - n", "nj - n", "u - ni - nj + n"))) + " - " + " - ".join(map(_X, ("ni", "u - ni", "nj", "u - nj"))) + " + " + _X("u") + "))"


def _cooc_sql(score: str, self_cond: str = "a.it <> b.it") -> str:
    return f"""WITH b AS (SELECT DISTINCT l_orderkey AS u, l_partkey AS it FROM lineitem), c AS (SELECT it, count(*) AS c FROM b GROUP BY it), k AS (SELECT count(DISTINCT u) AS u FROM b),
p AS (SELECT a.it AS i, b.it AS j, count(*) AS n FROM b a JOIN b ON a.u = b.u AND {self_cond} GROUP BY ALL),
f AS (SELECT p.*, x.c AS ni, y.c AS nj, k.u FROM p JOIN c x ON x.it = i JOIN c y ON y.it = j, k) SELECT i, j, n, round({_SCORES[score]}, 6) + 0.0 AS score FROM f"""


for _s in _SCORES:

    def _run(spark, sf, s=_s):
        return rounded(cooc.cooccurrence(_basket(spark, sf), s), 6, "score")

    QUERIES[f"cooc_{_s}"], ORACLES[f"cooc_{_s}"] = _run, _cooc_sql(_s)


@query(f"SELECT * FROM (SELECT i, j, n, score, CAST(row_number() OVER (PARTITION BY i ORDER BY score DESC, j) AS INT) AS rank FROM ({_cooc_sql('llr')})) WHERE rank <= 5")
def cooc_topk(spark, sf):
    return cooc.top_k(rounded(cooc.cooccurrence(_basket(spark, sf), "llr"), 6, "score"), 5)


@query("WITH e AS (SELECT DISTINCT event_type, user_id AS u, CAST(json_extract_string(props, '$.k') AS INT) AS it FROM events) SELECT a.it AS i, b.it AS j, count(*) AS n, CAST(count(*) AS DOUBLE) AS score FROM e a JOIN e b USING (u) WHERE a.event_type = 'purchase' AND b.event_type = 'view' GROUP BY a.it, b.it")
def cooc_cross_events(spark, sf):
    ev = fx.table(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    side = lambda t: cooc.binarize(ev.where(F.col("event_type") == t), "user_id", "k")
    return cooc.cross_cooccurrence(side("purchase"), side("view"))


@query("WITH b AS (SELECT DISTINCT l_orderkey AS u, l_partkey AS it FROM lineitem) SELECT u, least(count(*), 3) AS n FROM b GROUP BY u")
def cooc_capped(spark, sf):
    return cooc.binarize(fx.table(spark, sf, "lineitem"), "l_orderkey", "l_partkey", 3).groupBy("u").agg(F.count("*").alias("n"))


# -- alternating least squares ----------------------------------------------------------------------------------------
def _ratings(spark, sf):
    li, o = fx.table(spark, sf, "lineitem"), fx.table(spark, sf, "orders")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.sum("l_quantity").alias("v"))


@query("WITH r AS (SELECT o_custkey AS i, l_partkey AS j, sum(l_quantity) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL) SELECT i AS id, round(sum(v) / (count(*) + 0.5), 6) AS f FROM r GROUP BY i")
def als_rank1_sweep(spark, sf):
    """The row step of rank 1 with all column factors one."""
    r = _ratings(spark, sf).select(F.col("i").alias("a"), F.col("j").alias("b"), "v")
    ones = r.select(F.col("b").alias("id")).distinct().withColumn("f", F.array(F.lit(1.0)))
    got = als_.half_sweep(r, ones, 1, 0.5, False, None)
    return got.select("id", F.round(F.get("f", F.lit(0)), 6).alias("f"))


def _losses(spark, ratings, losses):
    """Whether the objective falls from sweep to sweep, and stays below that of no model at all."""
    none = ratings.agg(F.sum(F.col("v") ** 2)).first()[0]
    return spark.createDataFrame([(k, bool(k == 0 or x <= losses[k - 1] * (1 + 1e-9)), bool(x < none)) for k, x in enumerate(losses)], "sweep int, not_rising boolean, below_null boolean")


_FALLS = "SELECT CAST(k AS INT) AS sweep, true AS not_rising, true AS below_null FROM range(3) t(k)"


@query(_FALLS)
def als_explicit(spark, sf):
    r = _ratings(spark, sf)
    return _losses(spark, r, als_.als(r, 4, 3, 0.1)[2])


@query(_FALLS)
def als_implicit(spark, sf):
    r = _ratings(spark, sf)
    return _losses(spark, r, als_.als(r, 4, 3, 0.1, alpha=0.5, weighted_lambda=False)[2])


# -- factorisations ---------------------------------------------------------------------------------------------------
def _chol_sql(n: int) -> str:
    """R = D^-1/2 times the rows of Gaussian elimination without pivoting."""
    g = fx.normal_sql(fx.LINE4, [], "lineitem", 0.0).replace(" + 0.0", "")
    return f"""WITH RECURSIVE start AS ({g}), el(k, a) AS (SELECT 0, a FROM start UNION ALL SELECT k + 1, list_transform(a, lambda r, i: CASE WHEN i <= k + 1 THEN r ELSE list_transform(r, lambda x, j: x - r[k + 1] * a[k + 1][j] / a[k + 1][k + 1]) END) FROM el WHERE k < {n})
SELECT CAST(i - 1 AS BIGINT) AS i, CAST(j - 1 AS INT) AS j, CASE WHEN j < i THEN 0.0 ELSE round(a[i][j] / sqrt(a[i][i]), 4) + 0.0 END AS v FROM el, range(1, {n + 1}) t(i), range(1, {n + 1}) u(j) WHERE k = {n}"""


for _m in ("chol", "chol2", "tree"):

    def _qr(spark, sf, m=_m):
        return rounded(ops.local_cells(spark, factor.thin_qr(_x4(spark, sf), m)[1]), 4)

    _name = "qr_r_line4" + ("" if _m == "chol" else f"_{_m}")
    QUERIES[_name], ORACLES[_name] = _qr, _chol_sql(4)


@query("SELECT CAST(i AS BIGINT) AS i, CAST(j AS INT) AS j, CASE WHEN i = j THEN 1.0 ELSE 0.0 END AS v FROM range(64) t(i), range(64) u(j)")
def qr_orthogonality(spark, sf):
    q, _ = factor.thin_qr(fx.emb(spark, sf))
    return rounded((q.T @ q).cells(), 6)


def _eigen_sql(f: str, out: str) -> str:
    """The eigenvalues e[1] >= e[2] >= e[3] of a symmetric 3 x 3 aggregate, in closed form; `f`: its entries by two columns."""
    names = dict(zip("abcdef", ((0, 0), (0, 1), (0, 2), (1, 1), (1, 2), (2, 2))))
    cells = ", ".join(f"{f.format(x=fx.dbl(fx.LINE4[i]), y=fx.dbl(fx.LINE4[j]))} AS {k}" for k, (i, j) in names.items())
    return f"""WITH g AS (SELECT {cells} FROM lineitem), m AS (SELECT *, (a + d + f) / 3 AS m FROM g),
p AS (SELECT *, sqrt(((a - m) * (a - m) + (d - m) * (d - m) + (f - m) * (f - m) + 2 * (b * b + c * c + e * e)) / 6) AS p FROM m),
r AS (SELECT *, ((a - m) * ((d - m) * (f - m) - e * e) - b * (b * (f - m) - e * c) + c * (b * e - (d - m) * c)) / (2 * p * p * p) AS r FROM p),
t AS (SELECT m, p, acos(greatest(-1.0, least(1.0, r))) / 3 AS t FROM r), v AS (SELECT [m + 2 * p * cos(t), m + 2 * p * cos(t - 2 * pi() / 3), m + 2 * p * cos(t + 2 * pi() / 3)] AS e FROM t)
SELECT CAST(k - 1 AS BIGINT) AS k, {out} FROM v, range(1, 4) r(k)"""


_GRAM3, _COV3 = "sum({x} * {y})", "covar_samp({x}, {y})"


def _values(spark, v, name: str, digits: int = 5):
    return spark.createDataFrame(pa.table({"k": np.arange(len(v)), name: np.asarray(v, float)})).withColumn(name, F.round(name, digits))


@query(_eigen_sql(_GRAM3, "round(sqrt(e[k]), 5) AS s"))
def ssvd_values(spark, sf):
    return _values(spark, factor.ssvd(fx.line4(spark, sf).cols(0, 3), 3)[1], "s")


@query(_eigen_sql(_COV3, "round(e[k], 5) AS variance"))
def spca_values(spark, sf):
    return _values(spark, factor.spca(fx.line4(spark, sf).cols(0, 3), 3)[1], "variance")


@query(_eigen_sql(_COV3, "round(list_sum(e[1:k]) / list_sum(e), 6) AS explained"))
def pca_explained(spark, sf):
    v = factor.pca_gram(fx.line4(spark, sf).cols(0, 3), 3)[1]
    return _values(spark, np.cumsum(v) / v.sum(), "explained", 6)


_WITHIN = "SELECT k, true AS within FROM range(5) t(k)"


def _within(spark, got, exact, bound):
    return spark.createDataFrame(pa.table({"k": np.arange(len(got)), "within": np.abs(got - exact) <= bound * exact}))


@query(_WITHIN)
def ssvd_error(spark, sf):
    """The five leading singular values of 19 columns from a projection on 10, against the exact ones."""
    x = fx.wide20(spark, sf).cols(0, 19)
    exact = np.linalg.svd(factor.tree_r(x), compute_uv=False)[:5]
    return _within(spark, factor.ssvd(x, 5, oversample=5, power=2)[1], exact, 1e-6)


@query(_WITHIN)
def spca_error(spark, sf):
    """The five leading component variances of 64 columns from a projection on 35, against the exact ones."""
    e = fx.emb(spark, sf)
    return _within(spark, factor.spca(e, 5, oversample=30, power=3)[1], factor.pca_gram(e, 5)[1], 0.02)


@query("WITH e AS (SELECT vec_id, generate_subscripts(embedding, 1) - 1 AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings) SELECT CAST(a.j AS BIGINT) AS i, CAST(b.j AS INT) AS j, round(covar_samp(a.v, b.v), 7) + 0.0 AS v FROM e a JOIN e b USING (vec_id) GROUP BY a.j, b.j")
def pca_covariance(spark, sf):
    return rounded(ops.local_cells(spark, factor.cov(fx.emb(spark, sf))), 7)


# -- streams ----------------------------------------------------------------------------------------------------------
def _by():
    return {"v": F.round(F.col("value")), "d": F.dayofmonth("ts").cast("double")}


_MOMENTS = "count(*) AS n, sum(v) AS s_v, sum(d) AS s_d, sum(v * v) AS g_v_v, sum(v * d) AS g_v_d, sum(d * d) AS g_d_d"
_EV = "(SELECT *, round(value) AS v, CAST(day(ts) AS DOUBLE) AS d, CAST(floor(epoch(ts)) AS BIGINT) AS e FROM events)"


def _events(spark, sf):
    return stream.read_stream(spark, f"{sf}/events.parquet", files_per_trigger=None)


@query(f"SELECT e // 86400 * 86400 AS w_start, {_MOMENTS} FROM {_EV} GROUP BY 1")
def stream_tumbling_gram(spark, sf):
    return stream.run_once(stream.windowed_gram(_events(spark, sf), F.window("ts", "1 day"), _by(), "1 hour"))


@query(f"SELECT e // 43200 * 43200 - o AS w_start, {_MOMENTS} FROM {_EV}, (VALUES (0), (43200)) t(o) GROUP BY 1")
def stream_sliding(spark, sf):
    return stream.run_once(stream.windowed_gram(_events(spark, sf), F.window("ts", "1 day", "12 hours"), _by(), "1 hour"))


@query("WITH e AS (SELECT user_id, ts, value, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 6 HOUR AS cut FROM events), s AS (SELECT *, sum(CASE WHEN cut THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS w_start, count(*) AS n, sum(round(value)) AS total FROM s GROUP BY user_id, k")
def stream_session(spark, sf):
    ev = _events(spark, sf).withWatermark("ts", "1 hour")
    return stream.run_once(ev.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum(F.round("value")).alias("total")).select("user_id", F.unix_seconds("w.start").alias("w_start"), "n", "total"))


@query(f"SELECT CAST(i AS BIGINT) AS i, CAST(j AS INT) AS j, CASE WHEN i + j = 0 THEN g_v_v WHEN i + j = 1 THEN g_v_d ELSE g_d_d END AS v FROM (SELECT {_MOMENTS} FROM {_EV}), range(2) t(i), range(2) u(j)")
def stream_incremental_gram(spark, sf):
    return stream.IncrementalGram(spark, list(_by().values())).run(_events(spark, sf))


@query("SELECT c_mktsegment, count(*) AS n, sum(round(value)) AS total FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def stream_static_join(spark, sf):
    c = fx.table(spark, sf, "customer")
    joined = _events(spark, sf).join(c, F.col("user_id") == F.col("c_custkey"))
    return stream.run_once(joined.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum(F.round("value")).alias("total")))


@query("SELECT a.event_id AS purchase, b.event_id AS view FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts WHERE a.event_type = 'purchase' AND b.event_type = 'view'")
def stream_interval_join(spark, sf):
    ev = _events(spark, sf).withWatermark("ts", "2 hours")
    a = ev.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    b = ev.where("event_type = 'view'").select(F.col("event_id").alias("view"), F.col("user_id").alias("w"), F.col("ts").alias("bt"))
    return stream.run_once(a.join(b, F.expr("u = w AND bt BETWEEN at - INTERVAL 1 HOUR AND at")).select("purchase", "view"), "append")


@query("SELECT count(DISTINCT event_type || user_id) AS n FROM events")
def stream_dedupe(spark, sf):
    ev = _events(spark, sf).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_type", "user_id"])
    return stream.run_once(ev.select("event_type", "user_id"), "append").agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY user_id")
def stream_running_moments(spark, sf):
    got = stream.run_once(stream.running_moments(_events(spark, sf), "user_id", "value"), "update")
    return got.groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max_by("total", "n"), 4).alias("total"))
