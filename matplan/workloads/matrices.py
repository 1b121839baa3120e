"""Queries of the matrix methods, their variants and baselines."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algorithms.ridge import predict, ridge, ridge_by, ridge_cg, score, split
from ..local import DiagonalMatrix, IdentityMatrix, add_to_diagonal, solve_local
from ..matrix import Matrix, Plan
from ..operators import algebra
from ..operators import products as ops
from ..plans.rewrite import DEFAULT, stages
from ..sources import io
from . import fixtures as fx

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


GRAM20 = fx.product_sql(fx.WIDE20, fx.WIDE20, "lineitem")
XTY = fx.product_sql(fx.WIDE20, [fx.TARGET], "lineitem")
RIDGE20 = fx.solve_sql(fx.normal_sql(fx.WIDE20, [fx.TARGET], "lineitem", 2.0), 20)
RIDGE4 = fx.solve_sql(fx.normal_sql(fx.LINE4, ["l_extendedprice"], "lineitem", 2.0), 4)
GRAM4 = fx.product_sql(fx.LINE4, fx.LINE4, "lineitem")
GRAM_EMB = "WITH e AS (SELECT vec_id, generate_subscripts(embedding, 1) - 1 AS j, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings) SELECT CAST(a.j AS BIGINT) AS i, CAST(b.j AS INT) AS j, round(sum(a.v * b.v), 6) + 0.0 AS v FROM e a JOIN e b USING (vec_id) GROUP BY a.j, b.j"


def rounded(df: DataFrame, digits: int = 6, col: str = "v") -> DataFrame:
    return df.withColumn(col, F.round(col, digits) + 0.0)


def betas(spark: SparkSession, beta: np.ndarray, digits: int = 4) -> DataFrame:
    b = np.asarray(beta).ravel()
    return spark.createDataFrame(pa.table({"i": np.arange(len(b)), "beta": b})).withColumn("beta", F.round("beta", digits))


def xy(spark, sf, key=False):
    return split(fx.wide20(spark, sf, key))


# -- self-cross -------------------------------------------------------------------------------------------------------
@query(GRAM20)
def w01_gram_optimized(spark, sf):
    x, _ = xy(spark, sf)
    return (x.T @ x).cells()


@query(GRAM20)
def w02_gram_general(spark, sf):
    """No rewrites: the left operand is flipped and sent to its new rows, then a general product. Both are in blocks of rows."""
    x, _ = xy(spark, sf, key=True)
    return (x.T @ x).cells(Plan(rules=(), flip="materialized"))


@query(GRAM20)
def gram_half_optimized(spark, sf):
    """Only the first rewrite: a cross product of X with itself by a forced join on the key."""
    x, _ = xy(spark, sf, key=True)
    return (x.T @ x).cells(Plan(rules=("R1",), cross="repartition"))


def _gram(name, sql, make, plan):
    def run(spark, sf):
        x = make(spark, sf)
        return (x.T @ x).cells(plan)

    run.__name__ = name
    query(sql)(run)


_x20 = lambda s, sf: xy(s, sf)[0]
def LINE4_X(spark, sf):
    return fx.line4(spark, sf).cols(0, 3).append_const(1.0)


_x4 = LINE4_X
for _n, _p in {"gram_row_outer": Plan(self_cross="row_outer"), "gram_striped_2": Plan(self_cross="striped", stripes=2), "gram_striped_n": Plan(self_cross="striped", stripes=20), "gram_striped_replicated": Plan(self_cross="replicated", stripes=3), "gram_symmetric": Plan(self_cross="symmetric"), "gram_block_driver": Plan(self_cross="block_gram", combine="driver"), "gram_block_tree": Plan(self_cross="block_gram", combine="tree"), "gram_bordered": Plan(rules=(*DEFAULT, "R13"))}.items():
    _gram(_n, GRAM20, _x20, _p)
_gram("gram_codegen", GRAM4, _x4, Plan(self_cross="codegen"))
_gram("gram_cells", GRAM4, _x4, Plan(self_cross="row_outer"))


@query(GRAM20)
def gram_redistributed(spark, sf):
    """The local result handed back to the cluster and used there as a matrix."""
    x, _ = xy(spark, sf)
    return Matrix.from_local(spark, (x.T @ x).collect()).cells()


@query(GRAM20)
def gram_rdd_baseline(spark, sf):
    """Hand-written second-order code: map rows to outer products, add by a tree."""
    x, _ = xy(spark, sf)
    rows = x.frame(keyed=False).rdd.mapPartitions(lambda it: iter([sum((np.outer(r, r) for r in it), np.zeros((20, 20)))]))
    return ops.local_cells(spark, rows.treeReduce(lambda a, b: a + b))


@query(GRAM20)
def gram_mllib_baseline(spark, sf):
    from pyspark.mllib.linalg.distributed import RowMatrix

    x, _ = xy(spark, sf)
    rows = RowMatrix(x.frame(keyed=False).rdd.map(lambda r: [float(v) for v in r]))
    return ops.local_cells(spark, rows.computeGramianMatrix().toArray())


@query("SELECT CAST(i AS BIGINT) AS i, CAST(j AS INT) AS j, CAST(v AS DOUBLE) AS v FROM (" + fx.product_sql(fx.LINE4, fx.LINE4, "lineitem") + ")")
def gram_exact_decimal(spark, sf):
    """Exact sums in decimal(38,0), for inputs on an integer grid of any size."""
    df = fx.table(spark, sf, "lineitem").select(*[F.expr(c).cast("decimal(18,0)").alias(f"c{i}") for i, c in enumerate(fx.LINE4)])
    one = df.agg(*[F.sum((F.col(f"c{i}") * F.col(f"c{j}")).cast("decimal(38,0)")).alias(f"g{i}_{j}") for i in range(4) for j in range(i, 4)])
    return one.select(F.inline(F.array(*[F.struct(F.lit(i).cast("long").alias("i"), F.lit(j).alias("j"), F.col(f"g{min(i, j)}_{max(i, j)}").cast("double").alias("v")) for i in range(4) for j in range(4)])))


@query(GRAM_EMB)
def w08_gram_embeddings(spark, sf):
    e = fx.emb(spark, sf)
    return rounded((e.T @ e).cells())


@query("WITH c AS (SELECT l_orderkey AS i, l_partkey AS j, CAST(count(*) AS DOUBLE) AS v FROM lineitem GROUP BY ALL) SELECT a.j AS i, b.j AS j, sum(a.v * b.v) AS v FROM c a JOIN c b USING (i) GROUP BY a.j, b.j")
def w10_gram_sparse(spark, sf):
    cells = fx.table(spark, sf, "lineitem").groupBy(F.col("l_orderkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.count("*").cast("double").alias("v"))
    x = Matrix.from_cells(cells)
    return (x.T @ x).cells()


def generated(spark: SparkSession, rows: int, cols: int = 20) -> Matrix:
    """A tall matrix by integer arithmetic on the row number, the same in any engine and partitioning."""
    return Matrix.from_df(spark.range(rows), "id", [F.expr(e) for e in gen_exprs(cols, "id")])


def gen_exprs(cols: int, i: str) -> list[str]:
    return [f"(({i} * {37 + 2 * c} + {c * c}) % {101 + c} - {50 + c // 2})" for c in range(cols)]


@query(fx.product_sql(gen_exprs(20, "i"), gen_exprs(20, "i"), "range(20000) t(i)"))
def w07_generated_gram(spark, sf):
    x = generated(spark, 20_000)
    return (x.T @ x).cells()


@query(fx.product_sql(fx.LINE4, fx.LINE4, "lineitem", 4, "(1.0 - l_discount)"))
def gram_weighted(spark, sf):
    data = fx.matrix(spark, sf, "lineitem", [*fx.LINE4, "1.0 - l_discount"])
    return rounded(algebra.weighted_gram(data.cols(0, 4), data.col(4)), 4)


@query("SELECT g AS l_returnflag, unnest(l, recursive := true) FROM (SELECT l_returnflag AS g, [" + ", ".join(f"{{'i': CAST({i} AS BIGINT), 'j': CAST({j} AS INT), 'v': sum({fx.dbl(fx.LINE4[i])} * {fx.dbl(fx.LINE4[j])}) + 0.0}}" for i in range(4) for j in range(4)) + "] AS l FROM lineitem GROUP BY l_returnflag)")
def gram_by_returnflag(spark, sf):
    return algebra.gram_by(fx.table(spark, sf, "lineitem"), "l_returnflag", [F.expr(c).cast("double") for c in fx.LINE4])


# -- cross product ----------------------------------------------------------------------------------------------------
@query(XTY)
def w03_xty_colocated(spark, sf):
    x, y = xy(spark, sf)
    return (x.T @ y).cells()


@query(XTY)
def w04_xty_repartition(spark, sf):
    x, y = xy(spark, sf, key=True)
    return (x.T @ y).cells(Plan(cross="repartition"))


@query(XTY)
def xty_broadcast(spark, sf):
    x, y = xy(spark, sf, key=True)
    return (x.T @ y).cells(Plan(cross="broadcast"))


@query(XTY)
def xty_col_ranges(spark, sf):
    x, y = xy(spark, sf)
    return (x.T @ y).cells(Plan(col_ranges=3))


ORD_XTY = "SELECT CAST(0 AS BIGINT) AS i, CAST(0 AS INT) AS j, sum(a) AS v FROM (SELECT {0} * {2} AS a FROM orders) UNION ALL SELECT 1, 0, sum({1} * {2}) FROM orders".format(*map(fx.dbl, fx.ORD3))


@query(ORD_XTY)
def xty_bucketed(spark, sf):
    """Two bucketed tables of one spec, joined without an exchange of either."""
    m = fx.ord3(spark, sf)
    tag = uuid.uuid4().hex[:8]
    io.write_bucketed(m.cols(0, 2), f"matplan_bx_{tag}", 8)
    io.write_bucketed(m.col(2), f"matplan_by_{tag}", 8)
    x, y = (io.read_bucketed(spark, f"matplan_b{s}_{tag}", "key", ops.names(k)) for s, k in (("x", 2), ("y", 1)))
    return (x.T @ y).cells()


@query(fx.product_sql(fx.ORD3[:2], [fx.ORD3[2]], "orders WHERE o_orderkey % 3 = 0"))
def xty_missing_keys(spark, sf):
    """Keys that only one side has add nothing: an absent row is a row of zeros."""
    df = fx.table(spark, sf, "orders")
    x = Matrix.from_df(df, "o_orderkey", [F.expr(c) for c in fx.ORD3[:2]])
    y = Matrix.from_df(df.where("o_orderkey % 3 = 0"), "o_orderkey", [F.expr(fx.ORD3[2])])
    return (x.T @ y).cells(Plan(cross="repartition"))


def _affine(k, a):
    return a * 2.0 + 1.0


def _shifted(cols: list[str]) -> list[str]:
    return [f"({fx.dbl(c)} * 2.0 + 1.0)" for c in cols]


@query(fx.product_sql(_shifted(fx.ORD3[:2]), [fx.ORD3[2]], "orders"))
def xty_block_map(spark, sf):
    """User code on one operand: both still meet in the blocks of one scan."""
    m = fx.ord3(spark, sf)
    return (m.cols(0, 2).map_block(_affine).T @ m.col(2)).cells()


@query(fx.product_sql([f"({c} - 3)" for c in _shifted(fx.ORD3[:2])], [fx.ORD3[2]], "orders"))
def xty_after_barrier(spark, sf):
    """The left operand kept by a barrier, the right one read from the same kept rows."""
    m = fx.ord3(spark, sf)
    x = (m.cols(0, 2).map_block(_affine) - 3.0).barrier()
    out = (x.T @ m.col(2)).cells()
    x.release()
    return out


@query(fx.product_sql(_shifted(fx.WIDE20[:6]), _shifted([fx.TARGET]), "lineitem"))
def xty_keyless(spark, sf):
    """User code on both operands of rows that have no key at all."""
    m = fx.wide20(spark, sf)
    return (m.cols(0, 6).map_block(_affine).T @ m.col(19).map_block(_affine)).cells()


@query(fx.product_sql(_shifted(fx.LINE4[:2]), [fx.LINE4[2]], "lineitem"))
def xty_repeated_keys(spark, sf):
    """A key that many rows share: rows of one frame are paired by place, not by key."""
    m = fx.matrix(spark, sf, "lineitem", fx.LINE4[:3], "l_orderkey")
    return (m.cols(0, 2).map_block(_affine).T @ m.col(2)).cells()


@query(XTY)
def xty_two_handles(spark, sf):
    """Two readings of one table: recognised as the same rows."""
    return (xy(spark, sf)[0].T @ xy(spark, sf)[1]).cells()


@query(ORD_XTY)
def join_colocated(spark, sf):
    m = fx.ord3(spark, sf)
    return (m.cols(0, 2).T @ m.col(2)).cells(Plan(cross="colocated"))


# -- ridge ------------------------------------------------------------------------------------------------------------
@query(RIDGE20)
def w06_ridge(spark, sf):
    return betas(spark, ridge(fx.wide20(spark, sf), 2.0).beta)


@query(RIDGE20)
def ridge_one_pass(spark, sf):
    return betas(spark, ridge(fx.wide20(spark, sf), 2.0, plan="one_pass").beta)


@query(RIDGE20)
def ridge_two_pipelines(spark, sf):
    return betas(spark, ridge(fx.wide20(spark, sf), 2.0, plan="two_pipelines").beta)


@query(RIDGE20)
def w05_ridge_cached(spark, sf):
    return betas(spark, ridge(fx.wide20(spark, sf), 2.0, plan="two_pipelines", cache="memory").beta)


@query(RIDGE4)
def ridge_line4(spark, sf):
    return betas(spark, ridge(fx.line4(spark, sf), 2.0).beta)


@query("SELECT unnest([CAST(0 AS BIGINT), 1]) AS i, unnest([round(regr_slope(l_extendedprice, l_quantity), 4), round(regr_intercept(l_extendedprice, l_quantity), 4)]) AS beta FROM lineitem")
def ridge_ols_simple(spark, sf):
    return betas(spark, ridge(fx.matrix(spark, sf, "lineitem", [fx.Q, "l_extendedprice"]), 0.0).beta)


@query(fx.solve_sql(fx.normal_sql(fx.LINE4, ["l_extendedprice"], "lineitem", 50.0, skip_last=True), 4))
def ridge_no_bias_penalty(spark, sf):
    return betas(spark, ridge(fx.line4(spark, sf), 50.0, penalize_bias=False).beta)


@query(fx.solve_sql(fx.normal_sql(fx.LINE4, ["l_extendedprice"], "lineitem", 50.0, skip_last=True), 4))
def ridge_mllib_baseline(spark, sf):
    """The library's normal equations: no penalty on the intercept, squares divided by the rows, the penalty by the target's
    deviation."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    rows = VectorAssembler(inputCols=ops.names(3), outputCol="x").transform(fx.line4(spark, sf).frame(keyed=False))
    count, spread = rows.agg(F.count("*"), F.stddev_pop("c3")).first()
    fit = LinearRegression(featuresCol="x", labelCol="c3", solver="normal", regParam=50.0 / count * spread, standardization=False).fit(rows)
    return betas(spark, np.array([*fit.coefficients, fit.intercept])[:, None])


@query(fx.solve_sql(fx.normal_sql(["l_linenumber", fx.D, "1.0"], [fx.Q, "l_extendedprice"], "lineitem", 1.0), 3, 2, out="SELECT CAST(i - 1 AS BIGINT) AS i, CAST(j AS INT) AS j, round(a[i][4 + j], 4) AS v FROM done, range(1, 4) t(i), range(2) u(j)"))
def ridge_multi_target(spark, sf):
    m = ridge(fx.matrix(spark, sf, "lineitem", ["l_linenumber", fx.D, fx.Q, "l_extendedprice"]), 1.0, targets=2)
    return rounded(ops.local_cells(spark, m.beta), 4)


_PRED = f"a[1][5] * {fx.Q} + a[2][5] * {fx.D} + a[3][5] * {fx.T} + a[4][5]"


@query(fx.solve_sql(fx.normal_sql(fx.LINE4, ["l_extendedprice"], "lineitem", 2.0), 4, out=f"SELECT l_orderkey AS key, round({_PRED}, 2) AS y_hat FROM lineitem, done"))
def ridge_predict(spark, sf):
    model = ridge(fx.line4(spark, sf), 2.0)
    got = predict(model, fx.matrix(spark, sf, "lineitem", [fx.Q, fx.D, fx.T], "l_orderkey")).frame()
    return got.select("key", F.round("c0", 2).alias("y_hat"))


@query(fx.solve_sql(fx.normal_sql(fx.LINE4, ["l_extendedprice"], "lineitem", 2.0), 4, out=f"SELECT round(sqrt(avg(e * e)), 2) AS rmse, round(1 - sum(e * e) / (count(*) * var_pop(y)), 6) AS r2 FROM (SELECT l_extendedprice AS y, l_extendedprice - ({_PRED}) AS e FROM lineitem, done)"))
def ridge_score(spark, sf):
    data = fx.line4(spark, sf)
    s = score(ridge(data, 2.0), data)
    return spark.createDataFrame([(round(s["rmse"], 2), round(s["r2"], 6))], "rmse double, r2 double")


@query()
def ridge_by_returnflag(spark, sf):
    df = fx.table(spark, sf, "lineitem").select("l_returnflag", F.expr(fx.Q).alias("q"), F.expr(fx.D).alias("d"), F.col("l_extendedprice").alias("p"))
    return ridge_by(df, "l_returnflag", ["q", "d", "p"], 2.0).withColumn("beta", F.round("beta", 4)).withColumn("i", F.col("i").cast("long"))


ORACLES["ridge_by_returnflag"] = f"""WITH RECURSIVE start AS ({fx.normal_sql([fx.Q, fx.D, "1.0"], ["l_extendedprice"], "lineitem", 2.0, group="l_returnflag")}),
gj(g, k, a) AS (SELECT g, 0, a FROM start UNION ALL SELECT g, k + 1, list_transform(a, lambda r, i: CASE WHEN i = k + 1 THEN list_transform(r, lambda x: x / a[k + 1][k + 1]) ELSE list_transform(r, lambda x, j: x - r[k + 1] * a[k + 1][j] / a[k + 1][k + 1]) END) FROM gj WHERE k < 3)
SELECT g AS l_returnflag, CAST(i - 1 AS BIGINT) AS i, round(a[i][4], 4) AS beta FROM gj, range(1, 4) t(i) WHERE k = 3"""


@query(RIDGE4.replace("round(a[i][5], 4)", "round(a[i][5], 2)"))
def ridge_cg_line4(spark, sf):
    x, y = split(fx.line4(spark, sf))
    return betas(spark, ridge_cg(x, y, 2.0), 2)


QUERIES["ridge_cg"] = QUERIES.pop("ridge_cg_line4")
ORACLES["ridge_cg"] = ORACLES.pop("ridge_cg_line4")


@query(fx.product_sql(fx.LINE4, fx.LINE4, "lineitem").replace("SELECT unnest(l, recursive := true)", "SELECT i, j, v + CASE WHEN i = j THEN 2.0 ELSE 0.0 END AS v FROM (SELECT unnest(l, recursive := true)") + ")")
def local_add_diag(spark, sf):
    x = _x4(spark, sf)
    return ops.local_cells(spark, add_to_diagonal((x.T @ x).collect(), 2.0))


@query(RIDGE4)
def local_solve(spark, sf):
    x, y = split(fx.line4(spark, sf))
    return betas(spark, solve_local(add_to_diagonal((x.T @ x).collect(), 2.0), (x.T @ y).collect(), "lu").x)


# -- building blocks --------------------------------------------------------------------------------------------------
def cells_sql(cols: list[str], key: str, frm: str, where: str = "", digits: int | None = None) -> str:
    r = (lambda c: f"round({c}, {digits})") if digits is not None else (lambda c: c)
    return " UNION ALL ".join(f"SELECT CAST({key} AS BIGINT) AS i, CAST({j} AS INT) AS j, {r(fx.dbl(c))} + 0.0 AS v FROM {frm} {where}" for j, c in enumerate(cols))


P = fx.PART3


def _on_part(name, sql_cols, f, digits=None, where=""):
    def run(spark, sf):
        out = f(fx.part3(spark, sf)).cells()
        return rounded(out, digits) if digits is not None else out

    run.__name__ = name
    query(cells_sql(sql_cols, "p_partkey", "part", where, digits))(run)


_on_part("mat_slice_cols", P[1:], lambda m: m.cols(1, 3))
_on_part("mat_append_const", [*P, "7.0"], lambda m: m.append_const(7.0))
_on_part("times_local", [f"{P[0]} + 2 * {P[2]}", f"{P[1]} - {P[0]}"], lambda m: m @ np.array([[1.0, -1.0], [0.0, 1.0], [2.0, 0.0]]))
_on_part("times_local_wide", [f"{P[c % 3]} * {c}" for c in range(6)], lambda m: m @ np.array([[float(c) if c % 3 == r else 0.0 for c in range(6)] for r in range(3)]))
_on_part("diag_right_scale", [f"{P[0]} * 2", f"{P[1]} * 0.5", f"{P[2]} * -1"], lambda m: m @ DiagonalMatrix(np.array([2.0, 0.5, -1.0])))
_on_part("identity_noop", P, lambda m: m @ IdentityMatrix(3))
_on_part("diag_left_scale", [f"{P[0]} * {P[2]}", f"{P[1]} * {P[2]}"], lambda m: m.cols(0, 2).row_scale(m.col(2)))
_on_part("block_map_affine", [f"{c} * 3 + 1" for c in P], lambda m: m.map_block(lambda k, a: a * 3 + 1))
_on_part("block_map_relu", [f"greatest({c} - 10, 0)" for c in P], lambda m: (m - 10.0).map_block(lambda k, a: np.maximum(a, 0)))
_on_part("scalar_ops", [f"(1000 - ({c} * 2 + 1)) / 4" for c in P], lambda m: (1000.0 - (m * 2.0 + 1.0)) / 4.0)
_on_part("apply_log1p", [f"ln(1 + {c})" for c in P], lambda m: m.apply("log1p"), 9)
_on_part("append_cols", [*P, *[f"{c} * 2" for c in P]], lambda m: m.append_cols(m * 2.0))
_on_part("ew_add", [f"{c} + {c} * {c}" for c in P], lambda m: m + m**2.0)
_on_part("ew_mul", [f"{c} * ({c} + 1)" for c in P], lambda m: m * (m + 1.0))
_on_part("row_range", P, lambda m: m.rows(10, 60), where="WHERE p_partkey >= 10 AND p_partkey < 60")
_on_part("pick_cols", [P[2], P[0], P[2]], lambda m: m.pick_cols([2, 0, 2]))
_on_part("barrier_collect", P, lambda m: m.barrier("none"))
_on_part("barrier_each_hint", [f"{c} * 5" for c in P], lambda m: m.barrier("memory").barrier("disk").barrier("memory_disk").barrier("reliable") * 5.0)


@query(f"SELECT CAST(j AS BIGINT) AS i, CAST(i AS BIGINT) AS j, v FROM ({cells_sql(P, 'p_partkey', 'part')})")
def mat_transpose(spark, sf):
    return fx.part3(spark, sf).T.cells()


_PRODUCT = f"WITH a AS ({cells_sql(P, 'p_partkey', 'part')}), b(k, j, w) AS (VALUES (0, 0, 1.0), (0, 1, 2.0), (1, 0, -1.0), (2, 1, 3.0)) SELECT a.i, CAST(b.j AS INT) AS j, CAST(sum(a.v * b.w) AS DOUBLE) + 0.0 AS v FROM a JOIN b ON a.j = b.k GROUP BY a.i, b.j"


def _product(how):
    def run(spark, sf):
        b = Matrix.from_local(spark, np.array([[1.0, 2.0], [-1.0, 0.0], [0.0, 3.0]]))
        return (fx.part3(spark, sf) @ b).cells(Plan(product=how)).select(F.col("i").cast("long").alias("i"), F.col("j").cast("int").alias("j"), F.col("v") + 0.0).toDF("i", "j", "v")

    return run


QUERIES.update(product_cell_join=_product("cell_join"), product_tile_join=_product("tile_join"))
ORACLES.update(product_cell_join=_PRODUCT, product_tile_join=f"SELECT * FROM ({_PRODUCT}) WHERE v <> 0")


@query(_PRODUCT)
def mat_product(spark, sf):
    """The general product as the chooser has it."""
    b = Matrix.from_local(spark, np.array([[1.0, 2.0], [-1.0, 0.0], [0.0, 3.0]]))
    return (fx.part3(spark, sf) @ b).cells().select(F.col("i").cast("long").alias("i"), F.col("j").cast("int").alias("j"), F.col("v") + 0.0).toDF("i", "j", "v")


@query(f"SELECT CAST(j AS BIGINT) AS i, CAST(0 AS INT) AS j, sum(v) AS v FROM ({cells_sql(P, 'p_partkey', 'part')}) GROUP BY j")
def local_times(spark, sf):
    """A row of ones times a matrix, as the cross product with a constant column."""
    m = fx.part3(spark, sf)
    ones = m.append_const(1.0).col(3)
    return (m.T @ ones).cells()


@query("SELECT CAST(j AS INT) AS j, v FROM (SELECT unnest([0, 1, 2]) AS j, unnest([sum({0}), sum({1}), sum({2})]) AS v FROM part)".format(*map(fx.dbl, P)))
def block_fold_colsum(spark, sf):
    got = fx.part3(spark, sf).fold_blocks(lambda a: a.sum(axis=0), np.add, (3,))
    return ops.local_cells(spark, got).select("j", "v")


@query("SELECT CAST(j AS INT) AS j, v FROM (SELECT unnest([0, 1, 2]) AS j, unnest([max({0}), max({1}), max({2})]) AS v FROM part)".format(*map(fx.dbl, P)))
def block_fold_max(spark, sf):
    got = fx.part3(spark, sf).fold_blocks(lambda a: a.max(axis=0), np.maximum, (3,), combine="driver")
    return ops.local_cells(spark, got).select("j", "v")


@query(f"{cells_sql(P, 'p_partkey', 'part')} UNION ALL {cells_sql(P, 'p_partkey + 1000000', 'part')}")
def stack_rows(spark, sf):
    df = fx.table(spark, sf, "part")
    shifted = Matrix.from_df(df.withColumn("k", F.col("p_partkey") + 1_000_000), "k", [F.expr(c) for c in P])
    return fx.part3(spark, sf).stack(shifted).cells()


@query(cells_sql(P, "p_partkey", "part", "WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity = 50)"))
def pick_rows(spark, sf):
    keys = fx.table(spark, sf, "lineitem").where("l_quantity = 50").select(F.col("l_partkey").alias("key"))
    df = fx.part3(spark, sf).frame().join(keys, "key", "left_semi")
    return Matrix.from_df(df, "key", ops.names(3)).cells()


@query(f"WITH a AS (SELECT l_orderkey AS i, l_partkey AS j, count(*) AS v FROM lineitem WHERE l_returnflag = 'R' GROUP BY ALL), b AS (SELECT l_orderkey AS i, l_partkey AS j, count(*) AS v FROM lineitem WHERE l_linestatus = 'O' GROUP BY ALL) SELECT coalesce(a.i, b.i) AS i, coalesce(a.j, b.j) AS j, CAST(coalesce(a.v, 0) + coalesce(b.v, 0) AS DOUBLE) AS v FROM a FULL JOIN b ON a.i = b.i AND a.j = b.j")
def ew_sparse_add(spark, sf):
    li = fx.table(spark, sf, "lineitem")
    cells = lambda w: li.where(w).groupBy(F.col("l_orderkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.count("*").alias("v"))
    return (Matrix.from_cells(cells("l_returnflag = 'R'")) + Matrix.from_cells(cells("l_linestatus = 'O'"))).cells()


@query("SELECT p_partkey AS key, {0} + {1} + {2} AS s FROM part".format(*map(fx.dbl, P)))
def row_sums(spark, sf):
    return algebra.row_sums(fx.part3(spark, sf))


@query("SELECT p_partkey AS key, round(sqrt({0}*{0} + {1}*{1} + {2}*{2}), 6) AS s FROM part".format(*map(fx.dbl, P)))
def row_norms(spark, sf):
    return rounded(algebra.row_norms(fx.part3(spark, sf)), 6, "s")


@query(" UNION ALL ".join(f"SELECT CAST({j} AS INT) AS j, sum(x) AS total, round(avg(x), 6) AS mean, round(var_samp(x), 2) AS variance, min(x) AS low, max(x) AS high, CAST(count(*) FILTER (x <> 0) AS BIGINT) AS nnz FROM (SELECT {fx.dbl(c)} AS x FROM part)" for j, c in enumerate(P)))
def col_stats(spark, sf):
    return rounded(rounded(algebra.col_stats(fx.part3(spark, sf)), 6, "mean"), 2, "variance")


_NTS = "SELECT round(sqrt(sum({0}*{0} + {1}*{1} + {2}*{2})), 4) AS norm, sum(CASE p_partkey WHEN 0 THEN {0} WHEN 1 THEN {1} WHEN 2 THEN {2} ELSE 0 END) AS trace, sum({0} + {1} + {2}) AS total FROM part".format(*map(fx.dbl, P))


@query(f"SELECT norm FROM ({_NTS})")
def fro_norm(spark, sf):
    return rounded(algebra.norm_trace_sum(fx.part3(spark, sf)), 4, "norm").select("norm")


@query(f"SELECT trace, total FROM ({_NTS})")
def trace(spark, sf):
    return algebra.norm_trace_sum(fx.part3(spark, sf)).select("trace", "total")


_COV = " UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS i, CAST({j} AS INT) AS j, round({{f}}({fx.dbl(P[i])}, {fx.dbl(P[j])}), {{d}}) + 0.0 AS v FROM part" for i in range(3) for j in range(3))


@query(_COV.format(f="covar_samp", d=3))
def cov_matrix(spark, sf):
    from ..algorithms.factor import cov

    return rounded(ops.local_cells(spark, cov(fx.part3(spark, sf))), 3)


@query(_COV.format(f="corr", d=6))
def corr_matrix(spark, sf):
    from ..algorithms.factor import corr

    return rounded(ops.local_cells(spark, corr(fx.part3(spark, sf))))


@query("SELECT unnest([0, 1]) AS i, c_mktsegment AS key, unnest([sum(round(c_acctbal * 100)), CAST(count(*) AS DOUBLE)]) AS v FROM customer GROUP BY c_mktsegment")
def t_sum_segment(spark, sf):
    m = Matrix.from_df(fx.table(spark, sf, "customer"), "c_mktsegment", [F.expr("round(c_acctbal * 100)"), F.lit(1.0)])
    return algebra.sum_by_key(m)


@query(cells_sql(P, "p_partkey", "part"))
def cells_round_trip(spark, sf):
    return io.from_cells(fx.part3(spark, sf).cells(), 3).cells()


@query("WITH q AS (SELECT vec_id, embedding AS e FROM embeddings WHERE vec_id % 100 = 0), s AS (SELECT q.vec_id AS ka, b.vec_id AS kb, round(list_dot_product(CAST(q.e AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) / sqrt(list_dot_product(CAST(q.e AS DOUBLE[]), CAST(q.e AS DOUBLE[])) * list_dot_product(CAST(b.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[]))), 6) AS s FROM q, embeddings b WHERE q.vec_id <> b.vec_id) SELECT ka, kb, s, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY ka ORDER BY s DESC, kb) AS INT) AS rank FROM s) WHERE rank <= 5")
def cosine_topk_embeddings(spark, sf):
    from pyspark.sql import Window

    e = fx.table(spark, sf, "embeddings").select(F.col("vec_id").alias("key"), F.col("embedding").cast("array<double>").alias("v"))
    s = algebra.similarity(e, e.where("key % 100 = 0")).select(F.col("kb").alias("ka"), F.col("ka").alias("kb"), F.round("s", 6).alias("s")).where("ka <> kb")
    return s.withColumn("rank", F.row_number().over(Window.partitionBy("ka").orderBy(F.col("s").desc(), "kb"))).where("rank <= 5")


@query("WITH c AS (SELECT label, j, avg(x) AS m FROM (SELECT label, generate_subscripts(embedding, 1) AS j, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings) GROUP BY ALL), l AS (SELECT label, list(m ORDER BY j) AS m FROM c GROUP BY label) SELECT vec_id AS ka, CAST(l.label AS BIGINT) AS kb, round(list_sum(list_transform(list_zip(CAST(embedding AS DOUBLE[]), m), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), 5) AS s FROM embeddings e, l")
def sq_dist_centroids(spark, sf):
    e = fx.table(spark, sf, "embeddings")
    v = e.select(F.col("vec_id").alias("key"), F.col("embedding").cast("array<double>").alias("v"))
    c = e.select(F.col("label").cast("long").alias("key"), F.posexplode(F.col("embedding").cast("array<double>")).alias("j", "x")).groupBy("key", "j").agg(F.avg("x").alias("m"))
    c = c.groupBy("key").agg(F.transform(F.array_sort(F.collect_list(F.struct("j", "m"))), lambda s: s["m"]).alias("v"))
    return rounded(algebra.similarity(v, c, "squared"), 5, "s")


@query("WITH t AS (SELECT item_id AS i, w, count(*) AS n FROM (SELECT item_id, unnest(string_split_regex(lower(text), '[ \\n]+')) AS w FROM benchmark) WHERE regexp_full_match(w, '[a-z]+') GROUP BY ALL) SELECT a.i AS i, b.i AS j, CAST(sum(a.n * b.n) AS DOUBLE) AS v FROM t a JOIN t b USING (w) GROUP BY a.i, b.i")
def cross_rows_bench(spark, sf):
    """Items by items: a term matrix times its own transpose, joined on the term."""
    w = fx.table(spark, sf, "benchmark").select(F.col("item_id").alias("i"), F.explode(F.split(F.lower("text"), "[ \\n]+")).alias("j")).where("j rlike '^[a-z]+$'").groupBy("i", "j").agg(F.count("*").alias("v"))
    m = Matrix.from_cells(w)
    return (m @ m.T).cells()


@query("SELECT * FROM (VALUES ('XtX', 'before', 6), ('XtX', 'R1', 5), ('XtX', 'R1+R2', 3), ('XtY', 'before', 5), ('XtY', 'R1', 4), ('XtY', 'R1+R2', 4)) t(pipeline, stage, operators)")
def plan_rewrite_stages(spark, sf):
    """The ridge program's two expressions before and after each rewrite."""
    x, y = xy(spark, sf)
    rows = [(name, s, k) for name, e in (("XtX", x.T @ x), ("XtY", x.T @ y)) for s, _, k in stages(e.node)]
    return spark.createDataFrame(rows, "pipeline string, stage string, operators int")
