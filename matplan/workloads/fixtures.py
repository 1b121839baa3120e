"""Matrices made from the given tables, as expressions that both engines read, and SQL builders for the twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..matrix import Matrix

Q, D, T, L = "l_quantity", "(round(l_discount * 100) + 0.0)", "(round(l_tax * 100) + 0.0)", "l_linenumber"
FLAG = "(CASE WHEN {} = '{}' THEN 1.0 ELSE 0.0 END)"
FEATURES = [Q, D, T, L, FLAG.format("l_returnflag", "R"), FLAG.format("l_returnflag", "A"), FLAG.format("l_linestatus", "O"), "month(l_shipdate)", "day(l_shipdate)", "(year(l_shipdate) - 1995)", "(l_suppkey % 10)", "(l_partkey % 7)", "(l_orderkey % 11)", f"{Q} * {D}", f"{Q} * {T}", f"{D} * {T}", f"{L} * {Q}", f"({Q} - 25) * ({Q} - 25)", "quarter(l_shipdate)"]
TARGET = "round(l_extendedprice)"
KEY = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice)"
WIDE20 = [*FEATURES, "1.0"]
LINE4 = [Q, D, T, "1.0"]
PART3 = ["p_size", "round(p_retailprice * 100)", "(p_partkey % 7)"]
ORD3 = ["round(o_totalprice)", "(CASE o_orderstatus WHEN 'F' THEN 0.0 WHEN 'O' THEN 1.0 ELSE 2.0 END)", "CAST(substr(o_orderpriority, 1, 1) AS DOUBLE)"]


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def matrix(spark: SparkSession, sf: str, name: str, cols: list[str], key: str | None = None) -> Matrix:
    """Columns by SQL expressions. `key`: an expression, kept as a column only where row keys are needed."""
    df = table(spark, sf, name)
    if key is not None:
        df = df.withColumn("__key", F.expr(key))
    return Matrix.from_df(df, "__key" if key is not None else None, [F.expr(c) for c in cols])


def wide20(spark: SparkSession, sf: str, key: bool = False) -> Matrix:
    """19 features and the target; `append_const` gives the bias."""
    return matrix(spark, sf, "lineitem", [*FEATURES, TARGET], KEY if key else None)


def line4(spark: SparkSession, sf: str) -> Matrix:
    return matrix(spark, sf, "lineitem", [Q, D, T, "l_extendedprice"])


def part3(spark: SparkSession, sf: str) -> Matrix:
    return matrix(spark, sf, "part", PART3, "p_partkey")


def ord3(spark: SparkSession, sf: str) -> Matrix:
    return matrix(spark, sf, "orders", ORD3, "o_orderkey")


def emb(spark: SparkSession, sf: str) -> Matrix:
    return Matrix.from_array(table(spark, sf, "embeddings"), "vec_id", "embedding", 64)


# -- twins ------------------------------------------------------------------------------------------------------------
def dbl(e: str) -> str:
    return f"CAST({e} AS DOUBLE)"


def base_sql(cols: list[str], frm: str, where: str = "") -> str:
    return f"SELECT {', '.join(f'{dbl(c)} AS c{i}' for i, c in enumerate(cols))} FROM {frm} {where}"


def product_sql(left: list[str], right: list[str], frm: str, digits: int | None = None, weight: str = "1.0") -> str:
    """Cells of left' diag(weight) right over the rows of `frm`."""
    v = lambda i, j: f"sum({dbl(left[i])} * {dbl(right[j])} * {weight})"
    r = (lambda e: f"round({e}, {digits})") if digits is not None else (lambda e: e)
    cells = ", ".join(f"{{'i': CAST({i} AS BIGINT), 'j': CAST({j} AS INT), 'v': {r(v(i, j))} + 0.0}}" for i in range(len(left)) for j in range(len(right)))
    return f"SELECT unnest(l, recursive := true) FROM (SELECT [{cells}] AS l FROM {frm})"


def solve_sql(matrix_: str, n: int, q: int = 1, ctes: str = "", out: str | None = None, digits: int = 4) -> str:
    """Gauss-Jordan elimination of an n x (n + q) list of rows as a recursive query."""
    rows = f"SELECT CAST(i - 1 AS BIGINT) AS i, round(a[i][{n + 1}], {digits}) AS beta FROM done, range(1, {n + 1}) t(i)" if out is None else out
    return f"""WITH RECURSIVE {ctes}{', ' if ctes else ''}start AS ({matrix_}),
gj(k, a) AS (SELECT 0, a FROM start UNION ALL
  SELECT k + 1, list_transform(a, lambda r, i: CASE WHEN i = k + 1 THEN list_transform(r, lambda x: x / a[k + 1][k + 1])
    ELSE list_transform(r, lambda x, j: x - r[k + 1] * a[k + 1][j] / a[k + 1][k + 1]) END) FROM gj WHERE k < {n}),
done AS (SELECT a FROM gj WHERE k = {n}) {rows}"""


def normal_sql(cols: list[str], ys: list[str], frm: str, lam: float, skip_last: bool = False, group: str | None = None) -> str:
    """The augmented normal equations [X'X + lam I | X'Y] as a list of rows."""
    n = len(cols)
    cell = lambda a, b: f"sum({dbl(a)} * {dbl(b)})"
    rows = ", ".join("[" + ", ".join([cell(cols[i], cols[j]) + (f" + {lam}" if i == j and not (skip_last and i == n - 1) else "") for j in range(n)] + [cell(cols[i], y) for y in ys]) + "]" for i in range(n))
    return f"SELECT {group + ' AS g, ' if group else ''}[{rows}] AS a FROM {frm}" + (f" GROUP BY {group}" if group else "")
