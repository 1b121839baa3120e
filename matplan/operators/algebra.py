"""Matrix algebra around the methods: column and row statistics, distances, weighted and grouped Grams, key transposes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..matrix import Matrix
from . import products as ops


def _all(m: Matrix) -> list[Column]:
    return [F.col(c) for c in ops.names(m.ncol)]


def row_sums(m: Matrix) -> DataFrame:
    return m.frame().select("key", reduce(lambda a, b: a + b, _all(m)).alias("s"))


def row_norms(m: Matrix) -> DataFrame:
    return m.frame().select("key", F.sqrt(reduce(lambda a, b: a + b, [c * c for c in _all(m)])).alias("s"))


def col_stats(m: Matrix) -> DataFrame:
    """(j, total, mean, variance, low, high, nnz), from one aggregate."""
    fs = {"total": F.sum, "mean": F.avg, "variance": F.var_samp, "low": F.min, "high": F.max, "nnz": lambda c: F.sum((c != 0).cast("long"))}
    one = m.frame(keyed=False).agg(*[f(c).alias(f"{k}_{j}") for j, c in enumerate(_all(m)) for k, f in fs.items()])
    return one.select(F.inline(F.array(*[F.struct(F.lit(j).alias("j"), *[F.col(f"{k}_{j}").alias(k) for k in fs]) for j in range(m.ncol)])))


def norm_trace_sum(m: Matrix) -> DataFrame:
    """Frobenius norm, trace (keys are the row ordinals) and sum of all entries."""
    cols = _all(m)
    diag = reduce(lambda a, b: a + b, [F.when(F.col("key") == j, c).otherwise(0.0) for j, c in enumerate(cols)])
    return m.frame().agg(F.sqrt(F.sum(reduce(lambda a, b: a + b, [c * c for c in cols]))).alias("norm"), F.sum(diag).alias("trace"), F.sum(reduce(lambda a, b: a + b, cols)).alias("total"))


def weighted_gram(m: Matrix, weight: Matrix, plan=None):
    """X' D X for a one-column matrix of weights of the same rows: a cross product of scaled and plain rows."""
    return (m.row_scale(weight).T @ m).cells(plan)


def gram_by(df: DataFrame, group: str, cols: list[Column]) -> DataFrame:
    """(group, i, j, v): a Gram matrix per group by partial aggregation."""
    n = len(cols)
    one = df.groupBy(group).agg(*[F.sum(cols[i] * cols[j]).alias(f"g{i}_{j}") for i in range(n) for j in range(i, n)])
    cells = [F.struct(F.lit(i).cast("long").alias("i"), F.lit(j).alias("j"), F.col(f"g{min(i, j)}_{max(i, j)}").alias("v")) for i in range(n) for j in range(n)]
    return one.select(group, F.inline(F.array(*cells)))


def sum_by_key(m: Matrix) -> DataFrame:
    """The transpose that adds rows of the same key, as CELL (i = column, key, v)."""
    one = m.frame().groupBy("key").agg(*[F.sum(c).alias(c) for c in ops.names(m.ncol)])
    return one.select(F.inline(F.array(*[F.struct(F.lit(j).alias("i"), F.col("key"), F.col(c).alias("v")) for j, c in enumerate(ops.names(m.ncol))])))


def dot_arrays(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def similarity(a: DataFrame, b: DataFrame, kind: str = "cosine", max_rows: int = 20_000) -> DataFrame:
    """(ka, kb, s) of every row of `a` (key, v) with every row of the small side `b`; b's size is checked.

    A stated query side against all rows; for two large sides use the tile product."""
    if b.count() > max_rows:
        raise ValueError(f"the right side has more than {max_rows} rows; use a tile product")
    x, y = a.select(F.col("key").alias("ka"), F.col("v").alias("x")), b.select(F.col("key").alias("kb"), F.col("v").alias("y"))
    both = x.join(F.broadcast(y))
    dot = dot_arrays(F.col("x"), F.col("y"))
    if kind == "dot":
        return both.select("ka", "kb", dot.alias("s"))
    nx, ny = dot_arrays(F.col("x"), F.col("x")), dot_arrays(F.col("y"), F.col("y"))
    return both.select("ka", "kb", (dot / F.sqrt(nx * ny) if kind == "cosine" else nx + ny - 2 * dot).alias("s"))
