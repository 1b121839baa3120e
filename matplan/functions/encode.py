"""Feature builders: relational columns to numeric ones."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..matrix import Matrix
from ..operators import products as ops


def one_hot(df: DataFrame, col: str, vocab: list[str], drop: str | None = None) -> DataFrame:
    """A 0/1 column `col_value` per vocabulary entry (but `drop`); unknown and null values have all zeros."""
    return df.withColumns({f"{col}_{v}": F.coalesce((F.col(col) == v).cast("double"), F.lit(0.0)) for v in vocab if v != drop})


def index_encode(df: DataFrame, col: str, max_vocab: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """`col_idx` by sorted vocabulary, and the vocabulary (value, idx). Null has null. Values are numbered in a range-sorted
    frame from counts of its partitions, so no task sees the whole vocabulary."""
    from ..sources.io import rekey

    vocab = df.select(F.col(col).alias("value")).where("value IS NOT NULL").distinct()
    vocab = rekey(vocab.repartitionByRange("value").sortWithinPartitions("value")).select("value", F.col("ordinal").alias("idx"))
    side = F.broadcast(vocab) if vocab.count() <= max_vocab else vocab
    return df.join(side, df[col] == side["value"], "left").drop("value").withColumnRenamed("idx", f"{col}_idx"), vocab


def vector_sum(df: DataFrame, group: str, col: str, size: int, compensated: bool = False, bound: int = 4096) -> DataFrame:
    """(group, s): sums of an array column of `size` numbers by group. Every task first sums its own rows (at most `bound`
    groups at a time), so what is shuffled is a vector per task and group. `compensated`: with Neumaier's corrections, which
    travel beside the sums. A null array or one of another size fails."""
    out = T.StructType([df.select(group).schema[0], T.StructField("s", T.ArrayType(T.DoubleType())), T.StructField("e", T.ArrayType(T.DoubleType()))])

    def plus(held, v, c=0.0):
        total, err = held
        new = total + v
        err += c
        if compensated:
            err += np.where(np.abs(total) >= np.abs(v), (total - new) + v, (v - new) + total)
        return new, err

    def add(batches):
        held: dict = {}

        def flush():
            got = pa.RecordBatch.from_pydict({group: list(held), "s": [t.tolist() for t, _ in held.values()], "e": [e.tolist() for _, e in held.values()]}, to_arrow_schema(out))
            held.clear()
            return got

        for b in batches:
            sums = b.column("s")
            errors = b.column("e") if "e" in b.schema.names else None
            if sums.null_count or len(sums.flatten()) != b.num_rows * size:
                raise ValueError(f"an array is null or not of size {size}")
            v = sums.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(-1, size)
            c = errors.flatten().to_numpy(zero_copy_only=False).reshape(-1, size) if errors is not None else None
            for i, g in enumerate(b.column(group).to_pylist()):
                if g not in held and len(held) >= bound:
                    yield flush()
                held[g] = plus(held.get(g, (np.zeros(size), np.zeros(size))), v[i], 0.0 if c is None else c[i])
        if held:
            yield flush()

    from pyspark.sql.pandas.types import to_arrow_schema

    parts = df.select(group, F.col(col).cast("array<double>").alias("s")).mapInArrow(add, out)
    whole = parts.groupBy(group).applyInArrow(lambda t: pa.Table.from_batches(add(iter(t.combine_chunks().to_batches())), to_arrow_schema(out)), out)
    return whole.select(group, F.zip_with("s", "e", lambda s, e: s + e).alias("s"))


def hash_code(c: Column, dims: int, seed: int = 0) -> Column:
    """Bucket of a string from seven hexadecimal digits of MD5: the same in any engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}/"), c)), 1, 7), 16, 10).cast("long") % dims


def hash_encode(df: DataFrame, col: str, dims: int, seed: int = 0) -> DataFrame:
    return df.withColumn(f"{col}_hash", hash_code(F.col(col), dims, seed))


def bin_encode(df: DataFrame, col: str, edges: list[float]) -> DataFrame:
    """Number of edges at or below the value; null stays null."""
    return df.withColumn(f"{col}_bin", sum(((F.col(col) >= e).cast("int") for e in edges), F.lit(0)))


def polynomial(df: DataFrame, cols: list[str], degree: int = 2) -> DataFrame:
    """All products of two columns (degree 2), squares among them."""
    if degree != 2:
        raise ValueError("only degree 2")
    return df.withColumns({f"{a}_{b}": F.col(a) * F.col(b) for i, a in enumerate(cols) for b in cols[i:]})


def impute(df: DataFrame, cols: list[str], how: str = "mean") -> DataFrame:
    fill = {"mean": F.avg, "median": F.median, "zero": lambda c: F.lit(0.0)}[how]
    stats = df.agg(*[fill(c).alias(c) for c in cols]).first()
    return df.withColumns({c: F.coalesce(F.col(c), F.lit(stats[c])) for c in cols})


def standardize(m: Matrix, with_mean: bool = True, with_std: bool = True) -> Matrix:
    """Centred and scaled columns; a constant column is only centred."""
    r = m.frame(keyed=False).agg(*[F.avg(c).alias(f"m_{c}") for c in ops.names(m.ncol)], *[F.stddev_samp(c).alias(f"s_{c}") for c in ops.names(m.ncol)]).first()
    df = m.frame()
    cols = [(F.col(c) - (r[f"m_{c}"] if with_mean else 0.0)) / ((r[f"s_{c}"] or 1.0) if with_std else 1.0) for c in ops.names(m.ncol)]
    return Matrix.from_df(df, "key" if "key" in df.columns else None, cols)


def min_max(m: Matrix) -> Matrix:
    r = m.frame(keyed=False).agg(*[F.min(c).alias(f"a_{c}") for c in ops.names(m.ncol)], *[F.max(c).alias(f"b_{c}") for c in ops.names(m.ncol)]).first()
    df = m.frame()
    cols = [(F.col(c) - r[f"a_{c}"]) / ((r[f"b_{c}"] - r[f"a_{c}"]) or 1.0) for c in ops.names(m.ncol)]
    return Matrix.from_df(df, "key" if "key" in df.columns else None, cols)


def l2_rows(m: Matrix) -> Matrix:
    df, cols = m.frame(), ops.names(m.ncol)
    norm = F.sqrt(sum((F.col(c) * F.col(c) for c in cols), F.lit(0.0)))
    return Matrix.from_df(df, "key" if "key" in df.columns else None, [F.when(norm > 0, F.col(c) / norm).otherwise(0.0) for c in cols])


def lagged(df: DataFrame, ts: str, value: str, lags: int, partition_by: str) -> DataFrame:
    """`lag1..lagL` of a value within each partition, for autoregressions; incomplete rows go."""
    w = Window.partitionBy(partition_by).orderBy(*([ts] if isinstance(ts, str) else ts))
    out = df.withColumns({f"lag{k}": F.lag(value, k).over(w) for k in range(1, lags + 1)})
    return out.where(F.col(f"lag{lags}").isNotNull())


def incidence(df: DataFrame, row: str, col: str, weight: Column | None = None) -> DataFrame:
    """CELL (i, j, v): rows by columns, counted or with summed weights."""
    return df.groupBy(F.col(row).alias("i"), F.col(col).alias("j")).agg((F.sum(weight) if weight is not None else F.count("*")).cast("double").alias("v"))
