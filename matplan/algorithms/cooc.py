"""Item co-occurrence for recommendations: binary interactions (user, item), their sparse self- or cross-product, scores."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..matrix import Matrix
from ..sources.io import keep


def binarize(inter: DataFrame, user: str, item: str, max_per_user: int | None = None) -> DataFrame:
    """Distinct (u, it). With `max_per_user`, a user keeps so many items by hash order, which bounds the pairs."""
    out = inter.select(F.col(user).alias("u"), F.col(item).alias("it")).distinct()
    if max_per_user is not None:
        w = Window.partitionBy("u").orderBy(F.xxhash64("it"), "it")
        out = out.withColumn("r", F.row_number().over(w)).where(F.col("r") <= max_per_user).drop("r")
    return out


def _xlogx(c: Column) -> Column:
    return F.when(c > 0, c * F.log(c)).otherwise(0.0)


def llr(k11: Column, a: Column, b: Column, total: Column) -> Column:
    """The G-squared statistic of a 2 x 2 table from a pair's count and the counts of both items among `total` users."""
    k12, k21 = a - k11, b - k11
    k22 = total - a - b + k11
    cells = _xlogx(k11) + _xlogx(k12) + _xlogx(k21) + _xlogx(k22)
    return F.greatest(F.lit(0.0), 2 * (cells - _xlogx(a) - _xlogx(total - a) - _xlogx(b) - _xlogx(total - b) + _xlogx(total)))


def scored(pairs: DataFrame, left: DataFrame, right: DataFrame, users: int, score: str) -> DataFrame:
    """(i, j, n, score) from pair counts and item counts (it, c)."""
    full = pairs.join(left.select(F.col("it").alias("i"), F.col("c").alias("ni")), "i").join(right.select(F.col("it").alias("j"), F.col("c").alias("nj")), "j")
    k, a, b = (F.col(c).cast("double") for c in ("n", "ni", "nj"))
    by = {"count": k, "llr": llr(k, a, b, F.lit(float(users))), "cosine": k / F.sqrt(a * b), "jaccard": k / (a + b - k)}[score]
    return full.select("i", "j", "n", by.alias("score"))


def _incidence(bin_: DataFrame) -> Matrix:
    return Matrix.from_cells(bin_.select(F.col("u").alias("i"), F.col("it").alias("j"), F.lit(1.0).alias("v")))


def _pairs(product: Matrix, min_count: int) -> DataFrame:
    found = product.cells().select("i", "j", F.col("v").cast("long").alias("n"))
    return found.where(F.col("n") >= min_count) if min_count > 1 else found


def cooccurrence(bin_: DataFrame, score: str = "count", min_count: int = 1, self_pairs: bool = False) -> DataFrame:
    """(i, j, n, score) of items that share users: the sparse self-cross of the incidence matrix, half of it made. A user of
    very many items is dealt over tasks, none of the items dropped."""
    bin_ = keep(bin_, "interactions")
    x = _incidence(bin_)
    pairs = _pairs(x.T @ x, min_count)
    counts = bin_.groupBy("it").agg(F.count("*").alias("c"))
    return scored(pairs if self_pairs else pairs.where("i <> j"), counts, counts, bin_.select("u").distinct().count(), score)


def cross_cooccurrence(primary: DataFrame, secondary: DataFrame, score: str = "count", min_count: int = 1) -> DataFrame:
    """Pairs (item of the primary behaviour, item of the secondary) over users of both: a sparse cross product."""
    primary, secondary = keep(primary, "primary"), keep(secondary, "secondary")
    pairs = _pairs(_incidence(primary).T @ _incidence(secondary), min_count)
    users = primary.select("u").union(secondary.select("u")).distinct().count()
    count = lambda d: d.groupBy("it").agg(F.count("*").alias("c"))
    return scored(pairs, count(primary), count(secondary), users, score)


def top_k(found: DataFrame, k: int) -> DataFrame:
    """The k best partners of each item; ties go to the smaller partner."""
    w = Window.partitionBy("i").orderBy(F.col("score").desc(), "j")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
