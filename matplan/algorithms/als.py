"""Alternating least squares on ratings (i, j, v), explicit and implicit."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import products as ops
from ..sources.io import checkpoint_dir


def _init(ids: DataFrame, rank: int, seed: int) -> DataFrame:
    """(id, f): the same start for an id whatever the partitioning."""
    parts = [(F.pmod(F.xxhash64(F.lit(seed), F.lit(r), "id"), F.lit(2001)) / 1000.0 - 1.0) / rank**0.5 + 0.1 for r in range(rank)]
    return ids.select("id", F.array(*parts).alias("f"))


def half_sweep(ratings: DataFrame, factors: DataFrame, rank: int, lam: float, weighted: bool, alpha: float | None) -> DataFrame:
    """New factors (id, f) of column `a` of ratings (a, b, v), given those of column `b`.

    Each rating gives its share of the normal equations; these are summed with map-side combining (so a hot row is no
    hot task) and solved, rank x rank each."""
    r = ratings.join(factors.withColumnRenamed("id", "b"), "b")
    w = F.lit(alpha) * F.abs("v") if alpha is not None else F.lit(1.0)
    b = (1 + F.lit(alpha) * F.abs("v")) * (F.col("v") > 0).cast("double") if alpha is not None else F.col("v")
    f = [F.get("f", F.lit(k)) for k in range(rank)]
    pairs = [(p, q) for p in range(rank) for q in range(p, rank)]
    sums = r.groupBy("a").agg(F.count("*").alias("n"), *[F.sum(w * f[p] * f[q]).alias(f"m{p}_{q}") for p, q in pairs], *[F.sum(b * f[p]).alias(f"r{p}") for p in range(rank)])
    base = np.zeros((rank, rank))
    if alpha is not None:
        wide = factors.select(*[f[k].alias(f"c{k}") for k in range(rank)])
        base = ops.block_gram(wide, rank)

    def solve(batches):
        for t in batches:
            n = t.num_rows
            g, rhs = np.tile(base, (n, 1, 1)), np.zeros((n, rank, 1))
            for p, q in pairs:
                v = t.column(f"m{p}_{q}").to_numpy()
                g[:, p, q] += v
                if p != q:
                    g[:, q, p] += v
            for p in range(rank):
                rhs[:, p, 0] = t.column(f"r{p}").to_numpy()
            g += (lam * (t.column("n").to_numpy() if weighted else np.ones(n)))[:, None, None] * np.eye(rank)
            yield pa.RecordBatch.from_arrays([t.column("a"), pa.array(list(np.linalg.solve(g, rhs)[:, :, 0]), pa.list_(pa.float64()))], names=["id", "f"])

    return sums.mapInArrow(solve, "id long, f array<double>")


def als(ratings: DataFrame, rank: int, iters: int = 5, lam: float = 0.1, alpha: float | None = None, weighted_lambda: bool = True, seed: int = 3) -> tuple[DataFrame, DataFrame, list[float]]:
    """Row factors, column factors, and the objective after each sweep. Every sweep ends in a reliable checkpoint."""
    checkpoint_dir(ratings.sparkSession)
    one = ratings.select(F.col("i").cast("long").alias("a"), F.col("j").cast("long").alias("b"), F.col("v").cast("double").alias("v")).persist()
    two = one.select(F.col("b").alias("a"), F.col("a").alias("b"), "v")
    items, losses, users = _init(one.select(F.col("b").alias("id")).distinct(), rank, seed), [], None
    for _ in range(iters):
        users = half_sweep(one, items, rank, lam, weighted_lambda, alpha).checkpoint()
        items = half_sweep(two, users, rank, lam, weighted_lambda, alpha).checkpoint()
        losses.append(objective(one, users, items, rank, lam, weighted_lambda, alpha))
    one.unpersist()
    return users, items, losses


def objective(one: DataFrame, users: DataFrame, items: DataFrame, rank: int, lam: float, weighted: bool, alpha: float | None) -> float:
    dot = F.aggregate(F.zip_with("f", "g", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    both = one.join(users.withColumnRenamed("id", "a"), "a").join(items.select(F.col("id").alias("b"), F.col("f").alias("g")), "b").withColumn("p", dot)
    sq = lambda c: F.aggregate(F.transform(c, lambda x: x * x), F.lit(0.0), lambda s, x: s + x)
    if alpha is None:
        fit = both.agg(F.sum((F.col("v") - F.col("p")) ** 2)).first()[0]
    else:  # all cells: sum of p^2 from the two Grams, observed cells corrected
        grams = [ops.block_gram(d.select(*[F.get("f", F.lit(k)).alias(f"c{k}") for k in range(rank)]), rank) for d in (users, items)]
        seen = both.agg(F.sum((1 + alpha * F.abs("v")) * (1 - F.col("p")) ** 2 - F.col("p") ** 2)).first()[0]
        fit = float((grams[0] * grams[1]).sum()) + seen
    pen = 0.0
    for side, fs in (("a", users), ("b", items)):
        n = one.groupBy(F.col(side).alias("id")).agg(F.count("*").alias("n"))
        pen += fs.join(n, "id").agg(F.sum(sq("f") * (F.col("n") if weighted else F.lit(1)))).first()[0]
    return fit + lam * pen
