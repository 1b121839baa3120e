"""Ridge regression by the normal equations, its variants, and conjugate gradients for many columns."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..local import add_to_diagonal, solve_local
from ..matrix import Matrix, Plan, evaluate_together
from ..operators import products as ops


@dataclass
class RidgeModel:
    beta: np.ndarray  # columns x targets, the bias last
    gram: np.ndarray
    xty: np.ndarray
    nrow: int | None = None
    yty: np.ndarray | None = None
    bias: bool = True

    def sse(self) -> np.ndarray:
        """Sums of squared residuals from the moments, without another scan."""
        return np.diag(self.yty - 2 * self.beta.T @ self.xty + self.beta.T @ self.gram @ self.beta)


def split(data: Matrix, targets: int = 1, bias: bool = True) -> tuple[Matrix, Matrix]:
    """Features (with a column of ones) and targets, which are the last columns."""
    x, y = data.cols(0, data.ncol - targets), data.cols(data.ncol - targets, data.ncol)
    return (x.append_const(1.0) if bias else x), y


def ridge(data: Matrix, lam: float, *, bias: bool = True, penalize_bias: bool = True, targets: int = 1, solver: str = "auto", plan: str = "one_pass", cache: str | None = None, run: Plan | None = None) -> RidgeModel:
    """beta solving (X'X + lam I) beta = X'y. "one_pass" makes both products in one scan, "two_pipelines" in two jobs as
    two separate barriers would; `cache` puts a barrier after X."""
    if lam < 0:
        raise ValueError("the regulariser is negative")
    x, y = split(data, targets, bias)
    yty = nrow = None
    if plan == "one_pass":
        g, xty, yty = evaluate_together([x.T @ x, x.T @ y, y.T @ y], run)
        nrow = int(round(g[-1, -1])) if bias else None
    else:
        kept = x.append_cols(y).barrier(cache) if cache else None
        if kept:
            x, y = kept.cols(0, x.ncol), kept.cols(x.ncol, x.ncol + y.ncol)
        g, xty = (x.T @ x).collect(run), (x.T @ y).collect(run)
        if kept:
            kept.release()
    beta = solve_local(add_to_diagonal(g, lam, skip_last=bias and not penalize_bias), xty, solver).x
    return RidgeModel(beta, g, xty, nrow, yty, bias)


def predict(model: RidgeModel, features: Matrix) -> Matrix:
    return (features.append_const(1.0) if model.bias else features) @ model.beta


def score(model: RidgeModel, data: Matrix) -> dict[str, float]:
    """RMSE and R squared on a matrix with the target last, in one aggregate."""
    x, y = split(data, 1, False)
    both = predict(model, x).append_cols(y).frame(keyed=False)
    r = both.agg(F.sum((F.col("c0") - F.col("c1")) ** 2), F.count("*"), F.var_pop("c1")).first()
    return {"rmse": float(np.sqrt(r[0] / r[1])), "r2": 1 - r[0] / (r[1] * r[2])}


def ridge_by(df: DataFrame, group: str, cols: list[str], lam: float) -> DataFrame:
    """(group, i, beta) for every group; the last of `cols` is the target. Grams come from partial aggregates of each
    group, so a hot group is combined before the shuffle; only its few moments are solved in one task."""
    k = len(cols)
    one = [F.col(c).cast("double") for c in cols[:-1]] + [F.lit(1.0), F.col(cols[-1]).cast("double")]
    pairs = [(i, j) for i in range(k + 1) for j in range(i, k + 1)]
    moments = df.groupBy(group).agg(*[F.sum(one[i] * one[j]).alias(f"m{i}_{j}") for i, j in pairs])
    kind = df.schema[group].dataType.simpleString()

    def solve(batches):
        for b in batches:
            rows = {group: [], "i": [], "beta": []}
            for r in b.to_pylist():
                m = np.zeros((k + 1, k + 1))
                for i, j in pairs:
                    m[i, j] = m[j, i] = r[f"m{i}_{j}"]
                beta = solve_local(add_to_diagonal(m[:k, :k], lam), m[:k, k]).x
                rows[group] += [r[group]] * k
                rows["i"] += range(k)
                rows["beta"] += beta.tolist()
            yield pa.RecordBatch.from_pydict(rows, pa.schema([(group, b.schema.field(group).type), ("i", pa.int32()), ("beta", pa.float64())]))

    return moments.mapInArrow(solve, f"{group} {kind}, i int, beta double")


def ridge_cg(x: Matrix, y: Matrix, lam: float, iters: int = 100, tol: float = 1e-12) -> np.ndarray:
    """Conjugate gradients with v -> X'(Xv) + lam v: one pass a step and O(columns) on the driver. Columns are scaled by
    their norms first, which keeps the steps few."""
    n = x.ncol
    df = x.append_cols(y).frame(keyed=False)
    cols, tasks = ops.names(n), ops.tasks_of(df)
    sums = df.agg(*[F.sum(F.col(c) * F.col(c)) for c in cols], *[F.sum(F.col(c) * F.col(f"c{n}")) for c in cols]).first()
    scale = 1 / np.sqrt(np.maximum(np.array(sums[:n], float) + lam, 1e-300))
    b = np.array(sums[n:], float) * scale

    def times(v: np.ndarray) -> np.ndarray:
        w = v * scale

        def fold(batches):
            total = np.zeros(n)
            for batch in batches:
                a = ops._array(batch, cols)
                total += a @ (w @ a)
            yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "stripe": [0], "payload": [total.tobytes()]}, ops.PARTIAL)

        parts = df.select(*cols).mapInArrow(fold, "part long, stripe int, payload binary")
        return ops.sum_on_driver(parts, tasks, [n])[0] * scale + lam * w * scale

    beta = np.zeros(n)
    r = b.copy()
    p, rr = r.copy(), float(r @ r)
    for _ in range(iters):
        if rr <= tol**2 * float(b @ b):
            break
        q = times(p)
        a = rr / float(p @ q)
        beta, r = beta + a * p, r - a * q
        new = float(r @ r)
        p, rr = r + new / rr * p, new
    return beta * scale
