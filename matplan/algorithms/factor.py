"""Thin QR, randomised SVD, and principal components of tall matrices."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext

from ..matrix import Matrix, Plan, evaluate_together
from ..operators import products as ops
from ..plans.physical import Conf


def _positive(r: np.ndarray) -> np.ndarray:
    return r * np.where(np.diag(r) < 0, -1.0, 1.0)[:, None]


def tree_r(a: Matrix, fan_in: int = 256) -> np.ndarray:
    """R of a thin QR: a QR of each task's rows, block after block, whose R factors are stacked and factored up a tree. No
    product of A with itself, so nothing is lost to a squared condition number."""
    n = a.ncol
    df, read = a.reader()

    def local(batches):
        held = np.zeros((0, n))
        for b in batches:
            for i in range(0, b.num_rows, ops.ROWS):
                held = np.linalg.qr(np.vstack([held, read(b.slice(i, ops.ROWS))[0].T]), mode="r")
        yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "stripe": [0], "payload": [held.tobytes()]}, ops.PARTIAL)

    def merge(t: pa.Table) -> pa.Table:
        r = np.linalg.qr(np.vstack([np.frombuffer(x.as_py()).reshape(-1, n) for x in t.column("payload")]), mode="r")
        return pa.table({"part": t.column("part")[:1], "stripe": t.column("stripe")[:1], "payload": pa.array([r.tobytes()], pa.binary())})

    df, tasks = ops.fewer(df, ops.tasks_of(df), Conf().partials)
    parts = ops.add_up(df.mapInArrow(local, "part long, stripe int, payload binary"), tasks, 8 * n * n, "auto", fan_in, merge=merge)
    top = [np.frombuffer(x.payload).reshape(-1, n) for x in parts.select("payload").collect()]
    r = np.linalg.qr(np.vstack([*top, np.zeros((n, n))]), mode="r")
    return _positive(r)


def thin_qr(a: Matrix, method: str = "chol") -> tuple[Matrix, np.ndarray]:
    """A = QR with R upper triangular, its diagonal positive. "chol": R from the Gram matrix, Q = A R^-1 by a map.
    "chol2": once more on Q. "tree": `tree_r`, and once more on Q if A is ill-conditioned. The first two go over to the
    tree when the Gram matrix is not definite, or too near to that to trust. Columns that depend on others to working
    precision give zero columns of Q."""
    if method in ("chol", "chol2"):
        try:
            r = np.linalg.cholesky((a.T @ a).collect()).T
            if np.linalg.cond(r) > (1e4 if method == "chol" else 1e7):
                return thin_qr(a, "tree")
            if method == "chol2":
                r = np.linalg.cholesky(((q := a @ np.linalg.inv(r)).T @ q).collect()).T @ r
        except np.linalg.LinAlgError:
            return thin_qr(a, "tree")
        return a @ np.linalg.inv(r), r
    if method != "tree":
        raise ValueError(method)
    r = tree_r(a)
    back = np.linalg.pinv(r, rcond=a.ncol * np.finfo(float).eps)
    if np.linalg.cond(r) < 1e4:
        return a @ back, r
    first = a.map_block(lambda _, x: x @ back)  # a map, since factors of so large entries must not be multiplied first
    again = tree_r(first)
    rest = np.linalg.pinv(again, rcond=1e-3)
    return first.map_block(lambda _, x: x @ rest), np.triu(again @ r)


def _signs(v: np.ndarray) -> np.ndarray:
    """+1 or -1 by column, so that the largest entry is positive."""
    return np.where(v[np.abs(v).argmax(axis=0), np.arange(v.shape[1])] < 0, -1.0, 1.0)


def _leading(times, back, n: int, k: int, oversample: int, power: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """The k leading singular values and right vectors of a tall matrix A that is only met through products.

    `times(w)` is A w (distributed), `back(w)` is A'(A w) for local w of few columns. A random projection A w is made
    orthonormal by the tree's R and multiplied back, so its columns come to span the leading row space; each power step
    does so again. The values are those of R of the last projection, hence as exact as a QR. All that the driver holds
    has k + oversample columns."""
    width = min(n, k + oversample)
    w = np.linalg.qr(np.random.default_rng(seed).standard_normal((n, width)))[0]
    for _ in range(power + 1):
        _, s, vt = np.linalg.svd(tree_r(times(w)))
        keep = s > s[0] * n * np.finfo(float).eps
        if not keep.any():
            break
        w = np.linalg.qr(back(w @ (vt[keep].T / s[keep])))[0]
    _, s, vt = np.linalg.svd(tree_r(times(w)))
    v = w @ vt.T
    short = max(0, k - len(s))  # of a rank below k
    s, v = np.concatenate([s, np.zeros(short)])[:k], np.hstack([v, np.zeros((n, short))])[:, :k]
    return s, v * _signs(v)


def ssvd(a: Matrix, k: int, oversample: int = 15, power: int = 1, seed: int = 7) -> tuple[Matrix, np.ndarray, np.ndarray]:
    """U (distributed), singular values, V of the k leading triples, in 2 (power + 1) + 1 passes over A. A value of zero has
    a zero column of U."""
    s, v = _leading(lambda w: a @ w, lambda w: (a.T @ (a @ w)).collect(), a.ncol, k, oversample, power, seed)
    return a @ (v / np.where(s > 0, s, np.inf)), s, v


def _moments(a: Matrix) -> tuple[np.ndarray, np.ndarray, int]:
    """Gram matrix, column sums and rows, in one scan."""
    one = a.append_const(1.0)
    (g,) = evaluate_together([one.T @ one], Plan())
    return g[:-1, :-1], g[:-1, -1], int(round(g[-1, -1]))


def spca(a: Matrix, k: int, oversample: int = 15, power: int = 1, seed: int = 7) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Means, component variances and components by the randomised method on A - 1 mu', which is never formed: with a
    column of ones beside A, the product with it is A w - 1 (mu'w), and the one back has a term of rank one taken off."""
    n, one = a.ncol, a.append_const(1.0)
    sums = (one.col(n).T @ one).collect()[0]
    mu, m = sums[:n] / sums[n], int(round(sums[n]))
    centred = lambda w: one @ np.vstack([w, -(mu @ w)])

    def back(w: np.ndarray) -> np.ndarray:
        z = (one.T @ centred(w)).collect()
        return z[:n] - np.outer(mu, z[n])

    s, v = _leading(centred, back, n, k, oversample, power, seed)
    return mu, s**2 / (m - 1), v


def pca_gram(a: Matrix, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Exact principal components from one Gram matrix."""
    g, sums, m = _moments(a)
    values, v = np.linalg.eigh(covariance(g, sums, m))
    order = np.argsort(values)[::-1][:k]
    return sums / m, values[order], v[:, order] * _signs(v[:, order])


def covariance(g: np.ndarray, sums: np.ndarray, m: int) -> np.ndarray:
    return (g - np.outer(sums, sums) / m) / (m - 1)


def cov(a: Matrix) -> np.ndarray:
    return covariance(*_moments(a))


def corr(a: Matrix) -> np.ndarray:
    c = cov(a)
    d = np.sqrt(np.diag(c))
    return c / np.outer(d, d)
