"""Local tensors: dense arrays are numpy's; sparse and special forms are small classes over them.

All forms support `+ - * @`, `.T`, `[i, j]`, `to_dense()`, `norm()` and `sum()`; forms that allow it also set entries.
"""

from __future__ import annotations

from bisect import bisect_left
from dataclasses import dataclass

import numpy as np


class Local:
    """Common operations by way of `to_dense`; subclasses override what their form does better."""

    shape: tuple[int, ...]

    def to_dense(self) -> np.ndarray:
        raise NotImplementedError

    def __array__(self, dtype=None, copy=None):
        return self.to_dense() if dtype is None else self.to_dense().astype(dtype)

    def __add__(self, o):
        return self.to_dense() + np.asarray(o)

    def __sub__(self, o):
        return self.to_dense() - np.asarray(o)

    def __mul__(self, o):
        return self.to_dense() * (o if np.isscalar(o) else np.asarray(o))

    __rmul__ = __mul__

    def __matmul__(self, o):
        return self.to_dense() @ np.asarray(o)

    def __rmatmul__(self, o):
        return np.asarray(o) @ self.to_dense()

    def __getitem__(self, at):
        return self.to_dense()[at]

    @property
    def T(self):
        return self.to_dense().T

    def norm(self) -> float:
        return float(np.linalg.norm(self.to_dense()))

    def sum(self) -> float:
        return float(self.to_dense().sum())


class SparseDictVector(Local):
    """Sparse vector for random access: a hash of index to value."""

    def __init__(self, size: int, entries: dict[int, float] | None = None):
        self.shape, self.entries = (size,), {i: float(v) for i, v in (entries or {}).items() if v}

    def __getitem__(self, i):
        return self.entries.get(i, 0.0)

    def __setitem__(self, i, v):
        if not 0 <= i < self.shape[0]:
            raise IndexError(i)
        if v:
            self.entries[i] = float(v)
        else:
            self.entries.pop(i, None)

    def to_dense(self):
        out = np.zeros(self.shape)
        for i, v in self.entries.items():
            out[i] = v
        return out

    def __matmul__(self, o):
        return float(sum(v * o[i] for i, v in self.entries.items()))

    def norm(self):
        return float(np.sqrt(sum(v * v for v in self.entries.values())))

    def sum(self):
        return float(sum(self.entries.values()))


class SparseSeqVector(Local):
    """Sparse vector for scans: sorted indices and values."""

    def __init__(self, size: int, idx, val):
        order = np.argsort(idx, kind="stable")
        self.shape, self.idx, self.val = (size,), np.asarray(idx, np.int64)[order], np.asarray(val, float)[order]

    def __getitem__(self, i):
        k = bisect_left(self.idx, i)
        return float(self.val[k]) if k < len(self.idx) and self.idx[k] == i else 0.0

    def __iter__(self):
        return zip(self.idx.tolist(), self.val.tolist())

    def to_dense(self):
        out = np.zeros(self.shape)
        out[self.idx] = self.val
        return out

    def __matmul__(self, o):
        return float(self.val @ np.asarray(o)[self.idx])

    def norm(self):
        return float(np.linalg.norm(self.val))

    def sum(self):
        return float(self.val.sum())


class CsrMatrix(Local):
    """Rows compressed: `ptr` bounds each row's columns `idx` and values `val`."""

    def __init__(self, shape, ptr, idx, val):
        self.shape, self.ptr, self.idx, self.val = tuple(shape), np.asarray(ptr, np.int64), np.asarray(idx, np.int64), np.asarray(val, float)

    @classmethod
    def from_cells(cls, shape, cells):
        cells = sorted(cells)
        ptr = np.zeros(shape[0] + 1, np.int64)
        for i, _, _ in cells:
            ptr[i + 1] += 1
        return cls(shape, np.cumsum(ptr), [c[1] for c in cells], [c[2] for c in cells])

    def row(self, i) -> SparseSeqVector:
        a, b = self.ptr[i], self.ptr[i + 1]
        return SparseSeqVector(self.shape[1], self.idx[a:b], self.val[a:b])

    def __getitem__(self, at):
        return self.row(at[0])[at[1]]

    def to_dense(self):
        out = np.zeros(self.shape)
        out[np.repeat(np.arange(self.shape[0]), np.diff(self.ptr)), self.idx] = self.val
        return out

    def __matmul__(self, o):
        o = np.asarray(o, float)
        out = np.zeros((self.shape[0], *o.shape[1:]))
        np.add.at(out, np.repeat(np.arange(self.shape[0]), np.diff(self.ptr)), (self.val.reshape(-1, *[1] * (o.ndim - 1)) * o[self.idx]))
        return out

    @property
    def T(self):
        return CscMatrix(self.shape[::-1], self.ptr, self.idx, self.val)


class CscMatrix(Local):
    """Columns compressed."""

    def __init__(self, shape, ptr, idx, val):
        self.shape, self.by_column = tuple(shape), CsrMatrix(tuple(shape)[::-1], ptr, idx, val)

    def __getitem__(self, at):
        return self.by_column[at[1], at[0]]

    def to_dense(self):
        return self.by_column.to_dense().T

    @property
    def T(self):
        return self.by_column


class RowListMatrix(Local):
    """A list of sparse rows, for building row by row."""

    def __init__(self, ncol: int):
        self.rows: list[SparseDictVector] = []
        self.ncol = ncol

    @property
    def shape(self):
        return len(self.rows), self.ncol

    def append(self, entries: dict[int, float]) -> None:
        self.rows.append(SparseDictVector(self.ncol, entries))

    def __getitem__(self, at):
        return self.rows[at[0]][at[1]]

    def __setitem__(self, at, v):
        self.rows[at[0]][at[1]] = v

    def to_dense(self):
        return np.array([r.to_dense() for r in self.rows]).reshape(self.shape)


@dataclass
class DiagonalMatrix(Local):
    diag: np.ndarray

    @property
    def shape(self):
        return (len(self.diag),) * 2

    def to_dense(self):
        return np.diag(self.diag)

    def __matmul__(self, o):
        return (np.asarray(o).T * self.diag).T

    def __rmatmul__(self, o):
        return np.asarray(o) * self.diag

    def __getitem__(self, at):
        return float(self.diag[at[0]]) if at[0] == at[1] else 0.0

    @property
    def T(self):
        return self


class IdentityMatrix(DiagonalMatrix):
    def __init__(self, n: int, scale: float = 1.0):
        super().__init__(np.full(n, float(scale)))
        self.scale = scale


class SymmetricPacked(Local):
    """The upper triangle, row after row: n(n+1)/2 numbers."""

    def __init__(self, n: int, packed):
        self.shape, self.packed = (n, n), np.asarray(packed, float)

    @classmethod
    def of(cls, a: np.ndarray) -> "SymmetricPacked":
        return cls(len(a), a[np.triu_indices(len(a))])

    def __getitem__(self, at):
        i, j = min(at), max(at)
        return float(self.packed[i * self.shape[0] - i * (i - 1) // 2 + j - i])

    def to_dense(self):
        out = np.zeros(self.shape)
        out[np.triu_indices(self.shape[0])] = self.packed
        return out + np.triu(out, 1).T

    @property
    def T(self):
        return self


class UpperTriangular(Local):
    def __init__(self, a):
        self.a = np.triu(np.asarray(a, float))
        self.shape = self.a.shape

    def to_dense(self):
        return self.a

    def solve(self, b):
        """x with self @ x = b, from the last row up."""
        b = np.array(b, float)
        x = np.zeros_like(b)
        for i in range(len(self.a) - 1, -1, -1):
            x[i] = (b[i] - self.a[i, i + 1 :] @ x[i + 1 :]) / self.a[i, i]
        return x


def add_to_diagonal(g: np.ndarray, lam: float, skip_last: bool = False) -> np.ndarray:
    out = np.array(g, float)
    n = len(out) - skip_last
    out[np.arange(n), np.arange(n)] += lam
    return out


@dataclass
class Solution:
    x: np.ndarray
    method: str
    condition: float


def solve_local(a: np.ndarray, b: np.ndarray, method: str = "auto") -> Solution:
    """Solve A x = B: Cholesky where A is positive definite, else LU, else least squares (singular A)."""
    a, b = np.asarray(a, float), np.asarray(b, float)
    cond = float(np.linalg.cond(a)) if a.size else 1.0
    if method in ("auto", "cholesky"):
        try:
            low = np.linalg.cholesky(a)
            if method == "cholesky" or cond < 1e14:
                return Solution(np.linalg.solve(low.T, np.linalg.solve(low, b)), "cholesky", cond)
        except np.linalg.LinAlgError:
            if method == "cholesky":
                raise
    if method in ("auto", "lu"):
        try:
            if method == "lu" or cond < 1e14:
                return Solution(np.linalg.solve(a, b), "lu", cond)
        except np.linalg.LinAlgError:
            if method == "lu":
                raise
    return Solution(np.linalg.lstsq(a, b, rcond=None)[0], "lstsq", cond)
