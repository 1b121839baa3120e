"""Logical rewrites above Catalyst, applied bottom-up until nothing changes. Each rule can be left out by name."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from functools import reduce

import numpy as np

from . import nodes as n
from .nodes import Node

MANY_ROWS = 1 << 20


def merge_transpose(x: Node) -> Node:
    """R1: a product whose left operand is flipped never flips it."""
    if isinstance(x, n.Product) and isinstance(x.a, n.Transpose):
        return n.CrossProduct(x.a.a, x.b)
    return x


def self_cross(x: Node) -> Node:
    """R2: both operands the same matrix (R3, the dead branch, goes with it)."""
    if isinstance(x, n.CrossProduct) and x.a.sig == x.b.sig:
        return n.SelfCross(x.a)
    return x


def flips(x: Node) -> Node:
    """R6."""
    if not isinstance(x, n.Transpose):
        return x
    a = x.a
    if isinstance(a, n.Transpose):
        return a.a
    if isinstance(a, n.CrossProduct):
        return n.CrossProduct(a.b, a.a)
    if isinstance(a, (n.SelfCross, n.BorderedGram)):
        return a
    if isinstance(a, n.Product):
        return n.Product(n.Transpose(a.b), n.Transpose(a.a))
    return x


def cross_rows(x: Node) -> Node:
    """R7."""
    if isinstance(x, n.Product) and isinstance(x.b, n.Transpose) and not isinstance(x.a, n.Transpose):
        return n.CrossRows(x.a, x.b.a)
    return x


def push_columns(x: Node) -> Node:
    """R8: slices move towards the scan."""
    if not isinstance(x, n.Columns):
        return x
    a, p = x.a, x.picked
    if p == tuple(range(a.ncol)):
        return a
    if isinstance(a, n.Columns):
        return n.Columns(a.a, tuple(a.picked[i] for i in p))
    if isinstance(a, n.AppendConst) and all(i < a.a.ncol for i in p):
        return n.Columns(a.a, p)
    if isinstance(a, (n.Scalar, n.Apply)):
        return a.with_inputs((n.Columns(a.a, p),))
    if isinstance(a, n.AppendCols):
        if all(i < a.a.ncol for i in p):
            return n.Columns(a.a, p)
        if all(i >= a.a.ncol for i in p):
            return n.Columns(a.b, tuple(i - a.a.ncol for i in p))
    return x


def fold_scalars(x: Node) -> Node:
    """R9: neutral scalars go, products and sums of scalars fold."""
    if not isinstance(x, n.Scalar) or x.flipped and x.op not in "+*":
        return x
    if (x.op, x.value) in (("*", 1.0), ("+", 0.0), ("-", 0.0), ("/", 1.0)):
        return x.a
    if isinstance(x.a, n.Scalar) and not x.a.flipped and x.op == x.a.op and x.op in "+*":
        return n.Scalar(x.a.a, x.op, x.value + x.a.value if x.op == "+" else x.value * x.a.value)
    return x


def order_chain(dims: list[int]) -> tuple[float, tuple]:
    """Least multiplications and the bracketing for matrices of dims[i] x dims[i+1]."""
    k = len(dims) - 1
    best: dict = {(i, i): (0.0, i) for i in range(k)}
    for span in range(1, k):
        for i in range(k - span):
            j = i + span
            best[i, j] = min(((best[i, m][0] + best[m + 1, j][0] + dims[i] * dims[m + 1] * dims[j + 1], (best[i, m][1], best[m + 1, j][1])) for m in range(i, j)), key=lambda t: t[0])
    return best[0, k - 1]


def local_chain(x: Node) -> Node:
    """R10: local factors of a chain meet first where that takes less work, for a left side of MANY_ROWS rows."""
    factors, base = [], x
    while isinstance(base, n.TimesLocal):
        factors, base = [base.local, *factors], base.a
    if len(factors) < 2:
        return x

    def made(t):
        if not isinstance(t, tuple):
            return factors[t - 1] if t else base
        a, b = map(made, t)
        return n.TimesLocal(a, b) if isinstance(a, Node) else a @ b

    tree = order_chain([MANY_ROWS, factors[0].shape[0], *(f.shape[1] for f in factors)])[1]
    return x if tree == reduce(lambda a, k: (a, k), range(1, len(factors) + 1), 0) else made(tree)


def special(x: Node) -> Node:
    """R11: identity and unit scales vanish; a scale of a scale is one."""
    if isinstance(x, n.ColScale) and np.all(x.diag == 1.0):
        return x.a
    if isinstance(x, n.ColScale) and isinstance(x.a, n.ColScale):
        return n.ColScale(x.a.a, x.diag * x.a.diag)
    return x


def push_rows(x: Node) -> Node:
    """R12: key ranges move below row-wise operators."""
    if isinstance(x, n.RowFilter) and isinstance(x.a, (n.Columns, n.AppendConst, n.Scalar, n.Apply, n.ColScale, n.TimesLocal)):
        return x.a.with_inputs((n.RowFilter(x.a.a, x.lo, x.hi),))
    return x


def border(x: Node) -> Node:
    """R13: a constant column needs no multiplications."""
    if isinstance(x, n.SelfCross) and isinstance(x.a, n.AppendConst):
        return n.BorderedGram(x.a.a, x.a.value)
    return x


RULES: dict[str, Callable[[Node], Node]] = {"R1": merge_transpose, "R2": self_cross, "R6": flips, "R7": cross_rows, "R8": push_columns, "R9": fold_scalars, "R10": local_chain, "R11": special, "R12": push_rows, "R13": border}
#: R13 changes the operator that the experiment times, so it is off unless asked for.
DEFAULT = tuple(k for k in RULES if k != "R13")


def rewrite(x: Node, rules: Iterable[str] = DEFAULT) -> Node:
    fns = [RULES[r] for r in RULES if r in set(rules)]
    while True:
        new = _once(x, fns)
        if new.sig == x.sig:
            return new
        x = new


def _once(x: Node, fns) -> Node:
    inner = tuple(_once(c, fns) for c in x.inputs())
    if inner:
        x = x.with_inputs(inner)
    for f in fns:
        x = f(x)
    return x


def stages(x: Node) -> list[tuple[str, str, int]]:
    """(stage, expression, operators): as written, after R1, after R2."""
    one, two = rewrite(x, ("R1",)), rewrite(x, ("R1", "R2"))
    return [("before", x.show(), x.size()), ("R1", one.show(), one.size()), ("R1+R2", two.show(), two.size())]
