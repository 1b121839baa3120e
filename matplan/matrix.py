"""The user's handle: a deferred distributed row matrix, its barriers and its lowering to Spark.

Row-wise operators over one source fold into a single projection, so Catalyst prunes and fuses them. User blocks are
evaluated with all their siblings, block by block, in one Python step over that projection: operands of one layout meet
without a join or an exchange, whatever their keys. Products are lowered by the strategies of `operators.products`.
"""

from __future__ import annotations

import gc
import re
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel, TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .local import DiagonalMatrix, Local
from .operators import products as ops
from .plans import nodes as n
from .plans.nodes import Node
from .plans.physical import BESIDE, PRODUCTS, ROW_WISE, Conf, aligned, bucketing, choose_cross, choose_self_cross, layout, leaves, same_layout, sparse
from .plans.rewrite import DEFAULT, rewrite

BROADCASTS = ("broadcast", "broadcast_left")
LOT_TASKS = 8  # that write a lot of rows
HINTS = {"memory": StorageLevel.MEMORY_ONLY, "memory_ser": StorageLevel.MEMORY_ONLY, "memory_disk": StorageLevel.MEMORY_AND_DISK, "disk": StorageLevel.DISK_ONLY}
FUNCTIONS: dict[str, Callable[[Column], Column]] = {"exp": F.exp, "log1p": F.log1p, "abs": F.abs, "sqrt": F.sqrt, "sign": F.signum, "relu": lambda c: F.greatest(c, F.lit(0.0))}
ARITH: dict[str, Callable] = {"+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": lambda a, b: a / b, "**": lambda a, b: a**b}


@dataclass
class Plan:
    """How to run a pipeline: rewrite rules, strategies by operator, and bounds. `missing`: rows that only one operand of a
    key join has add nothing, or are an "error". `unique`: key joins fail on a repeated or null row key; "trusted" skips that."""

    rules: tuple[str, ...] = DEFAULT
    self_cross: str | None = None
    cross: str | None = None
    product: str = "cell_join"
    stripes: int | None = None
    combine: str = "auto"
    flip: str = "rename"
    missing: str = "zero"
    unique: str = "check"
    col_ranges: int = 1
    conf: Conf = field(default_factory=Conf)


class Matrix:
    def __init__(self, node: Node, spark: SparkSession):
        self.node, self.spark = node, spark

    # -- building -----------------------------------------------------------------------------------------------------
    @classmethod
    def from_df(cls, df: DataFrame, key: str | None, cols: Sequence[str | Column], token: str | None = None, nulls: str = "error", spec: str | None = None) -> "Matrix":
        """Numeric columns widened to double. `nulls`: "error" fails the run on a null, "zero" and "drop" replace or skip."""
        exprs = [F.col(c) if isinstance(c, str) else c for c in cols]
        if nulls == "drop":
            df = df.where(reduce(lambda a, b: a & b, [e.isNotNull() for e in exprs]))
        exprs = [e.cast("double") for e in exprs]
        if nulls == "zero":
            exprs = [F.coalesce(e, F.lit(0.0)) for e in exprs]
        elif nulls == "error":
            exprs = [F.coalesce(e, F.raise_error(F.lit("null in a matrix column")).cast("double")) for e in exprs]
        elif nulls != "drop":
            raise ValueError(nulls)
        return cls(n.source(df, key, exprs, token, spec), df.sparkSession)

    @classmethod
    def from_array(cls, df: DataFrame, key: str | None, col: str, size: int) -> "Matrix":
        """An array column (PACKED layout) of `size` numbers a row."""
        v = F.when(F.size(col) == size, F.col(col)).otherwise(F.raise_error(F.lit(f"row size is not {size}")))
        return cls(n.source(df.withColumn("__v", v), key, [F.get("__v", F.lit(i)).cast("double") for i in range(size)]), df.sparkSession)

    @classmethod
    def from_local(cls, spark: SparkSession, a: np.ndarray) -> "Matrix":
        """Rows of a local matrix, keyed by ordinal."""
        a = np.atleast_2d(np.asarray(a, float))
        df = spark.createDataFrame(pa.table({"key": np.arange(len(a)), **{f"c{i}": a[:, i] for i in range(a.shape[1])}}))
        return cls.from_df(df, "key", ops.names(a.shape[1]))

    @classmethod
    def from_cells(cls, cells: DataFrame, ncol: int | None = None) -> "Matrix":
        """A sparse matrix from its cells (i, j, v); it stays sparse in products, sums and flips."""
        return cls(n.cell_source(cells, ncol), cells.sparkSession)

    def _new(self, node: Node) -> "Matrix":
        return Matrix(node, self.spark)

    @property
    def ncol(self) -> int:
        return self.node.ncol

    def nrow(self) -> int:
        """Counted when asked for, from file footers where the plan allows."""
        return self.frame(keyed=False).count()

    def cols(self, lo: int, hi: int) -> "Matrix":
        return self.pick_cols(range(lo, hi))

    def col(self, j: int) -> "Matrix":
        return self.pick_cols([j])

    def pick_cols(self, idx) -> "Matrix":
        idx = tuple(idx)
        if not idx or min(idx) < 0 or max(idx) >= self.ncol:
            raise IndexError(f"columns {idx} of {self.ncol}")
        return self._new(n.Columns(self.node, idx))

    def append_const(self, value: float = 1.0) -> "Matrix":
        return self._new(n.AppendConst(self.node, float(value)))

    def append_cols(self, other: "Matrix") -> "Matrix":
        return self._new(n.AppendCols(self.node, other.node))

    def stack(self, other: "Matrix") -> "Matrix":
        if self.ncol != other.ncol:
            raise ValueError("stacked matrices need as many columns")
        return self._new(n.Stack(self.node, other.node))

    def rows(self, lo: int | None, hi: int | None) -> "Matrix":
        """Keys from `lo` to below `hi`."""
        return self._new(n.RowFilter(self.node, lo, hi))

    @property
    def T(self) -> "Matrix":
        return self._new(n.Transpose(self.node))

    def __matmul__(self, o) -> "Matrix":
        if isinstance(o, DiagonalMatrix):
            return self._new(n.ColScale(self.node, np.asarray(o.diag, float)))
        if isinstance(o, (np.ndarray, Local)):
            local = np.asarray(o, float)
            local = local.reshape(-1, 1) if local.ndim == 1 else local
            if local.shape[0] != self.ncol:
                raise ValueError(f"{self.ncol} columns times {local.shape[0]} rows")
            return self._new(n.TimesLocal(self.node, local))
        return self._new(n.Product(self.node, o.node))

    def row_scale(self, by: "Matrix") -> "Matrix":
        """diag(by) @ self, for a one-column matrix of the same rows."""
        return self._new(n.RowScale(self.node, by.node))

    def _arith(self, o, op: str, flipped: bool = False) -> "Matrix":
        if isinstance(o, Matrix):
            return self._new(n.Elementwise(self.node, o.node, op))
        return self._new(n.Scalar(self.node, op, float(o), flipped))

    def __add__(self, o):
        return self._arith(o, "+")

    __radd__ = __add__

    def __sub__(self, o):
        return self._arith(o, "-")

    def __rsub__(self, o):
        return self._arith(o, "-", True)

    def __mul__(self, o):
        return self._arith(o, "*")

    __rmul__ = __mul__

    def __truediv__(self, o):
        return self._arith(o, "/")

    def __rtruediv__(self, o):
        return self._arith(o, "/", True)

    def __pow__(self, o):
        return self._arith(o, "**")

    def apply(self, fn: str) -> "Matrix":
        return self._new(n.Apply(self.node, fn))

    def map_block(self, fn, ncol: int | None = None, keeps_layout: bool = True) -> "Matrix":
        return self._new(n.MapBlock(self.node, fn, ncol or self.ncol, keeps_layout))

    # -- barriers -----------------------------------------------------------------------------------------------------
    def barrier(self, hint: str = "memory_disk", carry: bool = True) -> "Matrix":
        """Materialise now; later uses read the kept rows. "none" only cuts the expression; "reliable" writes a checkpoint.

        `carry` keeps the columns of the source too (those that are not kept anyway), so that siblings of the same rows
        meet these without a join; without it the kept rows are a layout of their own."""
        low, name, node = _Lower(self.spark, Plan()), f"barrier{next(n._ids)}", rewrite(self.node)
        deep = _deep_leaves(node)
        sources = {s.name: s for s in deep} if carry and all(isinstance(s, n.Source) for s in deep) else {}
        df, key, made = low.rows(node, *sources.values())
        kept = {id(e): e for m in made for e in m}
        name_of = {k: f"c{i}" for i, k in enumerate(kept)}
        df = df.select(*([F.col(key).alias("key")] if key else []), *[e.alias(name_of[k]) for k, e in kept.items()])
        if hint == "reliable":
            from .sources.io import checkpoint_dir

            checkpoint_dir(self.spark)
            df = df.checkpoint(eager=True)
        elif hint != "none":
            df = df.persist(HINTS[hint])
            df.count()
        cols = [tuple(name_of[id(e)] for e in m) for m in made]
        src = n.Source(df, "key" if key else None, tuple(map(F.col, cols[0])), f"layout-{name}", name, name)
        out = self._new(n.Barrier(src, hint, (node,), dict(zip(sources, cols[1:]))))
        out.kept = df
        return out

    def release(self) -> None:
        if getattr(self, "kept", None) is not None:
            self.kept.unpersist()

    def explain(self, stage: str = "rewritten", plan: Plan | None = None) -> str:
        plan = plan or Plan()
        if stage == "logical":
            return self.node.show()
        if stage == "rewritten":
            return rewrite(self.node, plan.rules).show()
        if stage == "physical":
            return _physical(rewrite(self.node, plan.rules), plan, _Lower(self.spark, plan))
        if stage == "spark":
            return self.frame()._jdf.queryExecution().toString()
        raise ValueError(stage)

    def frame(self, keyed: bool = True, plan: Plan | None = None) -> DataFrame:
        """WIDE rows: key (if there is one), c0 .. c{n-1}."""
        plan = plan or Plan()
        return _Lower(self.spark, plan).wide(rewrite(self.node, plan.rules), keyed)

    def reader(self, plan: Plan | None = None) -> tuple[DataFrame, ops.Reader]:
        """The pruned input frame and a function that gives this matrix's block (columns x rows) of a batch, twice."""
        plan = plan or Plan()
        return _Lower(self.spark, plan).feed(rewrite(self.node, plan.rules))

    def collect(self, plan: Plan | None = None, max_bytes: int = 256 << 20) -> np.ndarray:
        """Into driver memory: products of small dimensions as they are, rows in key order. Refuses beyond `max_bytes`."""
        plan = plan or Plan()
        node = rewrite(self.node, plan.rules)
        low = _Lower(self.spark, plan)
        if isinstance(node, (*PRODUCTS, n.CrossRows, n.Transpose, n.CellSource)):
            rows, cols = low.shape(node)
            if (rows or 0) * (cols or 1) * 8 > max_bytes:
                raise MemoryError(f"{rows} x {cols} exceeds {max_bytes} bytes")
            return low.local(node)
        df = low.wide(node, True)
        if df.count() * self.ncol * 8 > max_bytes:
            raise MemoryError(f"rows exceed {max_bytes} bytes")
        if "key" in df.columns:
            df = df.orderBy("key")
        return np.array([list(r) for r in df.select(*ops.names(self.ncol)).collect()], float).reshape(-1, self.ncol)

    def cells(self, plan: Plan | None = None) -> DataFrame:
        """CELL rows (i, j, v)."""
        plan = plan or Plan()
        return _Lower(self.spark, plan).cells(rewrite(self.node, plan.rules))

    def fold_blocks(self, map_fn, reduce_fn, shape: tuple[int, ...], combine: str = "tree", fan_in: int = 256) -> np.ndarray:
        """map_fn(array of rows) per block, reduce_fn pairwise; the result has `shape`. Associative reductions only."""
        df, read = self.reader()

        def fold(batches):
            total = None
            for b in batches:
                if b.num_rows:
                    x = map_fn(read(b)[0].T)
                    total = x if total is None else reduce_fn(total, x)
            if total is not None:
                yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "stripe": [0], "payload": [np.asarray(total, float).tobytes()]}, ops.PARTIAL)

        def merge(t: pa.Table) -> pa.Table:
            total = reduce(reduce_fn, [np.frombuffer(x.as_py()).reshape(shape) for x in t.column("payload")])
            return pa.table({"part": t.column("part")[:1], "stripe": t.column("stripe")[:1], "payload": pa.array([np.asarray(total, float).tobytes()], pa.binary())})

        parts = df.mapInArrow(fold, "part long, stripe int, payload binary")
        parts = ops.add_up(parts, ops.tasks_of(df), 8 * int(np.prod(shape)), combine, fan_in, merge=merge)
        got = [np.frombuffer(r.payload).reshape(shape) for r in parts.select("payload").collect()]
        if not got:
            raise ValueError("no rows to fold")
        return reduce(reduce_fn, got)


def _physical(x: Node, plan: Plan, low: "_Lower") -> str:
    if isinstance(x, n.SelfCross):
        how, opts = (plan.self_cross, {}) if plan.self_cross else choose_self_cross(x.ncol, plan.conf, sparse(x.a))
        return f"SelfCross[{how}{opts or ''}]({_physical(x.a, plan, low)})"
    if isinstance(x, n.CrossProduct):
        return f"CrossProduct[{plan.cross or choose_cross(x.a, x.b, plan.conf, low.row_bound)}]({_physical(x.a, plan, low)}, {_physical(x.b, plan, low)})"
    if isinstance(x, n.Product):
        return f"Product[{'blocks' if low.by_row_blocks(x) else plan.product}]({_physical(x.a, plan, low)}, {_physical(x.b, plan, low)})"
    inner = ", ".join(_physical(c, plan, low) for c in x.inputs())
    return type(x).__name__ + (f"({inner})" if inner else "")


@dataclass(frozen=True)
class _Frame:
    """A frame, its key column, and the columns over it of the leaves that are read from it, by signature."""

    df: DataFrame
    key: str | None
    leaves: dict[str, tuple[Column, ...]]


@dataclass(frozen=True)
class _Program:
    """Steps on the blocks of one frame: values are (keys, rows x columns); the first ones are slices of the input."""

    keyed: bool
    slices: tuple[tuple[int, int], ...]
    steps: tuple[tuple[Callable, tuple[int, ...]], ...]
    out: tuple[int, ...]

    def __call__(self, batch: pa.RecordBatch) -> list[tuple[np.ndarray | None, np.ndarray]]:
        keys = batch.column("key").to_numpy(zero_copy_only=False) if self.keyed else None
        values = [(keys, ops._array(batch, [f"s{i}" for i in range(lo, hi)]).T) for lo, hi in self.slices]
        for f, args in self.steps:
            values.append(f(*(values[i] for i in args)))
        return [values[i] for i in self.out]


def _mapped(fn: Callable, ncol: int) -> Callable:
    def step(v):
        got = np.asarray(fn(*v), float)
        if got.shape != (len(v[1]), ncol):
            raise ValueError(f"a block map gave {got.shape}, not {(len(v[1]), ncol)}")
        return v[0], got

    return step


def _picked_rows(lo, hi) -> Callable:
    def step(v):
        keep = np.ones(len(v[1]), bool)
        if lo is not None:
            keep &= v[0] >= lo
        if hi is not None:
            keep &= v[0] < hi
        return v[0][keep], v[1][keep]

    return step


def _on_blocks(x: Node, times: Callable) -> Callable:
    """One node on blocks; the same as `local_backend` row by row."""
    if isinstance(x, n.Columns):
        idx = list(x.picked)
        return lambda v: (v[0], v[1][:, idx])
    if isinstance(x, n.AppendConst):
        value = x.value
        return lambda v: (v[0], np.hstack([v[1], np.full((len(v[1]), 1), value)]))
    if isinstance(x, n.Scalar):
        op, value, flipped = x.op, x.value, x.flipped
        return lambda v: (v[0], ARITH[op](value, v[1]) if flipped else ARITH[op](v[1], value))
    if isinstance(x, n.Apply):
        fn = x.fn
        return lambda v: (v[0], np.maximum(v[1], 0) if fn == "relu" else getattr(np, fn)(v[1]))
    if isinstance(x, n.ColScale):
        diag = x.diag
        return lambda v: (v[0], v[1] * diag)
    if isinstance(x, n.TimesLocal):
        local = times(x.local)
        return lambda v: (v[0], v[1] @ local())
    if isinstance(x, n.MapBlock):
        return _mapped(x.fn, x.out_cols)
    if isinstance(x, n.RowFilter):
        return _picked_rows(x.lo, x.hi)
    if isinstance(x, n.AppendCols):
        return lambda v, w: (v[0], np.hstack([v[1], w[1]]))
    if isinstance(x, n.RowScale):
        return lambda v, w: (v[0], v[1] * w[1])
    op = x.op
    return lambda v, w: (v[0], ARITH[op](v[1], w[1]))


class _Lower:
    def __init__(self, spark: SparkSession, plan: Plan):
        self.spark, self.plan, self.made = spark, plan, {}

    # -- rows ---------------------------------------------------------------------------------------------------------
    def frame(self, *nodes: Node) -> _Frame:
        """The one frame that aligned matrices are read from: a barrier's kept rows where these hold all that is needed,
        else the source (what barriers kept is then made again from it)."""
        tops = {x.sig: x for node in nodes for x in leaves(node)}
        for b in tops.values():
            if isinstance(b, n.Barrier) and all(self._readable(x, b) for x in tops.values()):
                src = b.a
                carried = {f"Source[{name}]()": tuple(map(F.col, cols)) for name, cols in b.carried.items()}
                return _Frame(src.df, src.key, {**carried, b.sig: src.exprs})
        deep = {x.sig: x for node in nodes for x in _deep_leaves(node)}
        first = next(iter(deep.values()))
        if isinstance(first, n.Source):
            return _Frame(first.df, first.key, {x.sig: x.exprs for x in deep.values()})
        if first.sig not in self.made:
            self.made[first.sig] = self._leaf(first)
        return self.made[first.sig]

    def _readable(self, x: Node, b: n.Barrier) -> bool:
        if x.sig == b.sig or isinstance(x, n.Source) and x.name in b.carried:
            return True
        return isinstance(x, n.Barrier) and bool(x.carried) and all(self._readable(c, b) for c in leaves(x.origin[0]))

    def _leaf(self, x: Node) -> _Frame:
        """Rows that are new: a barrier's, stacked, joined, re-made by user code, or a local result."""
        if isinstance(x, n.Barrier):
            return _Frame(x.a.df, x.a.key, {x.sig: x.a.exprs})
        if isinstance(x, n.CellSource):
            if x.ncol is None:
                raise ValueError("cells without a number of columns have no row form")
            from .sources.io import wide_cells

            return _Frame(wide_cells(x.df, x.ncol), "key", {x.sig: _cols(x.ncol)})
        if isinstance(x, PRODUCTS):
            made = Matrix.from_local(self.spark, self.local(x)).node
            return _Frame(made.df, made.key, {x.sig: made.exprs})
        if isinstance(x, n.Stack):
            df = self.wide(x.a, True).unionByName(self.wide(x.b, True))
            return _Frame(df, "key" if "key" in df.columns else None, {x.sig: _cols(x.ncol)})
        if isinstance(x, n.MapBlock):
            df, key, (out,) = self._by_blocks([n.MapBlock(x.a, x.fn, x.out_cols)])
            return _Frame(df, key, {x.sig: out})
        if isinstance(x, BESIDE):
            return self._joined(x)
        raise ValueError(f"{type(x).__name__} has no row form; use cells()")

    def _joined(self, x: Node) -> _Frame:
        """Operands of different rows, joined on the key; an absent row reads as zeros."""
        a, b = x.inputs()
        left, right = self.keyed(a), self.keyed(b).select("key", *[F.col(f"c{i}").alias(f"d{i}") for i in range(b.ncol)])
        if self.plan.unique == "check":
            left, right = _unique(left), _unique(right)
        df = left.join(right, "key", "full")
        zero = lambda c: F.coalesce(c, F.lit(0.0))
        return _Frame(df, "key", {x.sig: _beside(x, tuple(map(zero, _cols(a.ncol))), tuple(map(zero, _cols(b.ncol, "d"))))})

    def exprs(self, x: Node, f: _Frame) -> tuple[Column, ...] | None:
        """The columns of `x` over the frame, key ranges aside; None if only Python can make them."""
        if x.sig in f.leaves:
            return f.leaves[x.sig]
        if isinstance(x, n.Barrier):
            return self.exprs(x.origin[0], f)
        parts = [self.exprs(c, f) for c in x.inputs()]
        if any(p is None for p in parts):
            return None
        if isinstance(x, BESIDE):
            return _beside(x, *parts)
        (r,) = parts
        if isinstance(x, n.Columns):
            return tuple(r[i] for i in x.picked)
        if isinstance(x, n.AppendConst):
            return (*r, F.lit(x.value))
        if isinstance(x, n.Scalar):
            op = ARITH[x.op]
            return tuple(op(F.lit(x.value), e) if x.flipped else op(e, F.lit(x.value)) for e in r)
        if isinstance(x, n.Apply):
            return tuple(FUNCTIONS[x.fn](e) for e in r)
        if isinstance(x, n.ColScale):
            return tuple(e * float(d) for e, d in zip(r, x.diag, strict=True))
        if isinstance(x, n.RowFilter):
            return r
        if isinstance(x, n.TimesLocal) and x.local.shape[1] <= 4 and x.local.size <= 512:  # few outputs: stay in generated code
            return tuple(reduce(lambda a, b: a + b, [e * float(w) for e, w in zip(r, x.local[:, j])]) for j in range(x.local.shape[1]))
        return None

    def _ranges(self, x: Node, f: _Frame, low: bool) -> set[tuple]:
        """The key ranges on the way from `x` to its leaves; `low`: only those with no user code below, on every way."""
        if x.sig in f.leaves:
            return set()
        if isinstance(x, n.Barrier):
            return self._ranges(x.origin[0], f, low)
        if isinstance(x, n.RowFilter) and (not low or self.exprs(x.a, f) is not None):
            return self._ranges(x.a, f, low) | {(x.lo, x.hi)}
        found = [self._ranges(c, f, low) for c in x.inputs()]
        return set.intersection(*found) if found else set()

    def _in_ranges(self, f: _Frame, nodes: Sequence[Node], low: bool) -> DataFrame:
        df = f.df
        for lo, hi in sorted(set.intersection(*(self._ranges(x, f, low) for x in nodes)), key=str):
            if f.key is None:
                raise ValueError("rows without a key have no ranges")
            df = df.where(F.col(f.key) >= lo) if lo is not None else df
            df = df.where(F.col(f.key) < hi) if hi is not None else df
        return df

    def rows(self, *nodes: Node) -> tuple[DataFrame, str | None, list[tuple[Column, ...]]]:
        """Aligned matrices over one frame: the frame, its key and the columns of each."""
        f = self.frame(*nodes)
        made = [self.exprs(x, f) for x in nodes]
        return (self._in_ranges(f, nodes, False), f.key, made) if all(m is not None for m in made) else self._by_blocks(nodes)

    def _program(self, nodes: Sequence[Node]) -> tuple[DataFrame, str | None, _Program]:
        """The input frame (key, s0, s1, ..) and the steps that give `nodes` from its blocks."""
        f = self.frame(*nodes)
        inputs: list[Column] = []
        slices: list[tuple[int, int]] = []
        steps: list[tuple[Callable, tuple]] = []
        at: dict[str, tuple[str, int]] = {}

        def visit(x: Node) -> tuple[str, int]:
            while isinstance(x, n.Barrier) and x.sig not in f.leaves:
                x = x.origin[0]
            if x.sig not in at:
                e = None if any(isinstance(c, n.RowFilter) for c in x.walk()) else self.exprs(x, f)
                if e is not None:
                    slices.append((len(inputs), len(inputs) + len(e)))
                    inputs.extend(e)
                    at[x.sig] = ("in", len(slices) - 1)
                else:
                    if isinstance(x, n.RowFilter) and f.key is None:
                        raise ValueError("rows without a key have no ranges")
                    args = tuple(visit(c) for c in x.inputs())
                    steps.append((_on_blocks(x, self._shared), args))
                    at[x.sig] = ("step", len(steps) - 1)
            return at[x.sig]

        out = [visit(x) for x in nodes]
        number = lambda p: p[1] if p[0] == "in" else len(slices) + p[1]
        program = _Program(f.key is not None, tuple(slices), tuple((g, tuple(map(number, args))) for g, args in steps), tuple(map(number, out)))
        df = self._in_ranges(f, nodes, True).select(*([F.col(f.key).alias("key")] if f.key else []), *[e.alias(f"s{i}") for i, e in enumerate(inputs)])
        return df, f.key, program

    def _shared(self, local: np.ndarray) -> Callable:
        """A local factor on the workers; its size is checked."""
        if local.nbytes > self.plan.conf.broadcast_bytes:
            raise MemoryError(f"a local factor of {local.nbytes} bytes; use a distributed one (Matrix.from_local)")
        if local.nbytes < 1 << 16:
            return lambda: local
        sent = self.spark.sparkContext.broadcast(local)
        return lambda: sent.value

    def _by_blocks(self, nodes: Sequence[Node]) -> tuple[DataFrame, str | None, list[tuple[Column, ...]]]:
        df, key, program = self._program(nodes)
        widths = [x.ncol for x in nodes]
        out = ops.names(sum(widths))

        def run(batches):
            for b in batches:
                if b.num_rows:
                    got = program(b)
                    block = np.hstack([v[1] for v in got])
                    yield pa.RecordBatch.from_arrays([*([pa.array(got[0][0], b.schema.field("key").type)] if key else []), *(pa.array(np.ascontiguousarray(c)) for c in block.T)], names=[*(["key"] if key else []), *out])

        schema = T.StructType([*([df.schema["key"]] if key else []), *(T.StructField(c, T.DoubleType()) for c in out)])
        cols, ends = _cols(len(out)), np.cumsum([0, *widths])
        return df.mapInArrow(run, schema), "key" if key else None, [cols[lo:hi] for lo, hi in zip(ends, ends[1:])]

    def feed(self, a: Node, b: Node | None = None) -> tuple[DataFrame, ops.Reader]:
        """What a product reads: rows with both operands side by side, and the reader of its blocks. User code runs in
        the same Python step as the product."""
        nodes = [a] if b is None else [a, b]
        f = self.frame(*nodes)
        made = [self.exprs(x, f) for x in nodes]
        if all(m is not None for m in made):
            df = self._in_ranges(f, nodes, False).select(*[e.alias(f"{p}{i}") for p, m in zip("cd", made) for i, e in enumerate(m)])
            return df, ops.column_reader(ops.names(a.ncol), ops.names(b.ncol, "d") if b is not None else None)
        df, _, program = self._program(nodes)

        def read(batch):
            got = program(batch)
            left = np.ascontiguousarray(got[0][1].T)
            return left, np.ascontiguousarray(got[1][1].T) if len(got) > 1 else left

        return df, read

    def wide(self, x: Node, keyed: bool) -> DataFrame:
        df, key, (r,) = self.rows(x)
        return df.select(*([F.col(key).alias("key")] if keyed and key else []), *[e.alias(f"c{i}") for i, e in enumerate(r)])

    def keyed(self, x: Node) -> DataFrame:
        df = self.wide(x, True)
        if "key" not in df.columns:
            raise ValueError("this operator needs row keys")
        return df

    # -- products -----------------------------------------------------------------------------------------------------
    def gram_cells(self, x: n.SelfCross) -> DataFrame | None:
        plan = self.plan
        how, opts = (plan.self_cross, {"stripes": plan.stripes or 1}) if plan.self_cross else choose_self_cross(x.ncol, plan.conf, sparse(x.a))
        if sparse(x.a):
            cells = self.cells(x.a)
            return ops.cell_cross(cells, cells, symmetric=True)
        if how == "block_gram":
            return None
        if how in ("striped", "replicated"):
            df, read = self.feed(x.a)
            return ops.striped(df, x.ncol, opts["stripes"], how == "replicated", read, plan.conf.room, plan.conf.fan_in, plan.conf.partials)
        df = self.wide(x.a, False)
        if how == "codegen":
            return ops.codegen_gram(df, x.ncol)
        if how in ("row_outer", "symmetric"):
            return ops.row_outer(df, x.ncol, how == "symmetric")
        raise ValueError(how)

    def row_bound(self, x: Node) -> int | None:
        """The rows of a matrix whose source Catalyst estimates to be small, counted; None for what only a long scan tells."""
        df = self.wide(x, False)
        estimate = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        return df.count() if estimate <= 4 * self.plan.conf.broadcast_bytes else None

    def cross_feed(self, x: n.CrossProduct, how: str | None = None, lots: int | None = None) -> tuple[DataFrame, ops.Reader]:
        """Rows of both operands side by side: columns of one frame, or a join on the row keys."""
        a, b, plan = x.a, x.b, self.plan
        how = how or plan.cross or choose_cross(a, b, plan.conf, self.row_bound)
        if how == "colocated":
            if not aligned(a, b):
                raise ValueError("the operands are not partitioned alike")
            return self.feed(a, b)
        left, right = self._sides(x)
        if how in BROADCASTS:
            if (lots or self.lots(x, how)) > 1:
                raise MemoryError(f"the side to broadcast exceeds {plan.conf.broadcast_bytes} bytes")
            return self._broadcast_feed(x, how, left, right)
        if how == "repartition":
            k = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
            left, right = left.repartition(k, "key").hint("merge"), right.repartition(k, "key")
        elif how != "bucketed":
            raise ValueError(how)
        if plan.unique == "check":
            left, right = _unique(left), _unique(right)
        return left.join(right, "key").select(*ops.names(a.ncol), *ops.names(b.ncol, "d")), _side_by_side(x)

    def cross_feeds(self, x: n.CrossProduct) -> Iterator[tuple[DataFrame, ops.Reader, int]]:
        """`cross_feed`, and in how many pieces it comes: one, but of a broadcast whose side is over the bound a piece for each
        lot of keys, to be used up before the next one. Both sides are dealt to the lots once, checked there and written, so
        that each is read once more."""
        from .sources.io import dropped, keep

        plan = self.plan
        how = plan.cross or choose_cross(x.a, x.b, plan.conf, self.row_bound)
        lots = self.lots(x, how) if how in BROADCASTS else 1
        if lots == 1:
            yield *self.cross_feed(x, how, lots), lots
            return
        left, right = self._sides(x)
        key = left.select("key").union(right.select("key")).schema["key"].dataType  # keys of one type fall into one lot
        kept: list[DataFrame] = []
        try:
            for side in (left, right):
                dealt = side.withColumn("key", F.col("key").cast(key)).repartition(lots * LOT_TASKS, "key")
                kept.append(keep(_unique(dealt) if plan.unique == "check" else dealt, "lots"))
                _forget(self.spark)
            files = [_by_lot(df) for df in kept]
            for lot in sorted(files[0].keys() | files[1].keys()):
                sides = [self.spark.read.schema(df.schema).parquet(*f[lot]) if lot in f else df.limit(0) for df, f in zip(kept, files)]
                yield *self._broadcast_feed(x, how, *sides, True), lots
                _forget(self.spark)
        finally:
            for df in kept:
                dropped(df)

    def _sides(self, x: n.CrossProduct) -> tuple[DataFrame, DataFrame]:
        """Both operands with their row keys."""
        left, right = self.keyed(x.a), self.keyed(x.b).select("key", *[F.col(f"c{i}").alias(f"d{i}") for i in range(x.b.ncol)])
        if self.plan.missing == "error":
            lost = left.select("key").join(right.select("key"), "key", "left_anti").limit(1).count() + right.select("key").join(left.select("key"), "key", "left_anti").limit(1).count()
            if lost:
                raise ValueError("row keys of the operands differ")
        return left, right

    def lots(self, x: n.CrossProduct, how: str) -> int:
        """Into how many lots the side to broadcast is cut, each of about `broadcast_bytes` at most; text keys count as long
        as they are."""
        side, bound = x.b if how == "broadcast" else x.a, self.plan.conf.broadcast_bytes
        keys = self.keyed(side).select("key")
        text = isinstance(keys.schema["key"].dataType, (T.StringType, T.BinaryType))
        rows, octets = keys.agg(F.count(F.lit(1)), F.sum(F.octet_length("key")).cast("long") if text else F.lit(None)).first()
        if rows and 8 * (side.ncol + 1) > bound:
            raise MemoryError(f"a row of the side to broadcast exceeds {bound} bytes")
        return max(1, -(-(8 * rows * side.ncol + (octets or 0 if text else 8 * rows)) // bound))

    def _broadcast_feed(self, x: n.CrossProduct, how: str, left: DataFrame, right: DataFrame, checked: bool = False) -> tuple[DataFrame, ops.Reader]:
        small, large = (right, left) if how == "broadcast" else (left, right)
        if self.plan.unique == "check" and not checked:
            keys = small.select("key")
            for k in (keys, large.select("key").join(F.broadcast(keys.distinct()), "key", "left_semi")):
                if k.groupBy("key").count().where("count > 1").limit(1).count():
                    raise ValueError("row keys repeat")
        return large.join(F.broadcast(small), "key").select(*ops.names(x.a.ncol), *ops.names(x.b.ncol, "d")), _side_by_side(x)

    def cross(self, x: n.CrossProduct) -> np.ndarray:
        plan, out = self.plan, np.zeros((x.a.ncol, x.b.ncol))
        for df, read, _ in self.cross_feeds(x):
            out += ops.block_cross(df, read, x.a.ncol, x.b.ncol, plan.combine, plan.conf.fan_in, plan.col_ranges, plan.conf.partials)
        return out

    def striped_cross(self, x: n.CrossProduct) -> DataFrame:
        """Cross product cells, none on the driver; those of several lots are written and added up."""
        from .sources.io import keep

        conf, made = self.plan.conf, []
        k = max(self.plan.col_ranges, -(-x.a.ncol * x.b.ncol * 8 // conf.room))
        for df, read, lots in self.cross_feeds(x):
            cells = ops.striped_cross(df, read, x.a.ncol, x.b.ncol, k, conf.room, conf.fan_in, conf.partials)
            made.append(keep(cells, "lot-cells") if lots > 1 else cells)
        return made[0] if len(made) == 1 else reduce(DataFrame.unionByName, made).groupBy("i", "j").agg(F.sum("v").alias("v"))

    def by_row_blocks(self, x: n.Product) -> bool:
        """Whether a product with a flip that is carried out can be made in blocks of rows: operands over one frame and a
        result for the driver. Cells would take the inner index with each, three times through an exchange."""
        plan = self.plan
        tall = plan.flip == "materialized" and plan.product == "cell_join" and isinstance(x.a, n.Transpose) and not sparse(x.a) and not sparse(x.b)
        return tall and aligned(x.a.a, x.b) and x.a.a.ncol * x.b.ncol * 8 <= plan.conf.driver_bytes

    def flipped_product(self, x: n.Product) -> np.ndarray:
        from .sources.io import dropped, keep

        a, b, conf = x.a.a, x.b, self.plan.conf
        same = a.sig == b.sig
        df, read = self.feed(a) if same else self.feed(a, b)
        rows = max(1, min(ops.ROWS, conf.room // (16 * (a.ncol + b.ncol))))
        blocks = keep(ops.blocks_of(df, read, same, rows), "blocks")
        try:
            return ops.block_product(ops.flip_blocks(blocks), blocks, a.ncol, b.ncol, self.plan.combine, conf.fan_in)
        finally:
            dropped(blocks)

    def local(self, x: Node) -> np.ndarray:
        plan = self.plan
        if isinstance(x, n.Product) and self.by_row_blocks(x):
            return self.flipped_product(x)
        if isinstance(x, n.SelfCross) and not sparse(x.a):
            cells = self.gram_cells(x)
            if cells is None:
                df, read = self.feed(x.a)
                return ops.block_gram(df, x.ncol, plan.combine, plan.conf.fan_in, read, plan.conf.partials)
            return _dense(cells, x.ncol, x.ncol)
        if isinstance(x, n.BorderedGram):
            df, k = self.wide(x.a, False), x.a.ncol
            return ops.block_gram(df.withColumn(f"c{k}", F.lit(x.value)), k + 1, plan.combine, plan.conf.fan_in, most=plan.conf.partials)
        if isinstance(x, n.CrossProduct) and not (sparse(x.a) and sparse(x.b)):
            return self.cross(x)
        shape = self.shape(x)
        cells = self.cells(x).toArrow()
        i, j, v = (cells.column(c).to_numpy() for c in "ijv")
        out = np.zeros((max(shape[0] or 0, int(i.max()) + 1 if len(i) else 0), shape[1] or (int(j.max()) + 1 if len(j) else 0)))
        out[i, j] = v
        return out

    def shape(self, x: Node) -> tuple[int | None, int | None]:
        """Rows and columns of a result; rows of a row matrix are counted."""
        if isinstance(x, (n.SelfCross, n.BorderedGram)):
            return x.ncol, x.ncol
        if isinstance(x, n.CrossProduct):
            return x.a.ncol, x.ncol
        if isinstance(x, n.Transpose):
            r, c = self.shape(x.a)
            return c, r
        if isinstance(x, n.Product):
            return self.shape(x.a)[0], self.shape(x.b)[1]
        if isinstance(x, n.CrossRows):
            return self.shape(x.a)[0], self.shape(x.b)[0]
        if isinstance(x, n.CellSource):
            top = x.df.agg(F.max("i")).first()[0]
            return (0 if top is None else int(top) + 1), x.ncol
        return self.wide(x, False).count(), x.ncol

    def cells(self, x: Node) -> DataFrame:
        plan = self.plan
        if isinstance(x, n.CellSource):
            return x.df
        if isinstance(x, n.SelfCross):
            made = self.gram_cells(x)
            if made is not None:
                return made.withColumn("v", F.col("v") + 0.0)
        if isinstance(x, n.CrossProduct) and sparse(x.a) and sparse(x.b):
            return ops.cell_cross(self.cells(x.a), self.cells(x.b)).withColumn("v", F.col("v") + 0.0)
        if isinstance(x, n.CrossProduct) and x.a.ncol * x.b.ncol * 8 > plan.conf.driver_bytes:
            return self.striped_cross(x)
        if isinstance(x, (n.SelfCross, n.CrossProduct, n.BorderedGram)):
            if x.ncol * (self.shape(x)[0] or 0) * 8 > plan.conf.driver_bytes:
                raise MemoryError(f"{x.ncol} columns exceed {plan.conf.driver_bytes} bytes on the driver; use stripes")
            return ops.local_cells(self.spark, self.local(x))
        if isinstance(x, n.Elementwise) and sparse(x):
            if x.op not in "+-":
                raise ValueError("cells are added or taken away; other operators would fill absent cells")
            return ops.cell_add(self.cells(x.a), self.cells(x.b), ARITH[x.op])
        if isinstance(x, n.Transpose):
            return ops.flip(self.cells(x.a), plan.flip == "materialized")
        if isinstance(x, n.CrossRows):
            return ops.cell_product(self.cells(x.a), ops.flip(self.cells(x.b)))
        if isinstance(x, n.Product):
            if self.by_row_blocks(x):
                return ops.local_cells(self.spark, self.flipped_product(x))
            a, b = self.cells(x.a), self.cells(x.b)
            if plan.product == "tile_join":
                return ops.from_tiles(ops.tile_product(ops.to_tiles(a), ops.to_tiles(b)))
            return ops.cell_product(a, b)
        return ops.cells_of(self.keyed(x), x.ncol).withColumn("v", F.col("v") + 0.0)


def _cols(k: int, prefix: str = "c") -> tuple[Column, ...]:
    return tuple(map(F.col, ops.names(k, prefix)))


def _beside(x: Node, a: tuple[Column, ...], b: tuple[Column, ...]) -> tuple[Column, ...]:
    if isinstance(x, n.AppendCols):
        return (*a, *b)
    if isinstance(x, n.RowScale):
        return tuple(e * b[0] for e in a)
    return tuple(ARITH[x.op](p, q) for p, q in zip(a, b, strict=True))


def _deep_leaves(x: Node) -> list[Node]:
    """Leaves below barriers that carry their sources."""
    return [d for c in leaves(x) for d in (_deep_leaves(c.origin[0]) if isinstance(c, n.Barrier) and c.carried else [c])]


def _side_by_side(x: n.CrossProduct) -> ops.Reader:
    return ops.column_reader(ops.names(x.a.ncol), ops.names(x.b.ncol, "d"))


def _by_lot(kept: DataFrame) -> dict[int, list[str]]:
    """The files of a written frame by lot: those of LOT_TASKS tasks."""
    out: dict[int, list[str]] = {}
    for f in kept.inputFiles():
        out.setdefault(int(re.search(r"part-(\d+)", f.rsplit("/", 1)[1])[1]) // LOT_TASKS, []).append(f)
    return out


def _forget(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files and broadcasts that nothing refers to any more; else that waits for the driver's
    next collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def _unique(rows: DataFrame) -> DataFrame:
    """The rows, failing on a repeated or a null key. The window shares the exchange and the sort of a join on the key."""
    count = F.count(F.lit(1)).over(Window.partitionBy("key"))
    bad = F.raise_error(F.lit("row keys repeat or are null, so rows can't be paired by them")).cast("boolean")
    return rows.withColumn("__n", count).where(F.when((F.col("__n") > 1) | F.col("key").isNull(), bad).otherwise(True)).drop("__n")


def _dense(cells: DataFrame, rows: int, cols: int) -> np.ndarray:
    t, out = cells.toArrow(), np.zeros((rows, cols))
    out[t.column("i").to_numpy(), t.column("j").to_numpy()] = t.column("v").to_numpy()
    return out


def evaluate_together(grams: Sequence[Matrix], plan: Plan | None = None) -> list[np.ndarray]:
    """Products X'Y of one layout in a single scan: the self-cross of all their columns side by side, then slices.

    An optimiser that sees one barrier at a time cannot share this work; here all roots are given at once."""
    plan = plan or Plan()
    done = [rewrite(g.node, plan.rules) for g in grams]
    parts: dict[str, tuple[int, Node]] = {}
    whole: Node | None = None

    def place(x: Node) -> int:
        nonlocal whole
        if x.sig not in parts:
            parts[x.sig] = (whole.ncol if whole is not None else 0, x)
            whole = x if whole is None else n.AppendCols(whole, x)
        return parts[x.sig][0]

    spans = []
    for x in done:
        a, b = (x.a, x.a) if isinstance(x, n.SelfCross) else (x.a, x.b)
        if not aligned(a, done[0].a) or not aligned(b, a):
            raise ValueError("the products do not share one layout")
        spans.append((place(a), a.ncol, place(b), b.ncol))
    full = Matrix(n.SelfCross(whole), grams[0].spark).collect(plan)
    return [full[i : i + p, j : j + q] for i, p, j, q in spans]


def local_backend(x: Node) -> np.ndarray:
    """The same expressions on numpy: the in-core reference and the tests' brute force. Rows are taken in key order."""
    if isinstance(x, n.Source):
        df = x.df.orderBy(x.key) if x.key else x.df
        return np.array([list(r) for r in df.select(*[e.alias(f"c{i}") for i, e in enumerate(x.exprs)]).collect()], float).reshape(-1, x.ncol)
    if isinstance(x, n.CellSource):
        got = x.df.toPandas()
        out = np.zeros((int(got.i.max()) + 1, x.ncol))
        out[got.i, got.j] = got.v
        return out
    v = [local_backend(c) for c in x.inputs()]
    if isinstance(x, n.Barrier):
        return v[0]
    if isinstance(x, n.Columns):
        return v[0][:, list(x.picked)]
    if isinstance(x, n.AppendConst):
        return np.hstack([v[0], np.full((len(v[0]), 1), x.value)])
    if isinstance(x, n.AppendCols):
        return np.hstack(v)
    if isinstance(x, n.Stack):
        return np.vstack(v)
    if isinstance(x, n.Scalar):
        return ARITH[x.op](x.value, v[0]) if x.flipped else ARITH[x.op](v[0], x.value)
    if isinstance(x, n.Apply):
        return {"relu": lambda a: np.maximum(a, 0)}.get(x.fn, getattr(np, x.fn, None))(v[0])
    if isinstance(x, n.Elementwise):
        return ARITH[x.op](*v)
    if isinstance(x, n.TimesLocal):
        return v[0] @ x.local
    if isinstance(x, n.ColScale):
        return v[0] * x.diag
    if isinstance(x, n.RowScale):
        return v[0] * v[1]
    if isinstance(x, n.MapBlock):
        return np.asarray(x.fn(None, v[0]))
    if isinstance(x, n.Transpose):
        return v[0].T
    if isinstance(x, n.Product):
        return v[0] @ v[1]
    if isinstance(x, n.CrossProduct):
        return v[0].T @ v[1]
    if isinstance(x, n.SelfCross):
        return v[0].T @ v[0]
    if isinstance(x, n.BorderedGram):
        a = np.hstack([v[0], np.full((len(v[0]), 1), x.value)])
        return a.T @ a
    if isinstance(x, n.CrossRows):
        return v[0] @ v[1].T
    raise TypeError(type(x))
