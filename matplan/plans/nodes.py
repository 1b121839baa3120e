"""The deferred expression DAG. Nodes are immutable; `sig` is structural, so equal expressions are the same matrix."""

from __future__ import annotations

import hashlib
import weakref
from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import count

import numpy as np
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_ids = count()
_fns: weakref.WeakKeyDictionary = weakref.WeakKeyDictionary()
_fixed: dict[int, tuple] = {}
_seen: dict[tuple, list] = {}


def number_of(fn: Callable) -> int:
    """The same number for the same function object as long as it lives, never given again."""
    try:
        return _fns.setdefault(fn, next(_ids))
    except TypeError:  # no weak references to it: kept, so that its id can't be given again
        return _fixed.setdefault(id(fn), (fn, next(_ids)))[1]


def digest(a: np.ndarray) -> str:
    return hashlib.sha1(np.ascontiguousarray(a).tobytes()).hexdigest()


@dataclass(frozen=True, eq=False)
class Node:
    def inputs(self) -> tuple["Node", ...]:
        return tuple(v for v in vars(self).values() if isinstance(v, Node))

    def detail(self) -> str:
        return ""

    @property
    def sig(self) -> str:
        return f"{type(self).__name__}[{self.detail()}]({','.join(c.sig for c in self.inputs())})"

    @property
    def ncol(self) -> int | None:
        return None

    def with_inputs(self, new: tuple["Node", ...]) -> "Node":
        fields, it = dict(vars(self)), iter(new)
        return type(self)(**{k: next(it) if isinstance(v, Node) else v for k, v in fields.items()})

    def walk(self):
        yield self
        for c in self.inputs():
            yield from c.walk()

    def size(self) -> int:
        """Operators in the tree, sources not counted."""
        return sum(not isinstance(n, Source) for n in self.walk())

    def show(self) -> str:
        inner = ", ".join(c.show() for c in self.inputs())
        return type(self).__name__ + (f"({inner})" if inner else "")


@dataclass(frozen=True, eq=False)
class Source(Node):
    """Rows of a DataFrame: a key column (or none) and numeric columns given as expressions over it."""

    df: DataFrame
    key: str | None
    exprs: tuple[Column, ...]
    token: str  # identity of the partitioning
    name: str
    base: str  # identity of the rows: sources of one base are columns of one frame
    spec: str | None = None  # bucketing of the table, where it has one

    def detail(self):
        return self.name

    @property
    def ncol(self):
        return len(self.exprs)


def source(df: DataFrame, key: str | None, exprs, token: str | None = None, spec: str | None = None) -> Source:
    """A source node. Handles that Catalyst finds semantically equal share one base, and one name if their columns agree
    too, so that two readings of a table are recognised as the same rows and the same matrix."""
    exprs, n, sc = tuple(exprs), next(_ids), df.sparkSession.sparkContext
    if token is not None:
        return Source(df, key, exprs, token, f"source{n}", f"base{n}", spec)
    files = df._jdf.inputFiles()
    files = (len(files), files[0], files[-1]) if len(files) else ()  # a table written again has other files
    place = (sc.applicationId, df.semanticHash(), files, key)
    alike = [s for s in (r() for r in _seen.get(place, [])) if s is not None and s.df.sameSemantics(df)]
    made = Source(df, key, exprs, f"layout{n}", f"source{n}", f"base{n}", spec)
    for s in alike:
        try:
            mine = s.df.select(*exprs)
        except AnalysisException:  # columns bound to the other handle
            continue
        name = next((t.name for t in alike if t.base == s.base and len(t.exprs) == len(exprs) and t.df.select(*t.exprs).sameSemantics(mine)), f"source{n}")
        made = Source(s.df, key, exprs, s.token, name, s.base, s.spec)
        break
    _seen[place] = [*(r for r in _seen.get(place, []) if r() is not None), weakref.ref(made)]
    return made


@dataclass(frozen=True, eq=False)
class CellSource(Node):
    """A sparse matrix: rows (i, j, v) of its cells; absent cells are zero. `i` and `j` may be of any type."""

    df: DataFrame
    cols: int | None
    name: str

    def detail(self):
        return self.name

    @property
    def ncol(self):
        return self.cols


def cell_source(df: DataFrame, cols: int | None = None) -> CellSource:
    return CellSource(df.select("i", "j", F.col("v").cast("double").alias("v")), cols, f"cells{next(_ids)}")


@dataclass(frozen=True, eq=False)
class Columns(Node):
    a: Node
    picked: tuple[int, ...]

    def detail(self):
        return str(self.picked)

    @property
    def ncol(self):
        return len(self.picked)


@dataclass(frozen=True, eq=False)
class AppendConst(Node):
    a: Node
    value: float

    def detail(self):
        return str(self.value)

    @property
    def ncol(self):
        return self.a.ncol + 1


@dataclass(frozen=True, eq=False)
class AppendCols(Node):
    a: Node
    b: Node

    @property
    def ncol(self):
        return self.a.ncol + self.b.ncol


@dataclass(frozen=True, eq=False)
class Scalar(Node):
    """`a op value`, or `value op a` if `flipped`."""

    a: Node
    op: str
    value: float
    flipped: bool = False

    def detail(self):
        return f"{self.op}{self.value}{self.flipped}"

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class Apply(Node):
    """An elementwise built-in function by name."""

    a: Node
    fn: str

    def detail(self):
        return self.fn

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class Elementwise(Node):
    a: Node
    b: Node
    op: str

    def detail(self):
        return self.op

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class RowFilter(Node):
    a: Node
    lo: int | None
    hi: int | None

    def detail(self):
        return f"{self.lo}:{self.hi}"

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class Stack(Node):
    a: Node
    b: Node

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class MapBlock(Node):
    """User code on blocks: fn(keys, array) -> array of as many rows."""

    a: Node
    fn: Callable[[np.ndarray | None, np.ndarray], np.ndarray]
    out_cols: int
    keeps_layout: bool = True

    def detail(self):
        return f"{number_of(self.fn)}"

    @property
    def ncol(self):
        return self.out_cols


@dataclass(frozen=True, eq=False)
class TimesLocal(Node):
    """A (distributed) @ local."""

    a: Node
    local: np.ndarray

    def detail(self):
        return f"{self.local.shape}{digest(self.local)}"

    @property
    def ncol(self):
        return self.local.shape[1]


@dataclass(frozen=True, eq=False)
class ColScale(Node):
    a: Node
    diag: np.ndarray

    def detail(self):
        return digest(self.diag)

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class RowScale(Node):
    """Rows times column `by` of a matrix of the same layout: a distributed diagonal on the left."""

    a: Node
    by: Node

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class Barrier(Node):
    """Kept rows `a`, of what `origin` (one node, out of the tree's sight) was. `carried`: by source name, the kept
    frame's columns of that source, from which siblings of the same rows are read."""

    a: Node
    hint: str
    origin: tuple[Node, ...] = ()
    carried: dict[str, tuple[str, ...]] = field(default_factory=dict)

    def detail(self):
        return self.hint

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class Transpose(Node):
    a: Node


@dataclass(frozen=True, eq=False)
class Product(Node):
    a: Node
    b: Node

    @property
    def ncol(self):
        return self.b.ncol


@dataclass(frozen=True, eq=False)
class CrossProduct(Node):
    """A transposed, times B."""

    a: Node
    b: Node

    @property
    def ncol(self):
        return self.b.ncol


@dataclass(frozen=True, eq=False)
class SelfCross(Node):
    """A transposed, times A."""

    a: Node

    @property
    def ncol(self):
        return self.a.ncol


@dataclass(frozen=True, eq=False)
class BorderedGram(Node):
    """The self-cross of A with a constant column, from A's own, its column sums and its row count."""

    a: Node
    value: float

    def detail(self):
        return str(self.value)

    @property
    def ncol(self):
        return self.a.ncol + 1


@dataclass(frozen=True, eq=False)
class CrossRows(Node):
    """A times B transposed."""

    a: Node
    b: Node
