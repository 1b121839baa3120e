"""Choice of physical operators from structure, dimensions and partitioning. The bounds are parameters."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from . import nodes as n
from .nodes import Node

PRODUCTS = (n.SelfCross, n.CrossProduct, n.Product, n.BorderedGram)
ROW_WISE = (n.Columns, n.AppendConst, n.Scalar, n.Apply, n.TimesLocal, n.ColScale, n.RowFilter)
BESIDE = (n.AppendCols, n.Elementwise, n.RowScale)


@dataclass(frozen=True)
class Conf:
    cores: int = 8
    task_bytes: int = 2 << 30  # memory of the Python workers of one machine
    driver_bytes: int = 1 << 30  # of one result on the driver
    codegen_cols: int = 6
    share: float = 0.3
    fan_in: int = 256
    broadcast_bytes: int = 64 << 20
    partials: int = 4096  # tasks that give partial products
    use_layout: bool = True

    @property
    def room(self) -> int:
        """Bytes of partial results that one task may hold."""
        return int(self.share * self.task_bytes / self.cores)


def triangle_bytes(cols: int) -> int:
    return cols * (cols + 1) // 2 * 8


def fits_local_gram(cols: int, cores: int, memory: int, share: float = 1.0) -> bool:
    """Whether every task of a worker can hold an upper triangle."""
    return cores * triangle_bytes(cols) <= share * memory


def stripes_for(cols: int, conf: Conf) -> int:
    """Least number of column stripes whose partial products fit a task."""
    return max(1, min(cols, int(-(-cols * cols * 8 // max(8 * cols, conf.room)))))


def place(x: Node) -> tuple[str, str] | None:
    """(layout, base) of a row matrix: two of one layout have the same rows in the same places, and two of one base are
    read from one frame. Results with new rows have places of their own; None for what has no row form."""
    if isinstance(x, n.Source):
        return x.token, x.base
    if isinstance(x, n.Barrier):
        return place(x.origin[0]) if x.carried else place(x.a)
    if isinstance(x, ROW_WISE) or isinstance(x, n.MapBlock) and x.keeps_layout:
        inner = place(x.a)
        return (f"{inner[0]}|{x.lo}:{x.hi}", inner[1]) if inner and isinstance(x, n.RowFilter) else inner
    if isinstance(x, BESIDE):
        a, b = map(place, x.inputs())
        return a if a == b else (f"join[{x.sig}]",) * 2
    if isinstance(x, (n.Stack, n.MapBlock, *PRODUCTS)):
        return (f"rows[{x.sig}]",) * 2
    return None


def layout(x: Node) -> str | None:
    """Partition identity of a row matrix."""
    at = place(x)
    return at and at[0]


def same_layout(a: Node, b: Node) -> bool:
    return layout(a) is not None and layout(a) == layout(b)


def aligned(a: Node, b: Node) -> bool:
    """Whether both are columns over one frame, so that their rows meet without a join."""
    return place(a) is not None and place(a) == place(b)


def leaves(x: Node) -> list[Node]:
    """The nodes whose rows `x` is read from, row by row."""
    if isinstance(x, ROW_WISE) or isinstance(x, n.MapBlock) and x.keeps_layout:
        return leaves(x.a)
    if isinstance(x, BESIDE) and aligned(*x.inputs()):
        return [leaf for c in x.inputs() for leaf in leaves(c)]
    return [x]


def bucketing(x: Node) -> str | None:
    """The bucket specification of the rows of `x`, from the table they are read from."""
    found = {s.spec if isinstance(s, n.Source) else None for s in leaves(x)}
    return found.pop() if len(found) == 1 and not any(isinstance(c, n.MapBlock) for c in x.walk()) else None


def sparse(x: Node) -> bool:
    """Whether the matrix comes as cells: a special structure."""
    return isinstance(x, n.CellSource) or isinstance(x, n.Transpose) and sparse(x.a) or isinstance(x, n.Elementwise) and all(map(sparse, x.inputs()))


def choose_self_cross(cols: int, conf: Conf, sparse: bool = False) -> tuple[str, dict]:
    if sparse:
        return "row_outer", {}
    if cols <= conf.codegen_cols:
        return "codegen", {}
    if fits_local_gram(cols, conf.cores, conf.task_bytes, conf.share) and cols * cols * 8 <= conf.driver_bytes:
        return "block_gram", {}
    return "striped", {"stripes": stripes_for(cols, conf)}


def choose_cross(a: Node, b: Node, conf: Conf, rows: Callable[[Node], int | None] | None = None) -> str:
    """"colocated" for columns of one frame, "bucketed" for tables of one bucket specification, "broadcast" for the side
    whose rows are few, else "repartition". `rows` (a bound of a side's rows, or None where only a scan could tell) is
    asked for only when no layout helps."""
    if sparse(a) and sparse(b):
        return "cell_join"
    if conf.use_layout and aligned(a, b):
        return "colocated"
    if conf.use_layout and bucketing(a) is not None and bucketing(a) == bucketing(b):
        return "bucketed"
    for side, how in ((b, "broadcast"), (a, "broadcast_left")):
        k = rows(side) if rows else None
        if k is not None and k * (side.ncol + 1) * 8 <= conf.broadcast_bytes:
            return how
    return "repartition"
