"""Physical operators for products. Row matrices come as WIDE frames: numeric columns c0.. and, where needed, `key`.

Dense partial results travel as (part, stripe, payload) rows, payload being little-endian doubles of a range of columns.
"""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ROWS = 16_384  # rows multiplied at a time
ROW_CELLS = 4096  # cells of a sparse row that stay together
GROUP_BYTES = 256 << 20  # of payloads added in one task
PARTIAL = pa.schema([("part", pa.int64()), ("stripe", pa.int32()), ("payload", pa.binary())])
BLOCKS = pa.schema([("block", pa.int64()), ("n", pa.int32()), ("x", pa.list_(pa.binary())), ("y", pa.list_(pa.binary()))])
_PARTITIONS = re.compile(r"Exchange \w+[pP]artitioning\((?:.*?, )?(\d+)\)")
#: Gives both operands of a batch as arrays of (columns, rows).
Reader = Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray]]


def names(n: int, prefix: str = "c") -> list[str]:
    return [f"{prefix}{i}" for i in range(n)]


def _array(batch: pa.RecordBatch, cols: list[str]) -> np.ndarray:
    """Columns as an array of (columns, rows)."""
    return np.array([batch.column(c).to_numpy(zero_copy_only=False) for c in cols], float)


def column_reader(left: list[str], right: list[str] | None = None, weight: str | None = None) -> Reader:
    """Reads the operands off named columns; without `right` both are the same matrix."""

    def read(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        a = _array(batch, left)
        b = a if right is None or right == left else _array(batch, right)
        return (a * batch.column(weight).to_numpy(zero_copy_only=False) if weight else a), b

    return read


def ranges(n: int, parts: int) -> list[tuple[int, int]]:
    step = -(-n // max(1, parts))
    return [(lo, min(n, lo + step)) for lo in range(0, n, step)]


def partials(df: DataFrame, read: Reader, bounds: list[tuple[int, int]], symmetric: bool = False) -> DataFrame:
    """(part, stripe, payload): for each column range of the left operand, a task's left-transpose-times-right over all its
    rows: one payload per task and range, whatever the rows. `symmetric`: of a self-cross, right of the diagonal block only."""

    def fold(batches):
        totals: list = [None] * len(bounds)
        for batch in batches:
            for i in range(0, batch.num_rows, ROWS):
                a, b = read(batch.slice(i, ROWS))
                for s, (lo, hi) in enumerate(bounds):
                    got = a[lo:hi] @ (b[lo:] if symmetric else b).T
                    if totals[s] is None:
                        totals[s] = got
                    else:
                        totals[s] += got
        made = [s for s, t in enumerate(totals) if t is not None]
        for s in made:  # a payload at a time
            yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "stripe": [s], "payload": [totals[s].tobytes()]}, PARTIAL)

    return df.mapInArrow(fold, "part long, stripe int, payload binary")


def add_payloads(group: pa.Table) -> pa.Table:
    """The sum of a group's payloads, with compensation (Neumaier) for many levels of partial sums."""
    total = comp = None
    for x in group.column("payload"):
        v = np.frombuffer(x.as_py())
        if total is None:
            total, comp = v.copy(), np.zeros_like(v)
            continue
        new = total + v
        comp += np.where(np.abs(total) >= np.abs(v), (total - new) + v, (v - new) + total)
        total = new
    return pa.table({"part": group.column("part")[:1], "stripe": group.column("stripe")[:1], "payload": pa.array([(total + comp).tobytes()], pa.binary())})


def tasks_of(df: DataFrame) -> int:
    """A bound of the tasks of `df` without running any of its shuffles."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    if "Exchange" not in plan:
        return df.rdd.getNumPartitions()
    return max([int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *map(int, _PARTITIONS.findall(plan))])


def _fan(payload_bytes: int, fan_in: int) -> int:
    return max(2, min(fan_in, GROUP_BYTES // max(1, payload_bytes)))


def add_up(parts: DataFrame, tasks: int, payload_bytes: int, how: str = "auto", fan_in: int = 256, last: bool = False, merge=add_payloads) -> DataFrame:
    """Partial results summed (or merged otherwise) through a tree until few enough per stripe for one place; `last`:
    until one is left.

    A task adds at most `fan_in` payloads, fewer where they are large (GROUP_BYTES). "driver": no tree at all."""
    fan = _fan(payload_bytes, fan_in)
    again = how == "tree" or last
    while how != "driver" and (tasks > fan or again and tasks > 0):
        tasks = -(-tasks // fan)
        parts = parts.withColumn("part", F.pmod("part", F.lit(tasks))).groupBy("stripe", "part").applyInArrow(merge, "part long, stripe int, payload binary")
        again = last and tasks > 1
    return parts


def collect_stripes(parts: DataFrame, sizes: list[int], payloads: int = 256) -> list[np.ndarray]:
    """The stripes' sums on the driver, zeros where no row was. `payloads`: a bound of those of a stripe.

    All partial results are made in one job. What is more than GROUP_BYTES comes to the driver in lots of about so much,
    read from an exchange, as an iterator over the partial products themselves would run their tasks one after another."""
    parts, lots = parts.select("stripe", "payload"), -(-payloads * sum(sizes) * 8 // GROUP_BYTES)
    out = [np.zeros(k) for k in sizes]
    for r in parts.collect() if lots <= 1 else parts.repartition(lots).toLocalIterator():
        out[r.stripe] += np.frombuffer(r.payload)
    return out


def sum_on_driver(parts: DataFrame, tasks: int, sizes: list[int], how: str = "auto", fan_in: int = 256) -> list[np.ndarray]:
    """The sum of each stripe's payloads from `tasks` tasks, on the driver."""
    summed = add_up(parts, tasks, max(sizes) * 8, how, fan_in)
    return collect_stripes(summed, sizes, tasks if how == "driver" else min(tasks, _fan(max(sizes) * 8, fan_in)))


def fewer(df: DataFrame, tasks: int, most: int) -> tuple[DataFrame, int]:
    """At most `most` tasks, each with several splits, so that partial results stay few; no shuffle."""
    return (df.coalesce(most), most) if tasks > most else (df, tasks)


def _trapezoids(n: int, bounds: list[tuple[int, int]]) -> list[int]:
    return [(hi - lo) * (n - lo) for lo, hi in bounds]


def _mirrored(stripes: list[np.ndarray], bounds: list[tuple[int, int]], n: int) -> np.ndarray:
    out = np.zeros((n, n))
    for (lo, hi), v in zip(bounds, stripes, strict=True):
        out[lo:hi, lo:] = v.reshape(hi - lo, n - lo)
    upper = np.triu(out)
    return upper + np.triu(upper, 1).T


def block_gram(df: DataFrame, n: int, how: str = "auto", fan_in: int = 256, read: Reader | None = None, most: int = 4096) -> np.ndarray:
    """Self-cross by local Gram matrices; of many columns in eight ranges, so that little beyond the upper triangle is made
    or sent."""
    bounds = ranges(n, 8 if n > 128 else 1)
    df, tasks = fewer(df, tasks_of(df), most)
    parts = partials(df, read or column_reader(names(n)), bounds, True)
    return _mirrored(sum_on_driver(parts, tasks, _trapezoids(n, bounds), how, fan_in), bounds, n)


def block_cross(df: DataFrame, read: Reader, p: int, q: int, how: str = "auto", fan_in: int = 256, col_ranges: int = 1, most: int = 4096) -> np.ndarray:
    """Left (p columns) transposed times right (q columns), whose rows `read` gives side by side; all ranges in one pass."""
    bounds = ranges(p, col_ranges)
    df, tasks = fewer(df, tasks_of(df), most)
    sizes = [(hi - lo) * q for lo, hi in bounds]
    return np.concatenate([v.reshape(-1, q) for v in sum_on_driver(partials(df, read, bounds), tasks, sizes, how, fan_in)])


def _passes(bounds: list[tuple[int, int]], sizes: list[int], room: int) -> list[list[int]]:
    """Ranges that a task can sum at once."""
    out: list[list[int]] = []
    held = 0
    for s, k in enumerate(sizes):
        if not out or held + 8 * k > room:
            out, held = [*out, []], 0
        out[-1].append(s)
        held += 8 * k
    return out


def striped_partials(df: DataFrame, read: Reader, bounds: list[tuple[int, int]], sizes: list[int], room: int, symmetric: bool) -> DataFrame:
    """Partials of all ranges; the input is read again for each lot of ranges whose sums fit a task's `room`."""
    zeros = lambda it: (pa.RecordBatch.from_pydict({"part": [0], "stripe": [s], "payload": [bytes(8 * sizes[s])]}, PARTIAL) for b in it for s in b.column(0).to_pylist())
    out = df.sparkSession.range(0, len(bounds), 1, len(bounds)).mapInArrow(zeros, "part long, stripe int, payload binary")  # a matrix without rows
    for lot in _passes(bounds, sizes, room):
        one = partials(df, read, [bounds[s] for s in lot], symmetric).withColumn("stripe", F.element_at(F.lit(lot), F.col("stripe") + 1))
        out = out.unionByName(one)
    return out


def striped(df: DataFrame, n: int, stripes: int, replicate: bool = False, read: Reader | None = None, room: int = 1 << 62, fan_in: int = 256, most: int = 4096) -> DataFrame:
    """Self-cross cells in stripes of rows, never whole in one place: tasks sum their own rows first, so each gives one
    payload a stripe, and these meet in a tree. A lot of stripes that fits `room` shares a pass; `replicate`: a pass each."""
    bounds = ranges(n, stripes)
    df, tasks = fewer(df, tasks_of(df), most)
    sizes = _trapezoids(n, bounds)
    parts = striped_partials(df, read or column_reader(names(n)), bounds, sizes, 0 if replicate else room, True)

    def cells(batches):
        for batch in batches:
            for s, p in zip(batch.column("stripe").to_pylist(), batch.column("payload")):
                lo, hi = bounds[s]
                block = np.frombuffer(p.as_py()).reshape(hi - lo, n - lo)
                for r in range(hi - lo):
                    j = np.arange(lo + r, n)
                    v = block[r, r:]
                    i = np.full(len(j), lo + r)
                    yield pa.RecordBatch.from_pydict({"i": np.concatenate([i, j[1:]]).astype(np.int64), "j": np.concatenate([j, i[1:]]).astype(np.int32), "v": np.concatenate([v, v[1:]])})

    return add_up(parts, tasks, max(sizes) * 8, "tree", fan_in, last=True).mapInArrow(cells, "i long, j int, v double")


def striped_cross(df: DataFrame, read: Reader, p: int, q: int, col_ranges: int, room: int, fan_in: int = 256, most: int = 4096) -> DataFrame:
    """Cross product cells by column ranges of the left, none of them on the driver."""
    bounds = ranges(p, col_ranges)
    df, tasks = fewer(df, tasks_of(df), most)
    sizes = [(hi - lo) * q for lo, hi in bounds]
    parts = striped_partials(df, read, bounds, sizes, room, False)

    def cells(batches):
        for batch in batches:
            for s, x in zip(batch.column("stripe").to_pylist(), batch.column("payload")):
                lo, hi = bounds[s]
                block = np.frombuffer(x.as_py()).reshape(hi - lo, q)
                for r in range(hi - lo):
                    yield pa.RecordBatch.from_pydict({"i": np.full(q, lo + r, np.int64), "j": np.arange(q, dtype=np.int32), "v": block[r]})

    return add_up(parts, tasks, max(sizes) * 8, "tree", fan_in, last=True).mapInArrow(cells, "i long, j int, v double")


def cells_of(df: DataFrame, n: int, prefix: str = "c", key: str = "key") -> DataFrame:
    """WIDE to CELL: (i = key, j, v)."""
    return df.select(F.col(key).alias("i"), F.posexplode(F.array(*names(n, prefix))).alias("j", "v"))


def row_outer(df: DataFrame, n: int, symmetric: bool = False) -> DataFrame:
    """Self-cross cells by outer products of rows, summed with map-side combining."""
    one = df.select(F.array(*names(n)).alias("r")).select("r", F.posexplode("r").alias("i", "a"))
    two = one.select("i", "a", F.posexplode("r").alias("j", "b"))
    if symmetric:
        two = two.where("i <= j")
    out = two.groupBy("i", "j").agg(F.sum(F.col("a") * F.col("b")).alias("v"))
    if symmetric:
        out = out.unionByName(out.where("i <> j").select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    return out.select(F.col("i").cast("long").alias("i"), F.col("j").cast("int").alias("j"), "v")


def codegen_gram(df: DataFrame, n: int) -> DataFrame:
    """Self-cross cells as n(n+1)/2 sums in one aggregate; few columns only."""
    pairs = [(i, j) for i in range(n) for j in range(i, n)]
    one = df.agg(*[F.sum(F.col(f"c{i}") * F.col(f"c{j}")).alias(f"g{i}_{j}") for i, j in pairs])
    both = [F.struct(F.lit(a).cast("long").alias("i"), F.lit(b).alias("j"), F.col(f"g{min(a, b)}_{max(a, b)}").alias("v")) for a in range(n) for b in range(n)]
    return one.select(F.inline(F.array(*both)))


def cell_product(a: DataFrame, b: DataFrame) -> DataFrame:
    """General product of CELL matrices, joined on the inner index."""
    x, y = a.select("i", F.col("j").alias("k"), F.col("v").alias("x")), b.select(F.col("i").alias("k"), "j", F.col("v").alias("y"))
    return x.join(y, "k").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("v"))


def flip(cells: DataFrame, materialized: bool = False) -> DataFrame:
    """Transposed cells: a renaming; `materialized` also sends them to the tasks of their new rows."""
    j = F.col("j").cast("long") if cells.schema["j"].dataType.simpleString() == "int" else F.col("j")
    out = cells.select(j.alias("i"), F.col("i").alias("j"), "v")
    return out.repartition("i") if materialized else out


def blocks_of(df: DataFrame, read: Reader, same: bool, rows: int = ROWS) -> DataFrame:
    """Both operands of a product in numbered blocks of at most `rows` rows: (block, n, x, y), compressed doubles column by
    column; `same`: the right operand is the left one, so that y is null. To be written before it is used, as the numbers
    are those of this run."""

    def pack(batches):
        seq, part = 0, TaskContext.get().partitionId()
        for batch in batches:
            for i in range(0, batch.num_rows, rows):
                a, b = read(batch.slice(i, rows))
                x, y = _packed(a), None if same else _packed(b)
                yield pa.RecordBatch.from_pydict({"block": [part << 40 | seq], "n": [a.shape[1]], "x": [x], "y": [y]}, BLOCKS)
                seq += 1

    return df.mapInArrow(pack, "block long, n int, x array<binary>, y array<binary>")


def _packed(a: np.ndarray) -> list[bytes]:
    return [pa.compress(np.ascontiguousarray(c).tobytes(), codec="zstd", asbytes=True) for c in a]


def _unpacked(columns: list[bytes], n: int) -> np.ndarray:
    return np.array([np.frombuffer(pa.decompress(c, 8 * n, codec="zstd")) for c in columns])


def flip_blocks(blocks: DataFrame) -> DataFrame:
    """The left operand's blocks as pieces of its transpose (i, block, n, x), sent to the tasks of their new rows."""
    return blocks.select("block", "n", F.posexplode("x").alias("i", "x")).repartition("i")


def block_product(flipped: DataFrame, blocks: DataFrame, p: int, q: int, how: str = "auto", fan_in: int = 256) -> np.ndarray:
    """General product of a flipped matrix (p rows) and one of q columns: pieces and blocks are joined on the inner index, the
    block; a task sums what it multiplies."""

    def multiply(pieces: pa.Table, block: pa.Table) -> pa.Table:
        total = np.zeros((p, q))
        if pieces.num_rows:
            n = pieces.column("n")[0].as_py()
            right = _unpacked(block.column("y")[0].as_py(), n)
            total[pieces.column("i").to_numpy()] = _unpacked(pieces.column("x").to_pylist(), n) @ right.T
        return pa.table({"payload": pa.array([total.tobytes()], pa.binary())})

    def fold(batches):
        total = None
        for batch in batches:
            for x in batch.column("payload"):
                got = np.frombuffer(x.as_py())
                total = got.copy() if total is None else total + got
        if total is not None:
            yield pa.RecordBatch.from_pydict({"part": [TaskContext.get().partitionId()], "stripe": [0], "payload": [total.tobytes()]}, PARTIAL)

    right = blocks.select("block", F.coalesce("y", "x").alias("y"))
    made = flipped.groupBy("block").cogroup(right.groupBy("block")).applyInArrow(multiply, "payload binary")
    parts = made.mapInArrow(fold, "part long, stripe int, payload binary")
    return sum_on_driver(parts, tasks_of(parts), [p * q], how, fan_in)[0].reshape(p, q)


def to_tiles(cells: DataFrame, side: int = 256) -> DataFrame:
    """CELL to TILE: (bi, bj, payload), dense square tiles of `side`."""

    def pack(table: pa.Table) -> pa.Table:
        t = np.zeros((side, side))
        t[table.column("i").to_numpy() % side, table.column("j").to_numpy() % side] = table.column("v").to_numpy()
        return pa.table({"bi": table.column("bi")[:1], "bj": table.column("bj")[:1], "payload": pa.array([t.tobytes()], pa.binary())})

    at = cells.select("i", F.col("j").cast("long").alias("j"), "v", F.floor(F.col("i") / side).cast("int").alias("bi"), F.floor(F.col("j") / side).cast("int").alias("bj"))
    return at.groupBy("bi", "bj").applyInArrow(pack, "bi int, bj int, payload binary")


def tile_product(a: DataFrame, b: DataFrame, side: int = 256) -> DataFrame:
    """Product of TILE matrices: join on the inner tile, multiply, add; neither result side meets the driver."""
    pairs = a.select("bi", F.col("bj").alias("k"), F.col("payload").alias("x")).join(b.select(F.col("bi").alias("k"), "bj", F.col("payload").alias("y")), "k")

    def multiply(batches):
        for batch in batches:
            out = [(np.frombuffer(x.as_py()).reshape(side, side) @ np.frombuffer(y.as_py()).reshape(side, side)).tobytes() for x, y in zip(batch.column("x"), batch.column("y"))]
            yield pa.RecordBatch.from_arrays([batch.column("bi"), batch.column("bj"), pa.array(out, pa.binary())], names=["bi", "bj", "payload"])

    def add(table: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(x.as_py()) for x in table.column("payload"))
        return pa.table({"bi": table.column("bi")[:1], "bj": table.column("bj")[:1], "payload": pa.array([total.tobytes()], pa.binary())})

    return pairs.select("bi", "bj", "x", "y").mapInArrow(multiply, "bi int, bj int, payload binary").groupBy("bi", "bj").applyInArrow(add, "bi int, bj int, payload binary")


def from_tiles(tiles: DataFrame, side: int = 256) -> DataFrame:
    """TILE to CELL, zeros left out."""

    def unpack(batches):
        for batch in batches:
            for bi, bj, p in zip(batch.column("bi").to_pylist(), batch.column("bj").to_pylist(), batch.column("payload")):
                t = np.frombuffer(p.as_py()).reshape(side, side)
                i, j = np.nonzero(t)
                yield pa.RecordBatch.from_pydict({"i": i + bi * side, "j": (j + bj * side).astype(np.int32), "v": t[i, j]})

    return tiles.mapInArrow(unpack, "i long, j int, v double")


def _dealt(cells: DataFrame, sizes: DataFrame, mine: str, other: str, j: str, v: str) -> DataFrame:
    """Cells with the chunk they fall into and one copy for each chunk of the other side; long rows only have several."""
    s = F.coalesce("chunks", F.lit(1))
    dealt = cells.join(sizes, "i", "left").select("i", F.col("j").alias(j), F.col("v").alias(v), s.alias("s"))
    return dealt.select("i", F.pmod(F.xxhash64(j), "s").alias(mine), j, v, F.explode(F.sequence(F.lit(0).cast("long"), F.col("s") - 1)).alias(other))


def cell_cross(a: DataFrame, b: DataFrame, symmetric: bool = False, row_cells: int = ROW_CELLS) -> DataFrame:
    """A transposed, times B, for CELL matrices of the same rows: the pairs of cells of a row, summed by their columns.

    A row of over `row_cells` cells on either side is dealt by chunks of both, so that no task has more than about
    row_cells^2 of its pairs. `symmetric`: A is B; only half of the pairs are made."""
    sizes = a.select("i").union(b.select("i")).groupBy("i").agg(F.count("*").alias("c")).where(F.col("c") > row_cells)
    sizes = sizes.select("i", F.ceil(F.col("c") / row_cells).cast("long").alias("chunks"))
    both = _dealt(a, sizes, "ca", "cb", "p", "x").join(_dealt(b, sizes, "cb", "ca", "q", "y"), ["i", "ca", "cb"])
    if symmetric:
        both = both.where("p <= q")
    out = both.groupBy("p", "q").agg(F.sum(F.col("x") * F.col("y")).alias("v"))
    if symmetric:
        out = out.select(F.explode(F.when(F.col("p") != F.col("q"), F.array(F.struct(F.col("p").alias("i"), F.col("q").alias("j"), "v"), F.struct(F.col("q").alias("i"), F.col("p").alias("j"), "v"))).otherwise(F.array(F.struct(F.col("p").alias("i"), F.col("q").alias("j"), "v")))).alias("c")).select("c.*")
        return out
    return out.select(F.col("p").alias("i"), F.col("q").alias("j"), "v")


def cell_add(a: DataFrame, b: DataFrame, op) -> DataFrame:
    """Cell by cell over the union of both supports, an absent cell being zero."""
    both = a.withColumnRenamed("v", "x").join(b.withColumnRenamed("v", "y"), ["i", "j"], "full")
    return both.select("i", "j", op(F.coalesce("x", F.lit(0.0)), F.coalesce("y", F.lit(0.0))).alias("v"))


def local_cells(spark: SparkSession, a: np.ndarray) -> DataFrame:
    """A local matrix as CELL, without negative zeros."""
    a = np.atleast_2d(np.asarray(a, float)) + 0.0
    i, j = np.indices(a.shape)
    return spark.createDataFrame(pa.table({"i": i.ravel().astype(np.int64), "j": j.ravel().astype(np.int32), "v": a.ravel()}))
