"""Sharding by a hierarchical weighted hash tree (DataFrame expressions only).

A tree has three levels: regions, racks, shards. At each node a row draws, for every child, an exponential variate
`-ln(u) / weight` with `u` hashed from the key and the child's name; the smallest draw wins. A child's draw does not
depend on its siblings, so changing one weight moves rows only into or out of that child's subtree.

Growing a tree by a shard hangs it under a region of its own: no existing weight changes, hence rows move only
into the new shard.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, text_or_empty

SIZE_OVERHEAD = 16
DRAW_HEX = 13  # hexadecimal digits of MD5 in a draw: 52 bits


@dataclass(frozen=True)
class Node:
    """A region, rack or shard. A shard has `shard` >= 0 and no children; inner weights are the sums below."""

    name: str
    own_weight: float = 1.0
    children: tuple["Node", ...] = field(default=())
    shard: int = -1

    @property
    def weight(self) -> float:
        return sum(c.weight for c in self.children) if self.children else self.own_weight


def uniform_tree(n_shards: int, regions: int = 2, racks: int = 4, per_rack: int = 5) -> Node:
    """The tree for `n_shards`: full regions of `racks` x `per_rack` first, later shards as regions of their own.

    `uniform_tree(n + 1)` equals `uniform_tree(n)` grown by one shard whenever n >= regions * racks * per_rack."""
    base = min(n_shards, regions * racks * per_rack)
    tops = []
    for r in range(regions):
        rows = []
        for k in range(racks):
            first = (r * racks + k) * per_rack
            leaves = tuple(Node(f"s{s}", 1.0, (), s) for s in range(first, min(first + per_rack, base)))
            if leaves:
                rows.append(Node(f"r{r}.k{k}", children=leaves))
        if rows:
            tops.append(Node(f"r{r}", children=tuple(rows)))
    tree = Node("root", children=tuple(tops))
    for s in range(base, n_shards):
        tree = grow(tree, s)
    return tree


def grow(tree: Node, shard: int, weight: float = 1.0) -> Node:
    """`tree` with one more shard, under a region and rack of its own."""
    leaf = Node(f"s{shard}", weight, (), shard)
    return Node(tree.name, children=(*tree.children, Node(f"x{shard}", children=(Node(f"x{shard}.k0", children=(leaf,)),))))


def _draw(key: Column, child: Column) -> Column:
    h = F.conv(F.substring(F.md5(F.concat(child["name"], F.lit("/"), key)), 1, DRAW_HEX), 16, 10).cast("double")
    return -F.log((h + 0.5) / float(16**DRAW_HEX)) / child["weight"]


def _children(tree: Node) -> Column:
    """The tree as a literal map from a node's name to its children's names and weights."""
    entries, todo = [], [tree]
    while todo:
        n = todo.pop()
        if n.children:
            entries += [F.lit(n.name), F.array(*[F.struct(F.lit(c.name).alias("name"), F.lit(float(c.weight)).alias("weight")) for c in n.children])]
            todo += n.children
    return F.create_map(*entries)


def _shards(tree: Node) -> dict[str, int]:
    return {tree.name: tree.shard} if not tree.children else {k: v for c in tree.children for k, v in _shards(c).items()}


def assign(df: DataFrame, key: str, tree: Node, out: str) -> DataFrame:
    """Add the shard of the string column `key` under `tree` as column `out`: one draw per child of each node passed."""
    children, at = _children(tree), F.lit(tree.name)
    for level in ("region", "rack", "leaf"):
        draws = F.transform(F.element_at(children, at), lambda c: F.struct(_draw(F.col(key), c).alias("draw"), c["name"].alias("name")))
        df = df.withColumn(f"__{out}_{level}", F.array_min(draws)["name"])
        at = F.col(f"__{out}_{level}")
    leaf = F.create_map(*[F.lit(x) for kv in _shards(tree).items() for x in kv])
    return df.withColumn(out, F.element_at(leaf, at).cast("int")).drop(*[f"__{out}_{level}" for level in ("region", "rack", "leaf")])


PART_ROWS = 200_000  # rows numbered by one task
RUN = 4096  # equal rows numbered at once


def _parts(n_shards: int) -> str:
    """SQL: parts of a shard, by the number of rows."""
    return f"greatest(64, ceil(count(*) / {float(n_shards * PART_ROWS)}))"


def shard_documents(docs: DataFrame, n_shards: int = 40, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every row.

    Law `key`: the id and the number of shards decide. Size is UTF-8 bytes (null text: 0) plus 16. `slot` numbers a
    shard's rows from 0 without gaps: by parts (hashes of id, checksum and size; their number grows with the table), in
    a part by id, checksum and size. Rows that agree in all of these are one row with a count until they are numbered, and
    their numbers are laid out in runs over tasks; so neither a hot id nor a hot row meets in one task. Null ids all take
    the shard of the key "null"; an empty table gives an empty one; other columns are left out."""
    from pyspark.sql import Window

    tree = uniform_tree(n_shards)
    t = text_or_empty(text_col)
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(t) + SIZE_OVERHEAD).cast("long").alias("size"), F.crc32(t.cast("binary")).alias("text_crc32"))
    rows = materialize(rows.groupBy("doc_id", "size", "text_crc32").agg(F.count("*").alias("c")), "distinct-rows")
    parts = int(rows.selectExpr(_parts(n_shards).replace("count(*)", "coalesce(sum(c), 0)")).first()[0])

    rows = rows.withColumn("__key", F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))
    part = F.conv(F.substring(F.md5(F.concat_ws("/", F.lit("part"), "__key", "text_crc32", "size")), 1, 10), 16, 10).cast("long") % parts
    rows = assign(assign(rows, "__key", tree, "shard"), "__key", grow(tree, n_shards), "grown_shard").withColumn("__part", part)
    counts = rows.groupBy("shard", "__part").agg(F.sum("c").alias("c"))
    before = Window.partitionBy("shard").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row per part
    shift = counts.select("shard", "__part", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("__shift"))
    inside = Window.partitionBy("shard", "__part").orderBy("doc_id", "text_crc32", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__n", F.coalesce(F.sum("c").over(inside), F.lit(0)))
    rows = rows.join(F.broadcast(shift) if parts * n_shards <= 500_000 else shift, ["shard", "__part"])
    rows = rows.withColumn("__first", F.col("__n") + F.col("__shift"))

    last = F.col("__first") + F.col("c") - 1
    few = rows.where(F.col("c") <= RUN).withColumn("slot", F.explode(F.sequence("__first", last)))
    runs = rows.where(F.col("c") > RUN).withColumn("__run", F.explode(F.sequence("__first", last, F.lit(RUN).cast("long")))).repartition("shard", "__run")
    many = runs.withColumn("slot", F.explode(F.sequence("__run", F.least(F.col("__run") + RUN - 1, last)))).drop("__run")
    return few.unionByName(many).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")


def oracle(n_shards: int = 40) -> str:
    """DuckDB SQL of `shard_documents`: the tree as a table of nodes, one arg-min per level, CRC-32 as a fold over bytes."""
    nodes = []

    def walk(n: Node, grown_only: bool) -> None:
        for c in n.children:
            nodes.append((n.name, c.name, c.weight, c.shard, grown_only or c.name == f"x{n_shards}"))
            walk(c, grown_only or c.name == f"x{n_shards}")

    walk(grow(uniform_tree(n_shards), n_shards), False)
    values = ", ".join(f"('{p}','{c}',{w},{s},{str(g).lower()})" for p, c, w, s, g in nodes)

    def descend(name: str, grown: bool) -> str:
        keep = "" if grown else " AND NOT n.grown"
        steps, prev = [], None
        for level in ("region", "rack", "leaf"):
            src = "(SELECT DISTINCT k, 'root' AS at FROM docs)" if prev is None else prev
            draw = f"-ln((CAST(('0x' || substr(md5(n.child || '/' || p.k), 1, {DRAW_HEX})) AS BIGINT) + 0.5) / {float(16**DRAW_HEX)}) / n.weight"
            steps.append(f"{name}_{level} AS (SELECT p.k, arg_min(n.child, {draw}) AS at FROM {src} p JOIN nodes n ON n.parent = p.at{keep} GROUP BY p.k)")
            prev = f"{name}_{level}"
        return ", ".join(steps)

    return f"""
WITH nodes(parent, child, weight, shard, grown) AS (VALUES {values}),
crc AS (SELECT list(c ORDER BY i) AS t FROM (
  SELECT i, list_reduce(list_prepend(CAST(i AS BIGINT), range(8)::BIGINT[]), lambda a, b: CASE WHEN a & 1 = 1 THEN xor(a >> 1, 3988292384) ELSE a >> 1 END) AS c FROM range(256) r(i))),
docs AS (SELECT doc_id, coalesce(text, '') AS text, coalesce(CAST(doc_id AS VARCHAR), 'null') AS k, row_number() OVER () AS rid FROM documents),
hexed AS (SELECT *, hex(encode(text)) AS h FROM docs),
sums AS (SELECT rid, doc_id, k, length(h) // 2 + {SIZE_OVERHEAD} AS size,
  xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(range(length(h) // 2), lambda i: CAST('0x' || substr(h, 2 * i + 1, 2) AS BIGINT))),
    lambda a, b: xor(a >> 8, t[xor(a & 255, b) + 1])), 4294967295) AS text_crc32
  FROM hexed, crc),
{descend("old", False)}, {descend("new", True)},
placed AS (SELECT s.*, o.shard, g.shard AS grown_shard, CAST('0x' || substr(md5('part/' || s.k || '/' || s.text_crc32 || '/' || s.size), 1, 10) AS BIGINT) % (SELECT CAST({_parts(n_shards)} AS BIGINT) FROM documents) AS part
  FROM sums s JOIN old_leaf a ON a.k = s.k JOIN nodes o ON o.child = a.at JOIN new_leaf b ON b.k = s.k JOIN nodes g ON g.child = b.at)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(text_crc32 AS BIGINT) AS text_crc32, 'key' AS law, CAST(shard AS INT) AS shard,
  row_number() OVER (PARTITION BY shard ORDER BY part, doc_id NULLS FIRST, text_crc32, size) - 1 AS slot, CAST(grown_shard AS INT) AS grown_shard
FROM placed"""
