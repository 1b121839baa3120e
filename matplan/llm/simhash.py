r"""SimHash near-duplicates by pigeonhole blocks.

Fingerprint: texts with A-Z lower-cased, words `[^\x20\x09-\x0D]+`, shingles of `shingle` words (repeats count); bit b
is one if it is one in over half of the shingles' XXH64. Two fingerprints within `radius` bits agree on at least
BLOCKS - radius of the BLOCKS blocks of their bits; so each distinct fingerprint is dealt to every choice of
BLOCKS - radius blocks, and those that meet there are compared. Each meeting gives a spanning forest of its links,
never all pairs; a meeting of over MEET fingerprints is dealt again by FINE blocks, after which no more than 2^16
distinct fingerprints can meet. Components come from alternating star contraction.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import join_spread, keep_least, materialize, text_or_empty

RADIUS, SHINGLE, SEED = 3, 3, 42
BLOCKS, FINE = 6, 12
MEET = 16_384


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """The unsigned 64-bit fingerprint of one text."""
    import xxhash

    words = text.encode().lower().split()  # bytes: only A-Z change, only \x20 \x09-\x0D split
    if not words:
        return 0
    digest, seed = xxhash.xxh64_intdigest, SEED
    if len(words) < shingle:
        return digest(b" ".join(words), seed)
    h = np.array([digest(b" ".join(s), seed) for s in zip(*(words[i:] for i in range(shingle)))], np.uint64)
    total = np.zeros(64, np.int64)
    for i in range(0, len(h), 4096):
        total += np.unpackbits(h[i : i + 4096].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return int(np.packbits(2 * total > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, keep: dict, text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """The columns of `keep` (name to expression) and `fp`, the fingerprint as a signed long."""
    names = list(keep)
    rows = docs.select(*[c.alias(k) for k, c in keep.items()], text_or_empty(text_col).alias("__text"))

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 1024):
                part = batch.slice(i, 1024)
                fp = np.array([fingerprint(t, shingle) for t in part.column("__text").to_pylist()], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([*(part.column(k) for k in names), pa.array(fp)], names=[*names, "fp"])

    schema = rows.drop("__text").withColumn("fp", F.lit(0).cast("long")).schema
    return rows.mapInArrow(run, schema)


def _masks(blocks: int, radius: int) -> list[int]:
    """Bit masks of every choice of `blocks - radius` blocks, as signed longs."""
    edges = [64 * i // blocks for i in range(blocks + 1)]
    one = [((1 << edges[i + 1]) - 1) & ~((1 << edges[i]) - 1) for i in range(blocks)]
    out = [sum(c) for c in combinations(one, blocks - radius)]
    return [m - (1 << 64) if m >> 63 else m for m in out]


def _deal(fps: DataFrame, blocks: int, radius: int, under: bool) -> DataFrame:
    """(key, fp): a key for each choice of blocks; `under`: within the meeting `key` of before."""
    masks = _masks(blocks, radius)
    before = [F.col("key")] if under else []
    keys = F.array(*[F.xxhash64(*before, F.lit(i), F.col("fp").bitwiseAND(F.lit(m))) for i, m in enumerate(masks)])
    return fps.select(F.explode(keys).alias("key"), "fp")


def forest(fps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links that span the components of `fps` (distinct) under Hamming distance <= radius."""
    left = np.sort(fps)
    out: list[tuple[int, int]] = []
    u = left.view(np.uint64)
    while len(u) > 1:
        front, u = [u[0]], u[1:]
        while front and len(u):
            x = front.pop()
            near = np.bitwise_count(u ^ x) <= radius
            if near.any():
                new = u[near]
                out += [(int(x.view(np.int64)), int(v)) for v in new.view(np.int64)]
                front += list(new)
                u = u[~near]
    return out


def _meet(dealt: DataFrame, radius: int, bound: int | None) -> DataFrame:
    """Links (a, b) of each key's fingerprints; with `key` set: members (a) of a meeting over `bound`, yet to be split."""
    dealt = dealt.repartition("key").sortWithinPartitions("key", "fp")

    def run(batches):
        a, b, over = [], [], []
        held: list[np.ndarray] = []  # of one key
        key, size, spilled = None, 0, False

        def flush():
            nonlocal held, size
            if not held:
                return
            fps = held[0] if len(held) == 1 else np.concatenate(held)
            fps = np.unique(fps)
            if spilled:
                over.append((key, fps))
            elif len(fps) > 1:
                for x, y in forest(fps, radius):
                    a.append(x), b.append(y)
            held, size = [], 0

        def emit():
            ka = [np.full(len(f), k, np.int64) for k, f in over]
            keys = pa.array([None] * len(a) + (np.concatenate(ka).tolist() if ka else []), pa.int64())
            first = pa.array(a + [int(x) for _, f in over for x in f], pa.int64())
            second = pa.array(b + [None] * sum(len(f) for _, f in over), pa.int64())
            a.clear(), b.clear(), over.clear()
            return pa.RecordBatch.from_arrays([keys, first, second], names=["key", "a", "b"])

        for batch in batches:
            k, f = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("key", "fp"))
            cuts = np.flatnonzero(k[1:] != k[:-1]) + 1
            starts, ends = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(k)]])
            # Meetings of one row inside the batch have no links; only the first and last may go on elsewhere.
            for j in np.flatnonzero((ends - starts > 1) | (np.arange(len(starts)) == 0) | (np.arange(len(starts)) == len(starts) - 1)):
                s, e = int(starts[j]), int(ends[j])
                if k[s] != key:
                    flush()
                    key, spilled = int(k[s]), False
                held.append(f[s:e])
                size += e - s
                if bound and size > bound:
                    spilled = True
                    flush()
            if len(a) + sum(len(x) for _, x in over) > 50_000:
                yield emit()
        flush()
        yield emit()

    return dealt.mapInArrow(run, "key long, a long, b long")


def links(fps: DataFrame, radius: int = RADIUS, blocks: int = BLOCKS, fine: int = FINE, meet: int = MEET) -> DataFrame:
    """Links a < b (as signed longs) that span every component of the distinct fingerprints in column `fp`."""
    found = materialize(_meet(_deal(fps, blocks, radius, False), radius, meet), "links")
    out = found.where("key IS NULL").select("a", "b")
    over = found.where("key IS NOT NULL").select("key", F.col("a").alias("fp"))
    if over.limit(1).count():
        out = out.unionByName(_meet(_deal(over, fine, radius, True), radius, None).select("a", "b"))
    return out.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def components(edges: DataFrame, rounds: int = 100, hot: int = 1_000_000) -> DataFrame:
    """(node, root) of the nodes of `edges` (a, b) that are not themselves the least of their component, which is the root.

    Alternates large-star and small-star steps on written tables until the set of edges stays the same; fails if it still
    changes after `rounds`. A node of over `hot` edges is spread over tasks. No edges: no rows."""
    edges = materialize(edges.select("a", "b").where("a <> b").distinct(), "edges")
    state, n = None, edges.count()

    def joined(rows: DataFrame, by: DataFrame) -> DataFrame:
        if 2 * n <= hot:  # no node can have so many
            return rows.join(by.drop("k"), "a")
        return join_spread(materialize(rows, "star-rows"), materialize(by, "star-least"), "a", "k", hot)

    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("k"))
        large = joined(both, least).where("b > a").select(F.col("b").alias("x"), F.col("m").alias("y"))
        large = large.where("x <> y").select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("k"))
        small = joined(large, low)
        small = small.select(F.col("b").alias("x"), F.col("m").alias("y")).unionByName(low.select(F.col("a").alias("x"), F.col("m").alias("y")))
        edges = materialize(small.where("x <> y").select(F.col("x").alias("a"), F.col("y").alias("b")).distinct(), "edges")
        now = edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first()
        if now == state:
            return edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
        state, n = now, now[0]
    raise RuntimeError(f"components still change after {rounds} rounds")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS, shingle: int = SHINGLE, hot: int = 1_000_000) -> DataFrame:
    """doc_id, fp (signed long), component_id for every row.

    Null and empty texts have fingerprint zero and link like any other. `component_id` is the least id reachable (null
    ids have none to give). Repeated rows share a fingerprint and so a component. A fingerprint of over `hot` rows gets its
    component by a broadcast, so its rows stay where they are. An empty table gives an empty one."""
    rows = materialize(fingerprints(docs, {"doc_id": F.col(id_col)}, text_col, shingle), "fingerprints")
    fps = materialize(rows.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")), "distinct-fps")
    roots = components(links(fps.select("fp"), radius), hot=hot)
    named = fps.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    of_root = named.groupBy("root").agg(F.min("first").alias("component_id"))
    of_fp = materialize(named.select("fp", "root", "n").join(of_root, "root").select("fp", "component_id", "n"), "fp-components")
    return join_spread(rows, of_fp, "fp", "n", hot).select("doc_id", "fp", "component_id")


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """One row of each component: that with the least id (nulls last) and text hash. The decision rests on fingerprints,
    so rows of a null or repeated id stay or go each by its own text."""
    keep = {**{c: F.col(c) for c in docs.columns}, "__row": F.monotonically_increasing_id()}
    names = {c: f"c{i}" for i, c in enumerate(keep)}  # `fingerprints` adds a column `fp`
    rows = fingerprints(docs, {names[c]: e for c, e in keep.items()}, text_col, shingle)
    rows = materialize(rows.select(*[F.col(n).alias(c) for c, n in names.items()], F.col("fp").alias("__node")), "fingerprinted")
    roots = components(links(rows.select(F.col("__node").alias("fp")).distinct(), radius))
    return keep_least(rows, roots, id_col, text_col).select(docs.columns)


def report(found: DataFrame) -> DataFrame:
    """The fingerprint in 16 hexadecimal digits beside id and component."""
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
