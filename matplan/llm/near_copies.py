"""Near copies by SimHash: texts whose sets of five-word shingles have a Jaccard similarity of at least 4/5.

Shingle set: texts with A-Z lower-cased, words `[^\\x20\\x09-\\x0D]+`, the distinct XXH64 of five successive words; a shorter
text is one shingle, an empty one has none. Fingerprint: WORDS * 64 bits, of which the first 64 are those of `simhash` on this
set and the others are taken in the same way from mixed hashes. Each fingerprint is dealt to BANDS groups (more in larger
tables, see `deals`), each by another choice of its bits. In a group, fingerprints that agree in one of several further
choices of bits are compared (`near`), and link at RADIUS or fewer differing bits; star contraction gives the components.

At a similarity of 4/5 a bit differs with probability 0.15 (up to 0.161 in sets of few shingles, 0.19 between four shingles
and those and a fifth). By calculation such a pair has more than RADIUS differing bits, or meets nowhere, in under 3 of
100,000 cases (up to 11 at 0.161; up to 2.6 of 1,000 at 0.19). 64 bits are too few: some ten of them differ, which no choice
of blocks finds but one that also joins unlike texts.

Fingerprints so near may still be of sets below 4/5. So each component is linked again by the exact similarity of its sets,
and no link is wrong. A component of over HOLD shingles is dealt in parts, its least member to each of them; after that
only the sets outside its main part are still to meet the others, so a component of near copies costs one look at each, any
other one at most a look at each pair of parts, and no component loses a link.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, join_spread, keep_least, materialize, text_or_empty
from .simhash import components

SHINGLE, SIMILAR, SEED = 5, (4, 5), 42
WORDS, RADIUS = 8, 128
BANDS, BITS = 20, 4
GROUP, RUN = 65_536, 16
MEET, HOLD = 2_000_000, 2_000_000
_ODD = np.uint64(0x9E3779B97F4A7C15)
_SALTS = np.random.default_rng(SEED).integers(0, 2**64, (WORDS - 1, 2), np.uint64) | np.array([0, 1], np.uint64)


def shingles(text: str, shingle: int = SHINGLE) -> np.ndarray:
    """The sorted distinct shingle hashes of one text."""
    import xxhash

    words = text.encode().lower().split()  # bytes: only A-Z change, only \x20 \x09-\x0D split
    digest = xxhash.xxh64_intdigest
    if len(words) < shingle:
        return np.array([digest(b" ".join(words), SEED)] if words else [], np.uint64)
    return np.unique(np.array([digest(b" ".join(s), SEED) for s in zip(*(words[i:] for i in range(shingle)))], np.uint64))


def fingerprint(grams: np.ndarray) -> np.ndarray:
    """The WORDS * 64 bits of a shingle set: one where over half of its (mixed) hashes have it."""
    total = np.zeros(WORDS * 64, np.int64)
    for i in range(0, len(grams), 255):  # no more fit the sums of bytes
        x = np.empty((len(grams[i : i + 255]), WORDS), np.uint64)
        x[:, 0] = grams[i : i + 255]
        y = (x[:, :1] ^ _SALTS[:, 0]) * _SALTS[:, 1]
        y = (y ^ (y >> np.uint64(32))) * _ODD
        x[:, 1:] = y ^ (y >> np.uint64(29))
        bits = np.unpackbits(x.view(np.uint8), axis=1, bitorder="little")
        total += bits.view(np.uint64).sum(axis=0).view(np.uint8)
    return np.packbits(2 * total > len(grams), bitorder="little").view(np.uint64)


def _key(fps: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """The chosen bits of each fingerprint as a number."""
    key = np.zeros(len(fps), np.int64)
    for i, b in enumerate(bits.tolist()):
        key |= ((fps[:, b >> 6] >> np.uint64(b & 63)) & np.uint64(1)).astype(np.int64) << i
    return key


def _choices(seed: int, many: int, bits: int) -> list[np.ndarray]:
    """`many` choices of `bits` positions, the same wherever they are asked for."""
    rng = np.random.default_rng([SEED, seed])
    return [rng.permutation(WORDS * 64)[:bits] for _ in range(many)]


def deals(n: int) -> list[np.ndarray]:
    """The bits by which `n` fingerprints are dealt: as many as make groups of GROUP, the more bits the more deals."""
    bits = max(BITS, int(np.ceil(np.log2(max(n, 1) / GROUP))))
    return _choices(0, int(np.ceil(BANDS * 1.25 ** (bits - BITS))), bits)


def near(fps: np.ndarray, seed: int = 1) -> list[tuple[int, int]]:
    """Links (positions) at RADIUS or fewer differing bits, without cycles, among the fingerprints (rows) of one group.
    Each group needs a `seed` of its own, else what misses in one misses in all.

    Fingerprints in a run, equal in the chosen bits, are compared with the next RUN * 4 of it; then those of longer runs that are
    outside the run's main component with all of it."""
    m = len(fps)
    bits = max(0, (m // RUN).bit_length())
    root, out = np.arange(m), []

    def join(a, b):
        nonlocal root
        hit = np.bitwise_count(fps[a] ^ fps[b]).sum(axis=1, dtype=np.int64) <= RADIUS
        if not hit.any():
            return
        up: dict[int, int] = {}

        def find(x):
            while x in up:
                x = up[x]
            return x

        for x, y in zip(np.broadcast_to(a, hit.shape)[hit].tolist(), np.broadcast_to(b, hit.shape)[hit].tolist()):
            u, v = find(int(root[x])), find(int(root[y]))
            if u != v:
                out.append((x, y))
                up[max(u, v)] = min(u, v)
        for x in sorted(up):  # parents are less, so theirs are known
            up[x] = up.get(up[x], up[x])
        if up:
            at = np.arange(m)
            at[list(up)] = list(up.values())
            root = at[root]

    for choice in _choices(seed, int(np.ceil(2.5 / 0.8485**bits)) if bits else 1, bits):
        key = _key(fps, choice)
        order = np.argsort(key, kind="stable")
        key = key[order]
        for s in range(1, RUN * 4 + 1):
            same = np.flatnonzero(key[s:] == key[:-s])
            if not len(same):
                break
            a, b = order[same], order[same + s]
            apart = root[a] != root[b]
            if apart.any():
                join(a[apart], b[apart])
        starts = np.flatnonzero(np.diff(key, prepend=-1))
        for i, n in zip(starts.tolist(), np.diff(starts, append=m).tolist()):
            if n > RUN * 4:
                run = order[i : i + n]
                names, of, many = np.unique(root[run], return_inverse=True, return_counts=True)
                for x in run[of != many.argmax()].tolist() if len(names) > 1 else []:
                    others = run[root[run] != root[x]]
                    if len(others):
                        join(np.int64(x), others)
    return out


def _lists(parts: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, parts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(parts).view(np.int64)))


def shingled(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of `docs` with __row (a number), and of the shingle set __node (its identity), __size and __fp (its fingerprint)."""
    import xxhash

    rows = docs.withColumn("__row", F.monotonically_increasing_id()).withColumn("__text", text_or_empty(text_col))
    kept = [c for c in rows.columns if c != "__text"]

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                sets = [shingles(t) for t in part.column("__text").to_pylist()]
                node = np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], np.uint64).view(np.int64)
                size = pa.array([len(s) for s in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), pa.array(node), size, pa.array([fingerprint(s).tobytes() for s in sets], pa.binary())], names=[*kept, "__node", "__size", "__fp"])

    long = F.lit(0).cast("long")
    return rows.mapInArrow(run, rows.select(*kept, long.alias("__node"), long.alias("__size"), F.lit(b"").alias("__fp")).schema)


def _grams(texts: DataFrame) -> DataFrame:
    """(row, grams) of (row, text): the shingle sets again, for the rows whose sets are compared."""

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                yield pa.RecordBatch.from_arrays([part.column("row"), _lists([shingles(t) for t in part.column("text").to_pylist()])], names=["row", "grams"])

    return texts.mapInArrow(run, "row long, grams array<long>")


def forest(sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """Links (positions) that span the components of `sets` (sorted, distinct values) under the similarity.

    Each set looks up its values among those of all, so unlike sets of a group cost little."""
    over, under = SIMILAR
    out: list[tuple[int, int]] = []
    left, sizes = np.arange(len(sets)), np.array([len(s) for s in sets])
    owner, flat = np.repeat(left, sizes), np.concatenate(sets)
    order = np.argsort(flat, kind="stable")
    owner, flat = owner[order], flat[order]
    alive, stale = np.ones(len(sets), bool), 0
    front: list[int] = []

    def gone(which):
        nonlocal owner, flat, stale
        alive[which] = False
        stale += int(sizes[which].sum())
        if 2 * stale > len(flat):
            stay = alive[owner]
            owner, flat, stale = owner[stay], flat[stay], 0

    while len(left) > 1 or (front and len(left)):
        if not front:
            front, left = [int(left[0])], left[1:]
            gone(front)
        x = front.pop()
        lo, hi = np.searchsorted(flat, sets[x], "left"), np.searchsorted(flat, sets[x], "right")
        many = hi - lo
        at = np.repeat(lo - np.cumsum(many) + many, many) + np.arange(many.sum())
        common = np.bincount(owner[at], minlength=len(sets))[left]
        near = (common > 0) & (under * common >= over * (sizes[left] + sizes[x] - common))
        new = left[near]
        if len(new):
            out += [(x, int(v)) for v in new]
            front += new.tolist()
            left = left[~near]
            gone(new)
    return out


def _linked(cells: DataFrame) -> DataFrame:
    """Links (a, b) within each group of (key, node, grams)."""
    cells = cells.repartition("key").sortWithinPartitions("key")

    def run(batches):
        key, nodes, sets, a, b = None, [], [], [], []

        def flush():
            for x, y in forest(sets) if len(sets) > 1 else []:
                a.append(nodes[x]), b.append(nodes[y])
            nodes.clear(), sets.clear()

        for batch in batches:
            grams = batch.column("grams")
            values, ends = grams.values.to_numpy().view(np.uint64), grams.offsets.to_numpy()
            for i, (k, node) in enumerate(zip(batch.column("key").to_pylist(), batch.column("node").to_pylist())):
                if k != key:
                    flush()
                    key = k
                nodes.append(node), sets.append(values[ends[i] : ends[i + 1]].copy())
            if len(a) > 50_000:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
                a, b = [], []
        flush()
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return cells.mapInArrow(run, "a long, b long").distinct()


def _fps(column: pa.Array) -> np.ndarray:
    """The rows of a column of fingerprints."""
    flat = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    first = column.offset and int(np.frombuffer(column.buffers()[1], np.int32)[column.offset])
    return flat[first : first + len(column) * WORDS * 8].view(np.uint64).reshape(-1, WORDS)


def _met(dealt: DataFrame) -> DataFrame:
    """Links (a, b) of near fingerprints within each group of (key, node, fp)."""
    dealt = dealt.repartition("key").sortWithinPartitions("key")

    def run(batches):
        key, nodes, fps, a, b = None, [], [], [], []

        def flush():
            if sum(map(len, nodes)) > 1:
                of = np.concatenate(nodes)
                at = np.array(near(np.concatenate(fps), int(key) % 2**63), np.int64).reshape(-1, 2)
                a.append(of[at[:, 0]]), b.append(of[at[:, 1]])
            nodes.clear(), fps.clear()

        def emit():
            ends = [pa.array(np.concatenate([np.empty(0, np.int64), *x])) for x in (a, b)]
            a.clear(), b.clear()
            return pa.RecordBatch.from_arrays(ends, names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            k, v, f = batch.column("key").to_numpy(), batch.column("node").to_numpy(), _fps(batch.column("fp"))
            cuts = [0, *(np.flatnonzero(k[1:] != k[:-1]) + 1).tolist(), len(k)]
            for i, j in zip(cuts, cuts[1:]):
                if k[i] != key:
                    flush()
                    key = k[i]
                nodes.append(v[i:j].copy()), fps.append(f[i:j].copy())
            if sum(map(len, a)) > 50_000:
                yield emit()
        flush()
        yield emit()

    return dealt.mapInArrow(run, "a long, b long").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_links(sets: DataFrame, meet: int = MEET) -> DataFrame:
    """Links (a, b) of the written table `sets` (node, fp) at RADIUS or fewer bits. Each pair of parts of a group of over
    `meet` fingerprints meets by itself."""
    count = sets.count()
    chosen = deals(count)
    bits = len(chosen[0])

    def run(batches):
        for batch in batches:
            fps = _fps(batch.column("fp"))
            for t, choice in enumerate(chosen):
                yield pa.RecordBatch.from_arrays([pa.array(_key(fps, choice) | t << bits), batch.column("node"), batch.column("fp")], names=["key", "node", "fp"])

    dealt = sets.select("node", "fp").mapInArrow(run, "key long, node long, fp binary")
    if count <= meet:  # no group can be larger
        return _met(dealt)
    large = materialize(dealt.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > meet), "large-groups")
    if not large.limit(1).count():
        return _met(dealt)
    large = large.select("key", F.ceil(2 * F.col("n") / meet).cast("int").alias("parts"))
    dealt = dealt.join(F.broadcast(large), "key", "left")  # at most deals * rows / meet keys
    pair = F.array(F.least("__i", "__j"), F.greatest("__i", "__j"))
    split = dealt.where("parts IS NOT NULL").withColumn("__i", _part("parts")).withColumn("__j", _upto("parts"))
    split = split.select(F.xxhash64("key", pair).alias("key"), "node", "fp")
    return _met(dealt.where("parts IS NULL").select(F.xxhash64("key").alias("key"), "node", "fp").unionByName(split))


def _part(parts: str) -> Column:
    return F.pmod(F.xxhash64("node", F.lit(SEED)), F.col(parts)).cast("int")


def _upto(parts: str) -> Column:
    return F.explode(F.sequence(F.lit(0), F.col(parts) - 1))


def _compared(rows: DataFrame, members: DataFrame, text_col: str) -> DataFrame:
    """Links among the sets of each key of `members` (key, row, node), rows of a written table: they are read twice."""
    wanted = materialize(members.select(F.col("row").alias("__row")).distinct(), "member-rows")
    texts = rows.join(broadcast_if_small(wanted, 500_000), "__row", "left_semi").select(F.col("__row").alias("row"), text_or_empty(text_col).alias("text"))
    return _linked(members.join(_grams(texts), "row").select("key", "node", "grams"))


def _between(large: DataFrame, roots: DataFrame, hold: int) -> DataFrame:
    """(key, row, node): in each large group the sets outside its main component meet all others, part by part."""
    placed = large.join(roots, "node", "left").select("group", "parts", "row", "node", "n", F.coalesce("root", "node").alias("root"))
    placed = materialize(placed, "placed")
    main = placed.groupBy("group", "root").agg(F.sum("n").alias("n")).groupBy("group").agg(F.max(F.struct("n", "root")).alias("top"), F.sum("n").alias("total"))
    main = main.where("total > top.n").select("group", F.col("top.root").alias("main"), F.ceil(2 * (F.col("total") - F.col("top.n")) / hold).cast("int").alias("rest"))
    placed = placed.join(broadcast_if_small(materialize(main, "main-components"), 500_000), "group")
    outside = placed.where("root <> main").select("group", "row", "node", _part("rest").alias("i"), _upto("parts").alias("j"))
    anyone = placed.select("group", "row", "node", _part("parts").alias("j"), _upto("rest").alias("i"))
    return outside.unionByName(anyone).select(F.xxhash64("group", "i", "j").alias("key"), "row", "node").distinct()


def links(rows: DataFrame, text_col: str = "text", hold: int = HOLD, hot: int = 1_000_000) -> DataFrame:
    """Links (a, b) of nodes that span every component of the written table `rows` of `shingled`."""
    sets = rows.where("__size > 0").groupBy(F.col("__node").alias("node")).agg(F.min("__row").alias("row"), F.first("__fp").alias("fp"), F.first("__size").alias("n"))
    sets = materialize(sets, "shingle-sets")
    roots = components(near_links(sets), hot=hot)
    roots = materialize(roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct()), "near-components")
    dealt = materialize(sets.drop("fp").join(roots.withColumnRenamed("root", "group"), "node"), "near-sets")
    groups = dealt.groupBy("group").agg(F.count("*").alias("m"), F.min("node").alias("lo"), F.sum("n").alias("total"))
    # `parts` is one but for groups beyond `hold`.
    groups = groups.select("group", "m", "lo", F.when(F.col("total") <= hold, 1).otherwise(F.ceil(2 * F.col("total") / hold)).cast("int").alias("parts"))
    members = join_spread(dealt, materialize(groups, "groups"), "group", "m", hot)
    members = materialize(members.select("group", "parts", "lo", "row", "node", "n"), "members")
    everyone = F.sequence(F.lit(0), F.col("parts") - 1)
    first = members.select("group", "row", "node", F.explode(F.when(F.col("node") == F.col("lo"), everyone).otherwise(F.array(_part("parts")))).alias("j"))
    found = _compared(rows, first.select(F.xxhash64("group", "j").alias("key"), "row", "node"), text_col)
    large = members.where("parts > 1")
    if not large.limit(1).count():
        return found
    found = materialize(found, "first-links")
    later = materialize(_between(large, components(found), hold), "second-look")
    return found.unionByName(_compared(rows, later, text_col)).distinct()


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Of each component of near copies the one row with the least id (nulls last) and text hash."""
    rows = materialize(shingled(docs, text_col), "shingled")
    return keep_least(rows, components(links(rows, text_col)), id_col, text_col).select(docs.columns)
