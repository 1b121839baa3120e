"""The pipeline's near-duplicate stage against brute force: planted near copies, null and repeated ids."""

import random

import pytest

import corpus_pipeline
from matplan.llm import near_copies, simhash


def grams(t):
    w = t.lower().split()
    return {" ".join(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {" ".join(w)} if w else set()


def planted(seed=5, n=80):
    """Random texts, each with a copy of similarity in [0.8, 0.9) and one below 0.7."""
    rng, out = random.Random(seed), []
    for _ in range(n):
        w = [f"w{rng.randrange(10**6)}" for _ in range(rng.randrange(60, 400))]
        for lo, hi in ((0.8, 0.9), (0.5, 0.7)):
            v = list(w)
            while not lo <= len(grams(" ".join(w)) & grams(" ".join(v))) / len(grams(" ".join(w)) | grams(" ".join(v))) < hi:
                v = list(w) if rng.random() < 0.1 else v
                v[rng.randrange(len(v))] = "edit" + str(rng.randrange(10**6))
            out.append((" ".join(w), " ".join(v), lo))
    return out


def test_planted_near_copies(spark):
    """Every pair at or over 0.8 shrinks to its lesser id, none below it does; parts of groups lose no link."""
    rows, want = [], set()
    for k, (a, b, lo) in enumerate(planted()):
        tag = f"p{k} "
        a, b = (" ".join(tag.strip() + x for x in t.split()) for t in (a, b))
        rows += [(2 * k, a), (2 * k + 1, b)]
        want |= {2 * k} if lo == 0.8 else {2 * k, 2 * k + 1}
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = corpus_pipeline.near_duplicates(spark, docs, "")
    assert got.columns == docs.columns and sorted(r.doc_id for r in got.collect()) == sorted(want)


def test_groups_in_parts(spark):
    """A chain of near copies, with groups dealt in parts, still is one component."""
    rng = random.Random(1)
    w, rows = [f"w{i}" for i in range(200)], []
    for k in range(60):
        w = list(w)
        w[rng.randrange(200)] = f"edit{k}"
        rows.append((k, " ".join(w)))
    table = near_copies.materialize(near_copies.shingled(spark.createDataFrame(rows, "doc_id long, text string")), "shingled")
    assert len({r.root for r in near_copies.components(near_copies.links(table, hold=900)).collect()}) == 1


def test_parts_lose_no_link(spark):
    """Components of large groups in parts are those of all pairs: clusters that share most, but not 4/5, of their words."""
    rng, rows = random.Random(3), []
    core = [f"w{i}" for i in range(150)]
    for c in range(4):
        own = core[:130] + [f"c{c}x{i}" for i in range(20)]
        for _ in range(25):
            w = list(own)
            for _ in range(rng.randrange(5)):
                w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(w)))
    sets = [grams(t) for _, t in rows]
    root = list(range(len(rows)))
    for a in range(len(rows)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = root[a], root[b]
                root = [min(x, y) if r in (x, y) else r for r in root]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    table = near_copies.materialize(near_copies.shingled(docs), "shingled")
    node, where = {r.doc_id: r["__node"] for r in table.collect()}, {}
    for hold in (900, 4000, 10**6):
        got = {r.node: r.root for r in near_copies.components(near_copies.links(table, hold=hold, hot=40)).collect()}
        for k, r in enumerate(root):
            where.setdefault((hold, r), set()).add(got.get(node[k], node[k]))
        assert all(len(v) == 1 for v in where.values()) and len({(h, min(v)) for (h, _), v in where.items() if h == hold}) == len(set(root))


def test_a_large_group_of_copies_is_looked_at_once(spark, monkeypatch):
    """Sets of one component are dealt once a band, and again only where some lie outside the main component."""
    rng, rows, looks = random.Random(9), [], []
    for k in range(200):
        w = [f"w{i}" for i in range(200)]
        w[rng.randrange(200)] = f"edit{k}"
        rows.append((k, " ".join(w)))
    plain = near_copies._compared
    monkeypatch.setattr(near_copies, "_compared", lambda r, m, t: (looks.append(m.count()), plain(r, m, t))[1])
    table = near_copies.materialize(near_copies.shingled(spark.createDataFrame(rows, "doc_id long, text string")), "shingled")
    hold, sizes = 4000, 200 * 196  # twenty parts
    assert near_copies.components(near_copies.links(table, hold=hold)).select("root").distinct().count() == 1
    bands = near_copies.BANDS
    assert looks[0] <= bands * (200 + 2 * sizes // hold + 1) and sum(looks[1:]) == 0


@pytest.mark.parametrize("drop", [near_copies.drop_near_copies, simhash.drop_near_duplicates])
def test_ids(spark, drop):
    """Null ids and repeated ids stay or go by their texts."""
    text = lambda k: " ".join(f"{k}x{i}" for i in range(40))
    rows = [(1, text("a")), (2, text("a")), (None, text("a")), (None, text("b")), (None, text("b")), (None, text("c")), (7, text("d")), (7, text("e")), (7, text("e")), (9, ""), (None, None)]
    got = drop(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, [(1, text("a")), (None, text("b")), (None, text("c")), (7, text("d")), (7, text("e")), (9, "")]))
