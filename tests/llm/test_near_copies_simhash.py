"""The near-duplicate stage takes its candidates from SimHash: bits, groups and links against brute force."""

import random

import numpy as np
import pytest

import corpus_pipeline
from matplan.llm import near_copies

from test_near_copies import grams, planted


def components(n, pairs):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        root[max(find(a), find(b))] = min(find(a), find(b))
    return [find(x) for x in range(n)]


def clusters(seed=7):
    """Fingerprints: one large cluster, small ones, a chain, single ones."""
    rng, out = np.random.default_rng(seed), []

    def flipped(bits, k):
        bits = bits.copy()
        bits[rng.permutation(512)[:k]] ^= 1
        return bits

    for size in (300, *[4] * 40, *[1] * 200):
        base = rng.integers(0, 2, 512).astype(np.uint8)
        out += [flipped(base, int(rng.integers(1, 35))) for _ in range(size)]
    link = rng.integers(0, 2, 512).astype(np.uint8)
    for _ in range(12):
        link = flipped(link, 60)
        out.append(link)
    return np.array([np.packbits(b, bitorder="little").view(np.uint64) for b in rng.permutation(np.array(out))])


def brute(fps):
    far = [np.bitwise_count(fps ^ f).sum(axis=1) for f in fps]
    return components(len(fps), [(a, b) for a in range(len(fps)) for b in range(a) if far[a][b] <= near_copies.RADIUS])


def test_fingerprint_bits():
    """The first 64 bits are the majority of the hashes of the set; near copies differ in few, unlike texts in half."""
    for t in ("", "one", "a b c d e f", " ".join(f"w{i}" for i in range(1200))):
        h = near_copies.shingles(t).tolist()
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
        assert int(near_copies.fingerprint(near_copies.shingles(t))[0]) == want
    far = {lo: [] for lo in (0.8, 0.5)}
    prints = []
    for a, b, lo in planted(n=40):
        a, b = (near_copies.fingerprint(near_copies.shingles(t)) for t in (a, b))
        far[lo].append(int(np.bitwise_count(a ^ b).sum()))
        prints.append(a)
    assert max(far[0.8]) <= near_copies.RADIUS and np.median(far[0.5]) > np.median(far[0.8])
    assert 200 < np.bitwise_count(prints[0] ^ prints[2]).sum() < 312


def test_near_is_brute_force():
    fps = clusters()
    found = near_copies.near(fps)
    assert all(np.bitwise_count(fps[a] ^ fps[b]).sum() <= near_copies.RADIUS for a, b in found)
    want = brute(fps)
    assert components(len(fps), found) == want and len(found) == len(fps) - len(set(want))
    same = np.repeat(fps[:1], 500, axis=0)
    assert len(near_copies.near(same)) == 499 and near_copies.near(fps[:1]) == []


@pytest.mark.parametrize("meet", [near_copies.MEET, 40])
def test_links_are_brute_force(spark, meet):
    """Also where groups are dealt in pairs of parts."""
    fps = clusters()
    sets = spark.createDataFrame([(i, bytearray(f.tobytes())) for i, f in enumerate(fps)], "node long, fp binary").repartition(3)
    found = near_copies.near_links(near_copies.materialize(sets, "sets"), meet).collect()
    assert all(np.bitwise_count(fps[r.a] ^ fps[r.b]).sum() <= near_copies.RADIUS for r in found)
    assert components(len(fps), [(r.a, r.b) for r in found]) == brute(fps)


def test_stage_is_simhash_then_exact(spark, monkeypatch):
    """What SimHash does not link is not compared; what it links below 4/5 stays apart."""
    rng, rows = random.Random(2), []
    for _ in range(30):
        w = [f"w{rng.randrange(10**6)}" for _ in range(120)]
        for edits in (0, 1, 5):
            v = list(w)
            for i in range(edits):
                v[20 * i + 7] = f"e{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(v)))
    sets = [grams(t) for _, t in rows]
    want = components(len(rows), [(a, b) for a in range(len(rows)) for b in range(a) if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])])
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()) == sorted(set(want))
    compared, plain = [], near_copies._compared
    monkeypatch.setattr(near_copies, "_compared", lambda r, m, t: (compared.append(m.select("key", "node").distinct().groupBy("key").count().collect()), plain(r, m, t))[1])
    corpus_pipeline.near_duplicates(spark, docs, "")
    assert sum(r["count"] for r in compared[0]) == 90 and len(compared[0]) == 30  # each set once, in its own component
    monkeypatch.setattr(near_copies, "near_links", lambda sets, *a: sets.select(sets.node.alias("a"), sets.node.alias("b")).where("false"))
    assert corpus_pipeline.near_duplicates(spark, docs, "").count() == len(rows)
