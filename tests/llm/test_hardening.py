"""Hot rows and keys, null and repeated ids, and brute-force versions of what no SQL expresses."""

import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import tokenizers
from pyspark.sql import functions as F

from matplan.llm import common, near_copies, nbsvm, pretok, quality, sharding, simhash


def test_shard_slots_of_equal_and_null_rows(spark):
    """A row that is a third of the table, a repeated id with many texts, null ids and texts: slots stay gapless."""
    rows = [(7, "same")] * 9000 + [(None, None)] * 300 + [(None, f"t{k}") for k in range(300)] + [(5, f"u{k}") for k in range(500)] + [(k, "x" * (k % 50)) for k in range(8000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("size", F.lit("clash")).repartition(6)
    got = sharding.shard_documents(docs).collect()
    assert len(got) == len(rows)
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    want = Counter((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in rows)
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == want
    where = defaultdict(set)
    for r in got:
        where[r.doc_id].add((r.shard, r.grown_shard))
    assert all(len(s) == 1 and (next(iter(s))[0] == next(iter(s))[1] or next(iter(s))[1] == 40) for s in where.values())
    assert sharding.shard_documents(docs.where("false")).collect() == []


def test_near_duplicate_drops_lose_no_other_text(spark):
    """Null ids beside a component of one, two texts of one id, copies of a null id."""
    r = random.Random(4)
    text = lambda: " ".join("".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(60))
    a, b, c, d, e = (text() for _ in range(5))
    docs = spark.createDataFrame([(1, a), (None, a), (None, b), (None, c), (None, c), (2, d), (2, e), (3, d)], "doc_id long, text string").withColumn("fp", F.lit("clash"))
    for drop in (simhash.drop_near_duplicates, near_copies.drop_near_copies):
        kept = drop(docs)
        assert kept.columns == docs.columns
        assert sorted(((x.doc_id, x.text) for x in kept.collect()), key=str) == sorted([(1, a), (None, b), (None, c), (2, d), (2, e)], key=str)


def test_components_of_chains_and_stars(spark):
    chain = [(k, k + 1) for k in range(0, 200)] + [(1000, k) for k in range(1001, 1400)] + [(5000, 5001), (5001, 5000), (6000, 6000)]
    edges = spark.createDataFrame(chain, "a long, b long")
    for hot in (1_000_000, 10):  # the second spreads every node of over ten edges
        got = {r.node: r.root for r in simhash.components(edges, hot=hot).collect()}
        assert got == {**{k: 0 for k in range(1, 201)}, **{k: 1000 for k in range(1001, 1400)}, 5001: 5000}
    with pytest.raises(RuntimeError, match="still change"):
        simhash.components(edges, rounds=1)
    assert simhash.components(edges.where("false")).collect() == []


def test_hot_fingerprints_are_spread(spark):
    docs = spark.createDataFrame([(k, "the same few words here again") for k in range(50)] + [(100 + k, "") for k in range(40)] + [(200, "something else entirely over there")], "doc_id long, text string")
    want = sorted(map(tuple, simhash.near_duplicates(docs).collect()))
    assert sorted(map(tuple, simhash.near_duplicates(docs, hot=10).collect())) == want
    assert Counter(c for _, _, c in want)[0] == 50


def test_a_cluster_needs_a_shared_folder(monkeypatch):
    class Conf:
        def get(self, *a):
            return None

    class Context:
        master = "k8s://somewhere"

        def getConf(self):
            return Conf()

    class Session:
        sparkContext, conf = Context(), Conf()

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        common.shared_dir(Session())


def test_units_encoded_in_lots_are_those_encoded_alone():
    tok = pretok.load(pretok.default_path("byte_bpe_50k.json"))
    r = random.Random(1)
    texts = ["".join(r.choice("ab Zé.,!?'\n\t\r#$9日本😀_-<|>\u0301") for _ in range(r.randint(0, 40))) for _ in range(4000)]
    units = {u for t in texts for u in pretok.spaced_units(t) or []} | {" ", "\n", "\n\n", "  ", "'s", " 's", "<", "|"}
    cache = pretok.UnitCache(tok)
    cache.fill(units)
    assert all(cache.known[u] == np.asarray(tok.encode(u, add_special_tokens=False).ids, "<u2").tobytes() for u in units)
    cache.feed = None  # no line feed of its own: one by one
    cache.known.clear()
    cache.fill(set(list(units)[:500]))
    assert all(cache.known[u] == cache.whole(u) for u in cache.known)
    for t in texts:
        u = pretok.spaced_units(t)
        if u is not None:
            cache.fill(set(u))
            assert b"".join(cache.known[x] for x in u) == cache.whole(t)


def brute_verdicts(rows, reach=quality.REACH, weight=quality.WEIGHT):
    """Plain loops over (lang, source, text): kept by the blended fences of upper quartiles."""

    def measures(text):
        raw = (text or "")
        words = [w for w in raw.replace("\t", " ").replace("\n", " ").replace("\x0b", " ").replace("\x0c", " ").replace("\r", " ").split(" ") if w]
        n, chars = len(words), sum(map(len, words))
        windows = Counter(tuple(words[i : i + 5]) for i in range(n - 4))
        repeated = {j for i in range(n - 4) if windows[tuple(words[i : i + 5])] > 1 for j in range(i, i + 5)}
        lines = [x for x in raw.split("\n") if any(c not in " \t\x0b\x0c\r" for c in x)]
        dup = sum(x in lines[:i] for i, x in enumerate(lines))
        upper = sum(w.encode().isupper() for w in words)
        bad = n < 10 or 100 * len(repeated) > 20 * n
        d = lambda a, b: a / max(b, 1)
        return n, bad, {"symbols": d(sum(raw.count(c) for c in "#*$%&|<>"), chars), "dup_lines": d(dup, len(lines)), "repeated": d(len(repeated), n), "word_length": d(chars, n), "upper": d(upper, n), "repetition": 1 - d(len(set(words)), n)}

    got = [(lang, source, *measures(text)) for lang, source, text in rows]

    def fence(chosen, k):
        buckets = sorted(math.floor(math.log(m[k] + quality.SHIFT) / math.log(quality.GAMMA)) for *_, n, _, m in chosen if n)
        at = lambda q: math.exp((buckets[math.ceil(q * len(buckets)) - 1] + 0.5) * math.log(quality.GAMMA)) - quality.SHIFT
        return at(0.75) + reach * max(at(0.75) - at(0.25), quality.RATIOS[k]), len(buckets)

    verdicts = []
    for lang, source, n, bad, m in got:
        inside = True
        for k in quality.RATIOS:
            if not n:
                break
            own, rows_own = fence([g for g in got if g[:2] == (lang, source)], k)
            mid, rows_mid = fence([g for g in got if g[0] == lang], k)
            top, _ = fence(got, k)
            mid = (rows_mid * mid + weight * top) / (rows_mid + weight)
            inside &= m[k] <= (rows_own * own + weight * mid) / (rows_own + weight)
        verdicts.append(not bad and inside)
    return verdicts


def test_quality_verdicts_by_brute_force(spark):
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(2, 9)))

    def text():
        kind = r.random()
        words = [word() for _ in range(r.randint(5, 60))]
        if kind < 0.1:
            words = [w + "###" for w in words]
        elif kind < 0.2:
            words = [w.upper() for w in words]
        elif kind < 0.3:
            words = words[:6] * 5
        elif kind < 0.35:
            words = [w * 6 for w in words]
        t = " ".join(words)
        return t if r.random() < 0.8 else "\n".join([t[:20], t[:20], t])

    rows = [(r.choice(["en", "de", "", None]), r.choice(["a", "b", "", None]), r.choice([None, "", " \n"]) if r.random() < 0.05 else text()) for _ in range(400)]
    want = brute_verdicts(rows)
    docs = spark.createDataFrame([(k, *x) for k, x in enumerate(rows)], "doc_id long, lang string, source string, text string").repartition(5)
    got = {x.doc_id: x.kept for x in quality.assess(docs).collect()}
    assert [got[k] for k in range(400)] == want and 0 < sum(want) < 400
    kept = quality.filter_documents(docs.withColumn("n_words", F.lit("clash")))
    assert sorted(x.doc_id for x in kept.collect()) == [k for k in range(400) if want[k]] and kept.columns[-1] == "n_words"
    assert quality.assess(docs.where("false")).collect() == [] and quality.filter_documents(docs.where("false")).collect() == []


def test_classifier_is_the_optimum_of_its_problem():
    """The hinge-loss model of log-count-ratio features, against projected gradients on the dual of a tiny set."""
    r = np.random.default_rng(6)
    bits, n = 8, 40
    y = r.integers(0, 2, n)
    feats = [np.unique(r.integers(0, 60, 12) + 40 * label).astype(np.int32) for label in y]
    model = nbsvm.fit(feats, y, bits=bits, epochs=3000)
    order = np.random.default_rng(5).permutation(n)
    train = order[n // 5 :]
    count = {1: np.ones(1 << bits), 0: np.ones(1 << bits)}
    for i in train:
        for f in feats[i]:
            count[y[i]][f] += 1
    ratio = np.array([math.log(count[1][f] / count[1].sum()) - math.log(count[0][f] / count[0].sum()) for f in range(1 << bits)])
    x = np.zeros((len(train), (1 << bits) + 1))
    for k, i in enumerate(train):
        x[k, feats[i]] = ratio[feats[i]] / math.sqrt(len(feats[i]))
        x[k, -1] = 1.0
    sign = 2.0 * y[train] - 1
    share = y[train].mean()
    cost = np.where(sign > 0, 0.5 / share, 0.5 / (1 - share))
    gram = (x * sign[:, None]) @ (x * sign[:, None]).T
    dual = np.zeros(len(train))
    for _ in range(200_000):
        dual = np.clip(dual + (1 - gram @ dual) / np.linalg.norm(gram, 2), 0, cost)
    best = dual.sum() - dual @ gram @ dual / 2
    w = np.append(np.divide(model.weights, ratio, out=np.zeros_like(ratio), where=np.abs(ratio) > 1e-12), model.bias)
    primal = w @ w / 2 + (cost * np.maximum(0, 1 - sign * (x @ w))).sum()
    assert primal == pytest.approx(best, rel=1e-4)
    assert all(0 <= model.score(f) <= 1 for f in feats) and model.slope > 0


def test_classifier_rows_are_bounded_and_settled(spark):
    """Repeated ids and labels, nulls, a clashing column: one row an id, whatever the partitioning."""
    base = [(k, f"good words number {k} here" if k % 2 else f"BAD!!! stuff {k} $$$") for k in range(60)]
    docs = base + [(3, "another text of id three")] * 500 + [(None, "no id")] * 20 + [(61, None)]
    labels = [(k, k % 2) for k in range(60)] + [(3, 0), (5, None), (None, 1), (61, 0), (99, 1)]
    d = spark.createDataFrame(docs, "doc_id long, text string").withColumn("y", F.lit("clash")).withColumn("quality", F.lit(1 - 0))
    lab = spark.createDataFrame(labels, "doc_id long, quality int")
    one = nbsvm.train(d, lab)
    two = nbsvm.train(d.repartition(7), lab.repartition(3))
    assert np.array_equal(one.weights, two.weights) and one.bias == two.bias
    got = nbsvm.score(d, one).collect()
    assert len(got) == len(docs) and {(x.doc_id, x.held_out) for x in got if x.doc_id is None} == {(None, False)}
    assert all(x.held_out == (zlib.crc32(str(x.doc_id).encode()) % 3 == 1) for x in got if x.doc_id is not None)
    held = [x for x in got if x.held_out and x.doc_id < 60]
    assert np.mean([x.predicted == x.doc_id % 2 for x in held]) > 0.9
    assert nbsvm.train(d, lab.where("false")).score(np.zeros(0, np.int32)) == 0.5
    assert nbsvm.score(d.where("false"), one).collect() == []


class Counted:
    """A tokenizer that counts the texts it is given."""

    def __init__(self, tokenizer):
        self.tokenizer, self.texts = tokenizer, 0

    def __getattr__(self, name):
        return getattr(self.tokenizer, name)

    def encode(self, *args, **opts):
        self.texts += 1
        return self.tokenizer.encode(*args, **opts)


def test_letter_runs_are_encoded_by_the_model_alone():
    """The same ids as the library gives whole texts, without a call for any letter run, however few units are held."""
    path = pretok.default_path("byte_bpe_50k.json")
    tok, r = Counted(pretok.load(path)), random.Random(2)
    words = ["".join(r.choice("abcdefghijklmnopqrstuvwxyzABCXYZÀÖØöøÿéñß") for _ in range(r.randint(1, 14))) for _ in range(3000)]
    text = " ".join(words)
    cache = pretok.UnitCache(tok, 64)
    assert cache.joined(pretok.spaced_units(text)) == np.asarray(tok.tokenizer.encode(text, add_special_tokens=False).ids, "<u2").tobytes()
    assert tok.texts == 0 and len(cache.known) <= 64 and len(cache.before) <= 64
    used = pretok.UnitCache(tok, 64)
    for w in words[:200]:
        used.joined([" the", w])
    assert " the" in used.known or " the" in used.before
    spaced = pretok.load(path)
    spaced.normalizer = tokenizers.normalizers.Lowercase()
    assert pretok.UnitCache(spaced).model is None and pretok.UnitCache(spaced).known["ABC"] == cache.known["abc"]
