"""The training-data operators against brute force: real rows plus nulls, empties, ties, repeats, clashing names."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from matplan.llm import decontaminate, html_extract, mixing, nbsvm, pretok, quality, sharding, simhash, token_counts, token_files, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, shard int, fp string, key string, rank int, row string"
LONG = "lorem ipsum dolor " * 4000


@pytest.fixture(scope="module")
def docs(spark, small):
    """Documents of the smallest table with odd rows and extra columns whose names the operators use inside."""
    d = spark.read.parquet(f"{small}/documents.parquet")
    odd = [(None, None), (None, "A null id"), (900001, None), (900002, ""), (900003, " \n\t "), (900004, LONG), (900005, "two words"), (900005, "two words"), (900006, "x y İI áb <|endoftext|> c"), (900007, "It's \n\n a  test,'tis  it's.\r\nDon't!"), (900008, "日本語 テキスト 123 😀 é́"), (900009, "...Σίσυφος ΣΊΣΥΦΟΣ.")]
    extra = spark.createDataFrame([(i, t, None if k % 2 else "en", None if k % 3 else "src0", None) for k, (i, t) in enumerate(odd)], "doc_id long, text string, lang string, source string, n_chars long")
    both = d.unionByName(extra)
    for c, t in (("size", "long"), ("shard", "int"), ("fp", "string"), ("key", "string"), ("rank", "int"), ("row", "string")):
        both = both.withColumn(c, F.lit(None).cast(t))
    return both.cache()


@pytest.fixture(scope="module")
def rows(docs):
    return [(r.doc_id, r.text or "", r.source) for r in docs.collect()]


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], T.StructType.fromDDL(SCHEMA))


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t)


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t)


def test_sharding(docs, rows, none):
    got = sharding.shard_documents(docs).collect()
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == Counter((i, len(t.encode()) + 16, zlib.crc32(t.encode())) for i, t, _ in rows)
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 40) and 0 <= r.shard < 40
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert {r.doc_id: r.grown_shard for r in got} == {r.doc_id: r.shard for r in sharding.shard_documents(docs, 41).collect()}
    assert sharding.shard_documents(none).count() == 0


def test_weights_confine_movement(spark):
    ids = spark.range(20000).select(F.col("id").cast("string").alias("k"))
    tree = sharding.uniform_tree(8, regions=2, racks=2, per_rack=2)
    heavy = sharding.Node("root", children=(tree.children[0], sharding.Node("r1", children=(tree.children[1].children[0], sharding.Node("r1.k1", children=(tree.children[1].children[1].children[0], sharding.Node("s7", 3.0, (), 7)))))))
    both = sharding.assign(sharding.assign(ids, "k", tree, "a"), "k", heavy, "b")
    moved = both.where("a <> b").groupBy("a", "b").count().collect()
    assert moved and all(r.b >= 4 for r in moved)  # only into the region whose weight grew
    assert all(not (r.a in (4, 5, 6, 7) and r.b in (4, 5)) for r in moved)  # and there, only into the rack that grew
    share = {r.b: r["count"] for r in both.groupBy("b").count().collect()}
    assert abs(share[7] / 20000 - 0.3) < 0.02


def brute_contamination(text, items):
    pat = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    w = re.findall(pat, lower(text))
    hit, found = set(), set()
    for item, it in items:
        v = re.findall(pat, lower(it))
        n = min(10, len(v))
        for s in range(len(v) - n + 1 if n else 0):
            for i in range(len(w) - n + 1):
                if w[i : i + n] == v[s : s + n]:
                    hit.update(range(i, i + n))
                    found.add(item)
    return len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()


def test_decontamination(spark, none):
    a = "one Two three four five six seven eight nine ten eleven twelve"
    items = [(1, a), (2, "Kurz, text"), (3, None), (10, a), (4, "ÉTÉ"), (5, " . "), (6, "x x x x x x x x x x x")]
    texts = [None, "", a.upper(), "zero " + a + " more", "a kurz text kurz TEXT", "ÉTÉ été", "ten eleven twelve one two three", "x " * 25, a + " " + a, "pad " * 7 + a[4:], "pad " * 3000 + a]
    d = spark.createDataFrame([(i if i else None, t, "k") for i, t in enumerate(texts)] + [(2, texts[2], "k")], "doc_id long, text string, key string")
    b = spark.createDataFrame(items, "item_id long, text string")
    got = Counter(tuple(r) for r in decontaminate.contamination(d, b).collect())
    want = Counter()
    for r in d.collect():
        n, h, k, s = brute_contamination(r.text or "", [(str(i), t or "") for i, t in items])
        want[(r.doc_id, n, h, k, s, h > 0)] += 1
    assert got == want
    clean = decontaminate.remove_documents(d, b)
    assert clean.columns == d.columns and Counter(r.text for r in clean.collect()) == Counter(t for t in texts if not brute_contamination(t or "", [(str(i), x or "") for i, x in items])[1])
    assert decontaminate.contamination(d, b, max_set_rows=0).where("contaminated").count() == sum(v for k, v in want.items() if k[-1])
    cut = {r.text for r in decontaminate.remove_spans(d, b).collect()}
    assert "zero more" in cut and "pad " * 3000 in cut and "a " in cut
    assert decontaminate.contamination(d, b.limit(0)).where("contaminated or n_items > 0").count() == 0
    assert decontaminate.contamination(none, b).count() == 0


def test_html_extraction(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    from html import unescape

    for r in html_extract.extract_pages(pages).join(pages.select("page_id", "html"), "page_id").collect():
        body = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        parts = [re.sub(r"\s+", " ", unescape(re.sub(r"<[^>]*>", "", p))).strip() for p in re.split(r"</?(?:p|h1)>", body)]
        assert r.text == "\n".join(p for p in parts if p) and r.n_chars == len(r.text)
    page = """<html><head><title>T</title><script>var a="<p>no</p>";</script></head><body><header><h1>Site</h1></header>
    <div id="menu"><ul><li><a href="/">Home</a><li><a href="/x">News</a></ul></div><div class="cookie-notice">We use cookies.</div>
    <div class="content"><h1>A &amp; B</h1><p>First   paragraph of the story,\n with <b>bold</b> words.<p>Second &#233;t&eacute; paragraph. <div class="ad">Buy now!</div><ul><li>An item<li>Another item</ul></div>
    <aside class="sidebar"><p>Related things you may like to read.</p></aside><form><label>Name</label></form>
    <section class="comments"><p>I liked the story a lot, thank you for it.</p></section><footer>&copy; us</footer></body></html>"""
    assert html_extract.extract(page) == "A & B\nFirst paragraph of the story, with bold words.\nSecond été paragraph.\nAn item\nAnother item"
    assert html_extract.extract(None) == html_extract.extract("") == html_extract.extract("<p> </p>") == ""
    assert html_extract.extract("Plain text, no tags at all.") == "Plain text, no tags at all."
    odd = spark.createDataFrame([(1, None, None), (1, None, None), (None, "u", "<p>" + "word " * 50000)], "page_id long, url string, html string")
    assert sorted(r.n_chars for r in html_extract.extract_pages(odd).collect()) == [0, 0, 249999]
    assert html_extract.extract_pages(odd.limit(0)).count() == 0


def test_minimum_cut_is_minimal():
    rng = np.random.default_rng(1)
    for _ in range(50):
        n = 6
        score = rng.normal(size=n)
        edges = [(i, j, float(rng.random())) for i in range(n) for j in range(i) if rng.random() < 0.5]
        cost = lambda keep: sum(max(s, 0) for i, s in enumerate(score) if i not in keep) + sum(max(-s, 0) for i, s in enumerate(score) if i in keep) + sum(c for a, b, c in edges if (a in keep) != (b in keep))  # noqa: E731, B023
        got = html_extract.max_flow_cut(n, {i: s for i, s in enumerate(score) if s > 0}, {i: -s for i, s in enumerate(score) if s < 0}, edges)
        assert cost(got) == pytest.approx(min(cost({i for i in range(n) if k >> i & 1}) for k in range(1 << n)))


def test_mixing(docs, rows, none):
    got = mixing.mix(docs, {"doc_id": F.col("doc_id"), "source": F.col("source")}).collect()
    size = Counter()
    for _, t, s in rows:
        size[s] += len(words(t))
    order = sorted(size, key=lambda s: (s is None, s or ""))
    w = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    target, capped = {}, set()
    while True:  # reshare the excess until none is above
        left = 1.5 * sum(size.values()) - sum(2 * size[s] for s in capped)
        free = [s for s in order if s not in capped]
        target = {s: 2 * size[s] if s in capped else left * w[s] / sum(w[x] for x in free) for s in order}
        over = {s for s in free if target[s] > 2 * size[s]}
        if not over:
            break
        capped |= over
    assert len(got) == len(rows)
    taken = Counter()
    for r in got:
        assert r.source_size == size[r.source] and r.target == pytest.approx(target[r.source]) and 0 <= r.copies <= 2
        taken[r.source] += r.copies * r["size"]
    for s in order:
        assert abs(taken[s] - target[s]) <= max(len(words(t)) for _, t, x in rows if x == s)
    again = mixing.mix(docs.repartition(5), {"doc_id": F.col("doc_id"), "source": F.col("source")}).collect()
    assert Counter(map(tuple, got)) == Counter(map(tuple, again))
    deep = mixing.mix(docs, {"doc_id": F.col("doc_id"), "source": F.col("source")}, fan=2).collect()  # a tree of many levels
    assert len(deep) == len(rows)
    for s in order:
        most = max(len(words(t)) for _, t, x in rows if x == s)
        assert abs(sum(r.copies * r["size"] for r in deep if r.source == s) - target[s]) <= most
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(r.copies for r in got)
    assert mixing.mix(none, {"doc_id": F.col("doc_id")}).count() == 0


def test_classifier(spark, docs, rows, none):
    sf = "/root/testdata/sf0.01"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = nbsvm.train(d, labels)
    got = nbsvm.score(d, model).join(labels, "doc_id").where("held_out").collect()
    assert all(zlib.crc32(str(r.doc_id).encode()) % 3 == 1 and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got)
    pos, neg = [r.score for r in got if r.quality], [r.score for r in got if not r.quality]
    assert np.mean([(p > n) + 0.5 * (p == n) for p in pos for n in neg]) > 0.9
    assert nbsvm.score(docs, model).count() == len(rows) and nbsvm.score(none, model).count() == 0
    assert nbsvm.score(docs, nbsvm.train(docs, labels.limit(0))).where("score is null").count() == 0


def test_elias_fano():
    rng = np.random.default_rng(2)
    for n, top in ((0, 1), (1, 5), (5, 0), (1000, 10), (3000, 10**9), (70000, 10**6)):
        v = np.sort(rng.integers(0, top + 1, n))
        e = token_files.EliasFano.encode(v)
        assert (e.all() == v).all() and all(e[int(i)] == v[i] for i in rng.integers(0, n, 200 if n else 0))
    assert e.nbytes() < 70000 * (2.5 + np.log2(10**6 / 70000)) / 8 + 3000


def test_token_files(spark, docs, rows, none):
    tok = pretok.load(pretok.default_path("byte_bpe_50k.json"))
    manifest = token_files.write_token_files(docs, pretok.default_path("byte_bpe_50k.json"), token_files.new_path(spark, "t"), roll_ids=20_000)
    got = token_files.read_token_files(manifest).collect()
    ids = defaultdict(Counter)
    for i, t, _ in rows:
        x = np.array([*tok.encode(t, add_special_tokens=False).ids, 0], "<u4")
        ids[i][(len(x), zlib.crc32(x.tobytes()))] += 1
    have = defaultdict(Counter)
    for r in got:
        have[r.doc_id][(r.n_tokens, r.ids_crc32)] += 1
    assert have == ids and manifest.count() > 8
    at, last = 0, None
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at and (last is None or r.doc_id >= last)
        at, last = at + r.n_tokens, r.doc_id
    with token_files.files.open_read(token_files.open_files(spark, manifest)[1]) as f:
        reader = token_files.FileReader(f)
        assert [(reader.doc_id(i), list(reader.tokens(i))) for i in range(len(reader))] == [(d, list(x)) for d, _, x in reader.documents(1000)]
    assert token_files.tokenize_round_trip(none).count() == 0


def test_quality_counts(docs, rows, none):
    def brute(t):
        w, lines = words(t), [x for x in t.split("\n") if words(x)]
        grams = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        hit = {j for i in range(len(w) - 4) if grams[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
        return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(hit)

    got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality.assess(docs).collect())
    assert got == Counter((i, *(b := brute(t)), b[0] < 10 or 100 * b[4] > 20 * b[0]) for i, t, _ in rows)
    kept = quality.filter_documents(docs)
    assert kept.columns == docs.columns and kept.count() == quality.assess(docs).where("kept").count()
    assert quality.assess(none).count() == 0 and quality.filter_documents(none).count() == 0


def test_quality_verdicts(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality.assess(d).join(labels, "doc_id").where("not base_failed").groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("k")).collect()
    rate = {r.quality: r.k for r in got}
    assert rate[1] > 0.99 and rate.get(0, 0) < 0.2


def test_sketches_merge(spark):
    counted = quality.with_counts(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), ["lang", "source"])
    whole = quality.sketches(counted, ["lang"])
    parts = quality.merge(quality.sketches(counted, ["lang", "source"]), ["lang"])
    assert whole.exceptAll(parts).count() == parts.exceptAll(whole).count() == 0
    exact = counted.where("n_words > 0").groupBy("lang").agg(F.expr("percentile(word_chars / n_words, 0.75)").alias("q")).collect()
    got = {r.lang: r.q for r in quality.quantiles(whole, ["lang"], {"q": 0.75}).where("ratio = 'word_length'").collect()}
    assert all(abs(got[r.lang] / r.q - 1) < 0.03 for r in exact)


def test_warc(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    big = "x" * 200
    extra = spark.createDataFrame([(7001, "http://a/\r\nb é", big), (7000, None, big), (7002, "u", "s"), (7003, "u", "s"), (7004, "u", None), (7000, None, big), (None, "n", big), (None, None, None)], "page_id long, url string, html string")
    both = pages.unionByName(extra).withColumn("digest", F.lit(1))
    manifest = warc.write_warc(both, warc.new_path(spark, "w"), roll_bytes=4_000)
    got = warc.read_warc(manifest, True).collect()
    first = {}
    all_rows = both.collect()
    for r in all_rows:
        h = r.html or ""
        if r.page_id is not None:
            first[h] = min(first.get(h, r.page_id), r.page_id)
    assert len(got) == len(all_rows) and manifest.count() > 8
    seen = Counter()
    for r in sorted(all_rows, key=lambda r: (r.page_id is not None, r.page_id or 0)):
        p = (r.html or "").encode()
        revisit = len(p) >= 100 and ((r.html or "") in first) and (r.page_id != first[r.html or ""] or seen[(r.page_id, r.html)])
        seen[(r.page_id, r.html)] += 1
        seen[("want", r.page_id, len(p), hashlib.sha256(p).hexdigest(), "revisit" if revisit else "response", first[r.html] if revisit else None)] += 1
    assert Counter(("want", r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got) == Counter({k: v for k, v in seen.items() if k[0] == "want"})
    assert {r.html for r in got if r.record_type == "response"} == {r.html or "" for r in all_rows}
    assert warc.round_trip(both.limit(0)).count() == 0
    again = warc.write_warc(both.repartition(3), warc.new_path(spark, "w"), roll_bytes=4_000)
    assert sorted(r.bytes for r in again.collect()) == sorted(r.bytes for r in manifest.collect())


def brute_components(fps, radius=3):
    out = list(range(len(fps)))

    def find(i):
        while out[i] != i:
            i = out[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if bin(fps[i] ^ fps[j]).count("1") <= radius:
                out[find(i)] = find(j)
    return [find(i) for i in range(len(fps))]


def test_simhash(docs, rows, none):
    import xxhash

    def fp(t):
        w = lower(t)
        w = words(w)
        grams = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
        h = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0

    fps = [fp(t) for _, t, _ in rows]
    root = brute_components(fps)
    least = {}
    for (i, _, _), r in zip(rows, root):
        if i is not None:
            least[r] = min(least.get(r, i), i)
    got = Counter(tuple(r) for r in simhash.report(simhash.near_duplicates(docs)).collect())
    assert got == Counter((i, f"{f:016x}", least.get(r)) for (i, _, _), f, r in zip(rows, fps, root))
    kept = simhash.drop_near_duplicates(docs)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == sorted(set(least.values()))
    assert simhash.near_duplicates(none).count() == 0


def test_links_of_a_dense_group(spark):
    """A chain of near fingerprints in one meeting larger than its bound, so that it is dealt twice."""
    rng = np.random.default_rng(3)
    x, fps = int(rng.integers(0, 2**62)), set()
    for _ in range(400):
        x ^= (1 << int(rng.integers(0, 30))) | (1 << int(rng.integers(0, 64)) if rng.random() < 0.1 else 0)
        fps.add(x)
    fps |= {int(v) for v in rng.integers(0, 2**63, 200)}
    fps = sorted(fps)
    df = spark.createDataFrame([(v - (1 << 64) if v >> 63 else v,) for v in fps], "fp long")
    edges = simhash.links(df, meet=20)
    comp = {r.node: r.root for r in simhash.components(edges).collect()}
    sign = [v - (1 << 64) if v >> 63 else v for v in fps]
    want, got = defaultdict(set), defaultdict(set)
    for v, r in zip(sign, brute_components(fps)):
        want[r].add(v)
        got[comp.get(v, v)].add(v)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, got.values()))


def test_components_of_a_long_path(spark):
    df = spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    got = simhash.components(df.union(spark.createDataFrame([(1000, 1001)], "a long, b long"))).collect()
    assert all(r.root == (0 if r.node <= 300 else 1000) for r in got) and len(got) >= 301


def test_token_counts(docs, rows, none):
    tok = pretok.load(pretok.default_path("word_bpe_49k.json"))
    for head in (0, 200, 10**6):
        got = Counter(tuple(r) for r in token_counts.token_counts(docs, max_head=head).collect())
        n = [len(tok.encode(t, add_special_tokens=False).ids) for _, t, _ in rows]
        assert got == Counter((i, len(t.encode()), k, k > 2048) for (i, t, _), k in zip(rows, n))
    assert token_counts.token_counts(none).count() == 0


def test_pipeline(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, kept, small)
        assert kept.columns == docs.columns, name
        kept = kept.cache()
    assert len(corpus_pipeline.STAGES) == 5
    out = corpus_pipeline.run(spark, small).collect()
    assert Counter(r.doc_id for r in out) == Counter(r.doc_id for r in kept.collect())
