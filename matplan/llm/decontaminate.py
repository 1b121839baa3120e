r"""Benchmark decontamination (DataFrame expressions only).

Words are `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` of the text with A-Z lower-cased. An item's windows are its runs of 10
words (an item of fewer words is one window). Every window of W words holds, whatever its place, one g-gram that
starts at a multiple of t = W - g + 1. So documents are probed only at every t-th position, against a broadcast hash
set of the g-grams at each of the t offsets of each window; a hit is verified by comparing all W words with the
document's words around the probe. One pass over the texts, no shuffle of text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_texts, materialize, text_key, text_or_empty

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
WINDOW = 10
#: The broadcast set is used up to so many rows (some 300 bytes each); beyond it the join shuffles.
MAX_SET_ROWS = 300_000


def ascii_lower(t: Column) -> Column:
    """A-Z lower-cased, nothing else; pure ASCII takes the fast path."""
    return F.when(F.octet_length(t) == F.length(t), F.lower(t)).otherwise(F.translate(t, UPPER, LOWER))


def words(text: str | Column) -> Column:
    return F.regexp_extract_all(ascii_lower(text_or_empty(text)), F.lit(WORD), F.lit(0))


def _gram(width: int) -> tuple[int, int]:
    """Gram length and stride for windows of `width` words."""
    g = (width + 1) // 2
    return g, width - g + 1


def benchmark_windows(bench: DataFrame, id_col: str = "item_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """window (array of words), width, items (sorted strings): each distinct window once. A null id reads as ''."""
    w = bench.select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("item"), words(text_col).alias("w")).where(F.size("w") > 0)
    w = w.withColumn("width", F.least(F.size("w"), F.lit(window)))
    w = w.select("item", "width", F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - F.col("width") + 1), lambda i: F.slice("w", i, F.col("width")))).alias("window"))
    return w.groupBy("window", "width").agg(F.array_sort(F.collect_set("item")).alias("items"))


def _key(width: int, gram: Column) -> Column:
    return F.xxhash64(F.lit(width), gram)


def _probe(width: int):
    """For a word position: it, where its context starts, the key of its gram, and the words that windows over it span."""
    g, t = _gram(width)

    def probe(p: Column) -> Column:
        start = F.greatest(p - (t - 1), F.lit(0))
        return F.struct(p.alias("pos"), start.alias("start"), _key(width, F.slice("w", p + 1, g)).alias("key"), F.slice("w", start + 1, p + g + t - 1 - start).alias("ctx"))

    return probe


def hits(docs: DataFrame, bench: DataFrame, keep: dict[str, Column], text_col: str = "text", window: int = WINDOW, max_set_rows: int = MAX_SET_ROWS) -> DataFrame:
    """One row per document: the columns of `keep`, n_words, hits (sorted word positions), items (sorted ids).

    `keep` maps output names to expressions over `docs`; rows are told apart by position, so repeated and null ids
    are fine."""
    wins = materialize(benchmark_windows(bench, window=window), "windows")
    widths = sorted(r[0] for r in wins.select("width").distinct().collect())  # at most `window` integers
    grams = None
    for n in widths:
        g, t = _gram(n)
        part = wins.where(F.col("width") == n).select("window", "items", F.explode(F.sequence(F.lit(0), F.lit(t - 1))).alias("d"))
        part = part.select("window", "items", "d", _key(n, F.slice("window", F.col("d") + 1, g)).alias("key"))
        grams = part if grams is None else grams.unionByName(part)

    base = docs.select(F.monotonically_increasing_id().alias("rid"), F.struct(*[c.alias(k) for k, c in keep.items()]).alias("keep"), words(text_col).alias("w"))
    n_words = F.size("w")
    nothing = "array<struct<pos:int,start:int,key:bigint,ctx:array<string>>>"
    probes = [F.array(F.struct(F.lit(-1).alias("pos"), n_words.alias("start"), F.lit(None).cast("long").alias("key"), F.lit(None).cast("array<string>").alias("ctx"))).cast(nothing)]
    for n in widths:
        g, t = _gram(n)
        at = F.sequence(F.lit(0), n_words - g, F.lit(t))

        probes.append(F.when(n_words >= g, F.transform(at, _probe(n))).otherwise(F.array().cast(nothing)).cast(nothing))
    rows = base.select("rid", "keep", F.explode(F.concat(*probes)).alias("p")).select("rid", "keep", "p.*")
    if grams is None:
        found = rows.where("pos = -1").withColumns({"window": F.lit(None).cast("array<string>"), "items": F.lit(None).cast("array<string>"), "s": F.lit(None).cast("int")})
    else:
        side = F.broadcast(grams) if wins.count() * max(_gram(n)[1] for n in widths) <= max_set_rows else grams
        first = F.col("pos") - F.col("d")
        same = (first >= F.col("start")) & (F.slice("ctx", F.greatest(first - F.col("start"), F.lit(0)) + 1, F.size("window")) == F.col("window"))
        found = rows.join(side, (rows["key"] == side["key"]) & same, "left").drop(side["key"])
        found = found.where((F.col("pos") == -1) | F.col("window").isNotNull()).withColumn("s", first)
    span = F.when(F.col("window").isNotNull(), F.sequence("s", F.col("s") + F.size("window") - 1))
    out = found.groupBy("rid", "keep").agg(
        F.max(F.when(F.col("pos") == -1, F.col("start"))).alias("n_words"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set(span)))).alias("hits"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"),
    )
    return out.select("keep.*", F.col("n_words").cast("long").alias("n_words"), "hits", "items")


def contamination(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", **opts) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for every document. Null or empty text: no words."""
    h = hits(docs, bench, {"doc_id": F.col(id_col)}, **opts)
    n = F.size("hits").cast("long")
    return h.select("doc_id", "n_words", n.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (n > 0).alias("contaminated"))


def remove_documents(docs: DataFrame, bench: DataFrame, text_col: str = "text", **opts) -> DataFrame:
    """`docs` without the documents that hold a benchmark window; all columns and their order stay."""
    h = hits(docs, bench, {"text_key": text_key(text_col)}, text_col=text_col, **opts)
    bad = materialize(h.where(F.size("hits") > 0).select("text_key").distinct(), "contaminated")
    return drop_texts(docs, bad, text_col)


def remove_spans(docs: DataFrame, bench: DataFrame, text_col: str = "text", **opts) -> DataFrame:
    """`docs` with hit words cut out of the text, each with the separators after it; other texts are untouched."""
    h = hits(docs, bench, {"text_key": text_key(text_col)}, text_col=text_col, **opts)
    cut = materialize(h.where(F.size("hits") > 0).groupBy("text_key").agg(F.first("hits").alias("__hits")), "spans").withColumnRenamed("text_key", "__k")
    t = text_or_empty(text_col)
    any_case = WORD.replace(r"\x3A-\x60", r"\x3A-\x40\x5B-\x60")
    word_list = F.regexp_extract_all(t, F.lit(any_case), F.lit(0))
    gaps = F.split(t, any_case, -1)
    kept = F.transform(F.filter(F.sequence(F.lit(0), F.size(word_list) - 1), lambda i: ~F.array_contains("__hits", i)), lambda i: F.concat(F.get(word_list, i), F.get(gaps, i + 1)))
    joined = docs.withColumn("__k", text_key(text_col)).join(cut, "__k", "left")
    new = F.when(F.col("__hits").isNull(), F.col(text_col)).otherwise(F.concat(F.get(gaps, F.lit(0)), F.array_join(kept, "")))
    return joined.withColumn(text_col, new).select(docs.columns)


#: DuckDB SQL: every window of every document against every window of every item.
ORACLE = rf"""
WITH lowered AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{WORD}') AS w FROM documents),
items AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{WORD}') AS w FROM benchmark),
wins AS (SELECT DISTINCT item, least(len(w), {WINDOW}) AS n, unnest(list_transform(range(1, len(w) - least(len(w), {WINDOW}) + 2), lambda i: list_aggregate(w[i:i + least(len(w), {WINDOW}) - 1], 'string_agg', ' '))) AS win FROM items WHERE len(w) > 0),
spots AS (SELECT rid, n, unnest(list_transform(range(1, len(w) - n + 2), lambda i: {{'s': i, 'win': list_aggregate(w[i:i + n - 1], 'string_agg', ' ')}})) AS x FROM lowered, (SELECT DISTINCT n FROM wins) WHERE len(w) >= n),
found AS (SELECT rid, x.s AS s, spots.n AS n, item FROM spots JOIN wins ON spots.n = wins.n AND x.win = wins.win),
counted AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(range(s, s + n)) AS p FROM found) GROUP BY rid),
listed AS (SELECT rid, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT rid, item FROM found) GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM lowered LEFT JOIN counted USING (rid) LEFT JOIN listed USING (rid)"""
