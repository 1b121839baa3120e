r"""Quality rules with adaptive thresholds.

Each document gets plain counts (words, symbols, repeated lines, words in repeated 5-word windows). Ratios of these
go into quantile sketches per language and source: counts of logarithmic buckets, so a sketch is exact to a relative
error, merges by addition, and does not depend on the order or place of rows. A document is rejected when a ratio lies
beyond its group's fence, upper quartile plus `reach` times the larger of the quartile distance and a least width.
A group's fence is blended with that of its language, and this with that of all, by numbers of documents, so that it moves
without a jump as a table grows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, text_or_empty

SYMBOLS = "#*$%&|<>"
WINDOW = 5
LEAST_WORDS, MOST_REPEATED = 10, 20
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_distinct")
#: Ratio, least fence width.
RATIOS = {"symbols": 0.03, "dup_lines": 0.15, "repeated": 0.05, "word_length": 1.5, "upper": 0.2, "repetition": 0.15}
REACH = 3.0
GAMMA, SHIFT = 1.02, 0.001  # bucket growth; added to ratios so that zero has a bucket
WEIGHT = 200.0  # documents that the wider fence counts for


def count_text(text: str) -> tuple[int, ...]:
    """The counts of COUNTS for one text."""
    raw = text.encode()
    words = raw.split()
    n = len(words)
    chars = len(text) - sum(map(text.count, " \t\n\x0b\x0c\r")) if n else 0
    seen, lines, dup = set(), 0, 0
    for line in raw.split(b"\n"):
        if line.strip():
            lines += 1
            dup += line in seen
            seen.add(line)
    repeated, distinct = 0, 0
    if n:
        index: dict[bytes, int] = {}
        ids = np.fromiter((index.setdefault(w, len(index)) for w in words), np.int64, n)
        distinct = len(index)
        if n > WINDOW:
            pair = lambda a, b: np.unique(a * (int(b.max()) + 1) + b, return_inverse=True)[1]  # noqa: E731  exact ids of pairs
            two = pair(ids[:-1], ids[1:])
            five = pair(pair(two[:-2], two[2:])[: n - 4], ids[4:])
            twice = np.bincount(five)[five] > 1
            if twice.any():
                hit = np.zeros(n + 1, np.int64)
                at = np.flatnonzero(twice)
                np.add.at(hit, at, 1)
                np.add.at(hit, at + WINDOW, -1)
                repeated = int((np.cumsum(hit)[:n] > 0).sum())
    return n, chars, sum(map(text.count, SYMBOLS)), dup, repeated, lines, sum(w.isupper() for w in words), distinct


def with_counts(docs: DataFrame, keep: list, text_col: str = "text") -> DataFrame:
    """The columns `keep` of `docs` and those of COUNTS. Null text has no words."""
    schema_in = docs.select(*keep, F.col(text_col).cast("string").alias("__text")).schema
    names = schema_in.names[:-1]

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 1024):
                part = batch.slice(i, 1024)
                rows = [count_text(t or "") for t in part.column("__text").to_pylist()]
                cols = np.array(rows, np.int64).reshape(-1, len(COUNTS)).T
                yield pa.RecordBatch.from_arrays([*(part.column(k) for k in names), *(pa.array(c) for c in cols)], names=[*names, *COUNTS])

    out = docs.select(*keep, *[F.lit(0).cast("long").alias(c) for c in COUNTS]).schema
    return docs.select(*keep, F.col(text_col).cast("string").alias("__text")).mapInArrow(run, out)


def ratios() -> dict:
    div = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    return {
        "symbols": div("n_symbols", "word_chars"),
        "dup_lines": div("n_dup_lines", "n_lines"),
        "repeated": div("n_repeat_words", "n_words"),
        "word_length": div("word_chars", "n_words"),
        "upper": div("n_upper", "n_words"),
        "repetition": 1 - div("n_distinct", "n_words"),
    }


def sketches(counted: DataFrame, by: list[str]) -> DataFrame:
    """by..., ratio, bucket, n: one sketch per group and ratio. Merging is adding `n`."""
    rows = counted.where("n_words > 0")
    pairs = F.explode(F.array(*[F.struct(F.lit(k).alias("ratio"), F.floor(F.log(c + SHIFT) / math.log(GAMMA)).alias("bucket")) for k, c in ratios().items()])).alias("p")
    return rows.select(*by, pairs).select(*by, "p.*").groupBy(*by, "ratio", "bucket").agg(F.count("*").alias("n"))


def merge(sketch: DataFrame, by: list[str]) -> DataFrame:
    return sketch.groupBy(*by, "ratio", "bucket").agg(F.sum("n").alias("n"))


def quantiles(sketch: DataFrame, by: list[str], at: dict[str, float]) -> DataFrame:
    """by..., ratio, rows and one column per quantile of `at`. The window holds one group's buckets, a bounded number."""
    w = Window.partitionBy(*by, "ratio").orderBy("bucket")
    run = sketch.withColumns({"cum": F.sum("n").over(w), "all": F.sum("n").over(Window.partitionBy(*by, "ratio"))})
    value = F.exp((F.col("bucket") + 0.5) * math.log(GAMMA)) - SHIFT
    return run.groupBy(*by, "ratio").agg(F.max("all").alias("rows"), *[F.min(F.when(F.col("cum") >= q * F.col("all"), value)).alias(k) for k, q in at.items()])


def fences(sketch: DataFrame, by: list[str], reach: float) -> DataFrame:
    """by..., rows, and a column `f_<ratio>` for each ratio."""
    q = quantiles(sketch, by, {"q1": 0.25, "q3": 0.75})
    width = F.create_map(*[F.lit(x) for kv in RATIOS.items() for x in kv])
    q = q.withColumn("fence", F.col("q3") + reach * F.greatest(F.col("q3") - F.col("q1"), width[F.col("ratio")]))
    return q.groupBy(*by).agg(F.max("rows").alias("rows"), *[F.max(F.when(F.col("ratio") == k, F.col("fence"))).alias(f"f_{k}") for k in RATIOS])


def thresholds(counted: DataFrame, lang: str = "lang", source: str = "source", reach: float = REACH, weight: float = WEIGHT) -> DataFrame:
    """l, s and the fences that hold for each (language, source), written to shared storage. A null language or source is a
    group of its own, told from the empty string by a mark."""
    mark = lambda c: F.concat(F.when(F.col(c).isNull(), F.lit("0")).otherwise(F.lit("1")), F.coalesce(F.col(c).cast("string"), F.lit("")))
    one = materialize(sketches(counted.withColumns({"l": mark(lang), "s": mark(source)}), ["l", "s"]), "sketches")
    fine = fences(one, ["l", "s"], reach)
    mid = fences(merge(one, ["l"]), ["l"], reach)
    top = fences(merge(one, []), [], reach)
    out = fine.alias("a").join(mid.alias("b"), F.col("a.l") == F.col("b.l")).crossJoin(F.broadcast(top).alias("c"))  # one row
    blend = lambda own, rows, wider: (rows * own + weight * wider) / (rows + weight)
    fence = lambda k: blend(F.col(f"a.{k}"), F.col("a.rows"), blend(F.col(f"b.{k}"), F.col("b.rows"), F.col(f"c.{k}")))
    return materialize(out.select("a.l", "a.s", *[fence(f"f_{k}").alias(f"f_{k}") for k in RATIOS]), "thresholds")


def judge(counted: DataFrame, limits: DataFrame, lang: str = "lang", source: str = "source") -> DataFrame:
    """Adds base_failed and kept. `limits` has a row per (language, source); it is broadcast while under 100,000 rows."""
    mark = lambda c: F.concat(F.when(F.col(c).isNull(), F.lit("0")).otherwise(F.lit("1")), F.coalesce(F.col(c).cast("string"), F.lit("")))
    from .common import broadcast_if_small

    side = broadcast_if_small(limits.select(F.col("l").alias("__l"), F.col("s").alias("__s"), *[f"f_{k}" for k in RATIOS]), 100_000)
    rows = counted.join(side, (mark(lang) == F.col("__l")) & (mark(source) == F.col("__s")), "left")
    base = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    inside = F.lit(True)
    for k, c in ratios().items():
        inside = inside & F.coalesce(c <= F.col(f"f_{k}"), F.lit(True))
    return rows.withColumns({"base_failed": base, "kept": ~base & inside}).drop("__l", "__s", *[f"f_{k}" for k in RATIOS])


def assess(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang: str = "lang", source: str = "source", **opts) -> DataFrame:
    """doc_id, the counts, base_failed and kept for every row. Null and empty texts have no words and so fail the base; they
    take no part in the sketches. Repeated rows each count; other columns are left out; an empty table gives an empty one."""
    counted = materialize(with_counts(docs, [F.col(id_col).alias("doc_id"), F.col(lang).alias("lang"), F.col(source).alias("source")], text_col), "counts")
    return judge(counted, thresholds(counted, **opts))


def filter_documents(docs: DataFrame, text_col: str = "text", lang: str = "lang", source: str = "source", **opts) -> DataFrame:
    """Rows of `docs` that pass, with all their columns, whatever they are called; repeated rows pass or fail alike. Counts
    are taken anew in the second pass: cheaper than a join that moves the texts."""
    names = docs.columns
    slim = docs.select(F.col(lang).alias("lang"), F.col(source).alias("source"), F.col(text_col).alias("text"))
    limits = thresholds(with_counts(slim, ["lang", "source"]), **opts)
    row = docs.select(F.struct(*names).alias("row"), F.col(lang).alias("lang"), F.col(source).alias("source"), F.col(text_col).alias("text"))
    return judge(with_counts(row, ["row", "lang", "source"]), limits).where("kept").select("row.*")
