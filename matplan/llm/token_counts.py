"""Token counts without materialised ids: pieces are counted once per distinct pre-token unit and joined to the
per-document units.

1. One pass counts units (combined in each task before the shuffle).
2. Each distinct unit is encoded once; the table (unit, n, pieces) is written.
3. A second pass sums pieces per document. Units at or above a frequency cut (at most `max_head` of them) come from
   a broadcast dictionary; the few occurrences of rarer units are joined by shuffle. Being rare, none of them is hot.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import pretok
from .common import materialize, text_or_empty

MAX_HEAD = 150_000
FLUSH = 200_000  # distinct units held by a task


def distinct_units(texts: DataFrame) -> DataFrame:
    """unit, n over one string column `text`."""

    def count(batches):
        held: Counter = Counter()

        def out():
            return pa.RecordBatch.from_pydict({"unit": pa.array(list(held), pa.string()), "n": pa.array(list(held.values()), pa.int64())})

        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                held.update(chain.from_iterable(pretok.bare_units(t) or () for t in batch.column(0).slice(i, 512).to_pylist()))
                if len(held) > FLUSH:
                    yield out()
                    held.clear()
        if held:
            yield out()

    return texts.mapInArrow(count, "unit string, n long").groupBy("unit").agg(F.sum("n").alias("n"))


def count_pieces(units: DataFrame, tokenizer: str) -> DataFrame:
    """Adds `pieces`: the number of ids of each unit."""

    def pieces(batches):
        tok = pretok.load(tokenizer)
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                n = [len(e.ids) for e in tok.encode_batch(part.column("unit").to_pylist(), add_special_tokens=False)]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(n, pa.int64())], names=["unit", "n", "pieces"])

    return units.mapInArrow(pieces, "unit string, n long, pieces long")


def head_cut(units: DataFrame, max_head: int) -> int:
    """Least power of two such that at most `max_head` units occur that often."""
    sizes = {int(r[0]): r[1] for r in units.groupBy(F.floor(F.log2("n")).alias("e")).count().collect()}  # 64 rows at most
    e, total = 63, 0
    while e >= 0 and total + sizes.get(e, 0) <= max_head:
        total += sizes.get(e, 0)
        e -= 1
    return 1 << (e + 1)


def token_counts(docs: DataFrame, tokenizer: str | None = None, limit: int = 2048, id_col: str = "doc_id", text_col: str = "text", max_head: int = MAX_HEAD) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row. Null text: empty, no bytes, no tokens. Repeated and null
    ids are kept apart by a row number of the written intermediate table."""
    spark, path = docs.sparkSession, tokenizer or pretok.default_path("word_bpe_49k.json")
    t = text_or_empty(text_col)
    units = materialize(count_pieces(distinct_units(docs.select(t.alias("text"))), path), "units")
    cut = head_cut(units, max_head)
    head = spark.sparkContext.broadcast({r.unit: r.pieces for r in units.where(F.col("n") >= cut).select("unit", "pieces").collect()})  # max_head rows at most

    def known(batches):
        get, tok = head.value.get, None
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                sums, rest = [], []
                for text in part.column("text").to_pylist():
                    u = pretok.bare_units(text)
                    if u is None:
                        tok = tok or pretok.load(path)
                        sums.append(len(tok.encode(text, add_special_tokens=False).ids))
                        rest.append([])
                        continue
                    found = list(map(get, u))
                    if None in found:
                        rest.append([x for x, n in zip(u, found) if n is None])
                        sums.append(sum(n for n in found if n is not None))
                    else:
                        rest.append([])
                        sums.append(sum(found))
                yield pa.RecordBatch.from_arrays([*(part.column(k) for k in ("rid", "doc_id", "n_bytes")), pa.array(sums, pa.int64()), pa.array(rest, pa.list_(pa.string()))], names=["rid", "doc_id", "n_bytes", "known", "rest"])

    base = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).cast("long").alias("doc_id"), F.octet_length(t).cast("long").alias("n_bytes"), t.alias("text"))
    rows = materialize(base.mapInArrow(known, "rid long, doc_id long, n_bytes long, known long, rest array<string>"), "known")
    rare = rows.select("rid", F.explode("rest").alias("unit")).groupBy("rid", "unit").agg(F.count("*").alias("k"))
    rare = rare.join(units.where(F.col("n") < cut).select("unit", "pieces"), "unit").groupBy("rid").agg(F.sum(F.col("k") * F.col("pieces")).alias("more"))
    n = F.col("known") + F.coalesce("more", F.lit(0))
    return rows.drop("rest").join(rare, "rid", "left").select("doc_id", "n_bytes", n.cast("long").alias("n_tokens"), (n > limit).alias("over_limit"))
