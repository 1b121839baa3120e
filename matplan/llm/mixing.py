r"""Mixing sources to target weights by pivotal dependent rounding.

A source's target gives each of its documents the same expected number of copies. The whole part is certain; the
fractions are rounded in duels: two documents' fractions become one that is 0 or 1 and one that holds the rest, with
odds that keep every expectation. So the number of copies of a group is exact to one whatever the draws. Groups are
(source, size class, salt), in order of size; each leaves at most one open document, and these duel on through a
reduction tree: `fan` salts at a time up to the class, then classes of a source, then the last one is drawn. A class
has as many salts as it takes for `fan` documents each, so no group grows with the data; the tree gets deeper instead.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACES, broadcast_if_small, materialize, text_or_empty

WEIGHTS, SHARE, CAP = (3.0, 1.0, 2.0), 1.5, 2.0
FAN, SEED = 256, 7
#: Sources up to which their targets and class counts (some 2 kB each) are broadcast.
MAX_SOURCES = 20_000


def word_count(text: str | Column) -> Column:
    return F.regexp_count(text_or_empty(text), F.lit(SPACES.replace("[", "[^"))).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """source, rank, source_size, target from rows (source, size); one row per source.

    Ranks follow code points, null last. Targets fill up in proportion to the weights until a source stops at `cap`
    times its size; the level solves sum(min(cap * size, level * weight)) = share * sum(size) in closed form."""
    one = materialize(sizes.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("source_size")), "sources")
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1  # a row per source, not per document
    w = F.element_at(F.array(*map(F.lit, weights)), (F.col("rank") % len(weights) + 1).cast("int"))
    s = one.withColumn("rank", rank.cast("int")).withColumn("w", w).withColumn("most", cap * F.col("source_size"))
    by = Window.orderBy(F.col("most") / F.col("w"), "rank")
    before, all_ = by.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    s = s.withColumns({"full": F.coalesce(F.sum("most").over(before), F.lit(0.0)), "full_w": F.coalesce(F.sum("w").over(before), F.lit(0.0)), "all_w": F.sum("w").over(all_), "total": F.sum("source_size").over(all_)})
    level = (share * F.col("total") - F.col("full")) / (F.col("all_w") - F.col("full_w"))
    s = s.withColumn("level", F.when(level <= F.col("most") / F.col("w"), level))
    first = F.min(F.when(F.col("level").isNotNull(), F.struct((F.col("most") / F.col("w")).alias("r"), "rank", "level"))).over(all_)["level"]
    return s.select("source", "rank", "source_size", F.least("most", F.coalesce(first * F.col("w"), F.col("most"))).alias("target"))


def _duel(rows: DataFrame, last: bool) -> DataFrame:
    """Runs the duels within each `g`. In: g, order columns, p, u, copies (null: open). Rows leave resolved, at most one
    of each g open. `last`: the open one is drawn as well."""
    names, schema = rows.columns, rows.schema

    def run(batches):
        held, g, p = None, None, 0.0  # the open row (a batch of one), its group and fraction

        def out(batch, copies, ps):
            cols = [pa.array(copies, pa.int32()) if n == "copies" else pa.array(ps, pa.float64()) if n == "p" else batch.column(n) for n in names]
            return pa.RecordBatch.from_arrays(cols, names=names)

        def end(row, p):
            if not last:
                return out(row, [None], [p])
            return out(row, [row.column("base")[0].as_py() + int(row.column("u")[0].as_py() < p)], [p])

        for batch in batches:
            if not batch.num_rows:
                continue
            gs, ps, us, bases = (batch.column(k).to_pylist() for k in ("g", "p", "u", "base"))
            copies, open_p, at = [None] * len(gs), list(ps), None  # at: place of the open row if it is in this batch
            for i, (gi, pi, u) in enumerate(zip(gs, ps, us)):
                if gi != g:
                    if held is not None:
                        yield end(held, p)
                        held = None
                    elif at is not None and last:
                        copies[at] = bases[at] + int(us[at] < p)
                    elif at is not None:
                        open_p[at] = p
                    g, p, at = gi, pi, i
                    continue
                if held is None and at is None:
                    p, at = pi, i
                    continue
                total = p + pi
                if total <= 1:
                    new_open = u * total >= p  # odds p : pi that the held row keeps all
                    lost, p = 0, total
                else:
                    new_open = u * (2 - total) < 1 - pi  # the held row is taken
                    lost, p = 1, total - 1
                if new_open:
                    if held is not None:
                        yield out(held, [held.column("base")[0].as_py() + lost], [0.0])
                        held = None
                    else:
                        copies[at] = bases[at] + lost
                    at = i
                else:
                    copies[i] = bases[i] + lost
                if p <= 1e-12 or p >= 1 - 1e-12:  # the open row is settled too
                    done = int(p > 0.5)
                    if held is not None:
                        yield out(held, [held.column("base")[0].as_py() + done], [0.0])
                        held = None
                    else:
                        copies[at] = bases[at] + done
                    at = None
            if at is not None:
                held = batch.slice(at, 1)
            keep = pa.array([i != at for i in range(len(gs))])
            if at is None or len(gs) > 1:
                yield out(batch, copies, open_p).filter(keep)
        if held is not None:
            yield end(held, p)

    return rows.mapInArrow(run, schema)


def size_class(size: Column) -> Column:
    return F.floor(4 * F.log2(size + 1)).cast("int")


def mix(docs: DataFrame, keep: dict[str, Column], source_col: str = "source", text_col: str = "text", id_col: str = "doc_id", weights=WEIGHTS, share=SHARE, cap=CAP, fan: int = FAN, seed: int = SEED) -> DataFrame:
    """The columns of `keep`, size, source_size, target, copies for every row. Draws hash (seed, id, text), so reruns
    agree; rows that are the same in id, source and text are interchangeable. Null text has size 0; a null source is a
    source of its own."""
    size = word_count(text_col)
    classes = docs.select(F.col(source_col).alias("source"), size.alias("size")).groupBy("source", size_class(F.col("size")).alias("klass"))
    classes = materialize(classes.agg(F.sum("size").alias("size"), F.count("*").alias("n")), "size-classes")
    goal = targets(classes.select("source", "size"), weights, share, cap)
    counts = classes.groupBy(F.col("source").alias("__s")).agg(F.map_from_entries(F.collect_list(F.struct("klass", "n"))).alias("counts"))  # a source has some 100 classes
    goal = goal.join(counts, F.col("source").eqNullSafe(F.col("__s"))).drop("__s")
    goal = broadcast_if_small(materialize(goal, "targets"), MAX_SOURCES)

    key = F.xxhash64(F.col(id_col).cast("string"), text_or_empty(text_col)).alias("k")
    rows = docs.select(F.struct(*[c.alias(k) for k, c in keep.items()]).alias("keep"), F.col(source_col).alias("__source"), key, size.alias("size"))
    rows = rows.join(goal, F.col("__source").eqNullSafe(F.col("source"))).drop("__source", "source")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    draw = lambda *k: (F.xxhash64(F.lit(seed), *k).bitwiseAND(F.lit((1 << 52) - 1)) + 0.5) / float(1 << 52)
    rows = rows.withColumns({"base": F.floor(rate + 1e-12).cast("int"), "klass": size_class(F.col("size")), "u": draw("k")})
    salts = F.ceil(F.element_at("counts", F.col("klass")) / fan)
    rows = rows.withColumn("salt", F.pmod(F.xxhash64(F.lit(seed + 1), "k"), salts)).drop("counts")
    p = F.greatest(rate - F.col("base"), F.lit(0.0))
    rows = rows.withColumn("p", F.when(p > 1e-9, p).otherwise(F.lit(0.0)))
    alone = F.col("base") + (F.col("u") < F.col("p")).cast("int")  # texts of no words change no total, however many they are
    rows = rows.withColumn("copies", F.when(F.col("p") == 0, F.col("base")).when(F.col("size") == 0, alone).cast("int"))
    done, level = None, rows
    keys, left = [["rank", "klass", "salt"]], -(-(classes.agg(F.max("n")).first()[0] or 0) // fan)
    while left > 1:
        keys, left = [*keys, keys[0]], -(-left // fan)
    for stage, by in enumerate([*keys, ["rank"]]):
        closed, open_ = level.where("copies IS NOT NULL"), level.where("copies IS NULL")
        if 0 < stage < len(keys):
            open_ = open_.withColumn("salt", F.floor(F.col("salt") / fan))
        open_ = open_.withColumn("g", F.xxhash64(*by)).withColumn("u", draw("k", F.lit(stage)))
        duel = _duel(open_.repartition("g").sortWithinPartitions("g", "klass", "size", "u", "k"), stage == len(keys)).drop("g")
        level = materialize(duel, f"duel-{stage}")
        done = closed if done is None else done.unionByName(closed)
    return done.unionByName(level).select("keep.*", "size", "source_size", "target", "copies")


def mixed_documents(docs: DataFrame, **opts) -> DataFrame:
    """The mix: each row of `docs` as often as it was given copies."""
    chosen = mix(docs, {"row": F.struct(*docs.columns)}, **opts).where("copies > 0")
    return chosen.select("row", F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("__copy")).select("row.*")
