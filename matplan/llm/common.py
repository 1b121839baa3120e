"""Helpers shared by the training-data operators: shared storage, checked broadcasts, text words."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the `[^\x20\x09-\x0D]+` word rule, as a Java class.
SPACES = r"[\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: `spark.checkpoint.dir`, or in local mode a folder of our own where it is unset."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all its machines share")
        found = getattr(spark, "_matplan_shared", None) or "file://" + tempfile.mkdtemp(prefix="matplan-")
        spark._matplan_shared = found
    return found.rstrip("/")


def new_path(spark: SparkSession, what: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark)}/matplan-{spark.sparkContext.applicationId}/{what}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, what: str) -> DataFrame:
    """Write `df` to the shared folder and read it again: cuts lineage, survives the loss of executors."""
    spark = df.sparkSession
    path = new_path(spark, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def cleanup(spark: SparkSession) -> None:
    """Delete everything `materialize` wrote in this application."""
    jvm, top = spark.sparkContext._jvm, f"{shared_dir(spark)}/matplan-{spark.sparkContext.applicationId}"
    path = jvm.org.apache.hadoop.fs.Path(top)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def broadcast_if_small(df: DataFrame, max_rows: int) -> DataFrame:
    """Hint a broadcast only when a count proves the side small; beyond that Spark shuffles both sides.

    `df` should be cheap to count (a materialised table)."""
    return F.broadcast(df) if df.count() <= max_rows else df


def join_spread(rows: DataFrame, side: DataFrame, key: str, size: str, hot: int = 1_000_000) -> DataFrame:
    """`rows` joined with the row of `side` that their key has; `size` (dropped) is how many rows have it.

    Keys of over `hot` rows are answered by a broadcast (there are at most rows / hot of them), so no task meets all the
    rows of one. Both sides should be written tables."""
    heavy = side.where(F.col(size) > hot).drop(size)
    if not heavy.limit(1).count():
        return rows.join(side.drop(size), key)
    heavy = broadcast_if_small(heavy, 500_000)
    light = rows.join(broadcast_if_small(heavy.select(key), 500_000), key, "left_anti").join(side.where(F.col(size) <= hot).drop(size), key)
    return rows.join(heavy, key).unionByName(light)


def text_or_empty(c: Column | str) -> Column:
    return F.coalesce(F.col(c) if isinstance(c, str) else c, F.lit(""))


def text_key(c: Column | str) -> Column:
    """Identity of a text (null equals empty): SHA-256 of its UTF-8 bytes."""
    return F.unhex(F.sha2(text_or_empty(c), 256))


def drop_texts(docs: DataFrame, bad: DataFrame, text: str = "text", max_rows: int = 500_000) -> DataFrame:
    """Rows of `docs` whose text key isn't in `bad` (one binary column `text_key`, materialised).

    The decision depends on the text alone, so repeated and null ids need no row identity."""
    name = "__text_key"
    bad = broadcast_if_small(bad.select(F.col("text_key").alias(name)).distinct(), max_rows)
    return docs.withColumn(name, text_key(text)).join(bad, name, "left_anti").select(docs.columns)


def keep_least(rows: DataFrame, roots: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The one row of each component with the least (id, nulls last; text hash; __row).

    `rows` is a written table with __row (a number of its own per row) and __node; `roots` (node, root) names the component
    of the nodes that have links. No decision rests on the id alone, so repeated and null ids need no row identity."""
    order = F.struct(F.col(id_col).isNull().alias("nameless"), F.col(id_col).alias("id"), F.xxhash64(text_or_empty(text_col)).alias("text"), "__row")
    least = rows.groupBy(F.col("__node").alias("node")).agg(F.min(order).alias("o"))
    kept = least.join(roots, "node", "left").groupBy(F.coalesce("root", "node")).agg(F.min("o").alias("o"))
    kept = materialize(kept.select(F.col("o.__row").alias("__row")), "kept-rows")
    gone = materialize(rows.select("__row").join(kept, "__row", "left_anti"), "gone-rows")
    return rows.join(broadcast_if_small(gone, 500_000), "__row", "left_anti")
