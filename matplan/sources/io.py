"""Sources and sinks of matrices."""

from __future__ import annotations

import json
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..matrix import Matrix
from ..operators import products as ops


def checkpoint_dir(spark: SparkSession) -> str:
    """The reliable checkpoint folder: the session's, or in local mode a folder of our own where none is set."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        found = sc.getConf().get("spark.checkpoint.dir")
        if not found:
            if not sc.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir is not set: a cluster needs a folder that all its machines share")
            found = "file://" + tempfile.mkdtemp(prefix="matplan-")
        sc.setCheckpointDir(found)
    return sc._jsc.sc().getCheckpointDir().get()


def keep(df: DataFrame, what: str) -> DataFrame:
    """Write `df` below the checkpoint folder and read it again: made once, whoever uses it, and safe from lost executors."""
    path = f"{checkpoint_dir(df.sparkSession)}/{what}-{uuid.uuid4().hex[:12]}"
    try:
        df.write.parquet(path)
    except BaseException:
        _delete(df.sparkSession, path)
        raise
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _delete(spark: SparkSession, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def dropped(kept: DataFrame) -> None:
    """Delete what `keep` wrote; `kept` and what is read from it can't be used any more."""
    for top in {f.rsplit("/", 1)[0] for f in kept.inputFiles()}:
        _delete(kept.sparkSession, top)


def read_matrix(spark: SparkSession, path: str, key: str | None, cols: list[str], format: str = "parquet", schema: str | None = None, nulls: str = "error", **options) -> Matrix:
    reader = spark.read.format(format).options(**options)
    return Matrix.from_df((reader.schema(schema) if schema else reader).load(path), key, cols, nulls=nulls)


def from_query(spark: SparkSession, sql: str, key: str | None, cols: list[str], **views: DataFrame) -> Matrix:
    return Matrix.from_df(spark.sql(sql, **views) if views else spark.sql(sql), key, cols)


def bucket_spec(spark: SparkSession, table: str, key: str) -> str | None:
    """The bucketing of a table by `key`, as its catalog entry has it."""
    entry = {r.col_name: r.data_type for r in spark.sql(f"DESCRIBE EXTENDED {table}").collect()}
    return f"{entry['Num Buckets']} buckets" if entry.get("Bucket Columns", "").replace("`", "") == f"[{key}]" else None


def read_bucketed(spark: SparkSession, table: str, key: str, cols: list[str]) -> Matrix:
    """A bucketed table; tables of equal bucket specs join without an exchange."""
    return Matrix.from_df(spark.table(table), key, cols, spec=bucket_spec(spark, table, key))


def write_bucketed(m: Matrix, table: str, buckets: int) -> None:
    m.frame().write.bucketBy(buckets, "key").sortBy("key").mode("overwrite").saveAsTable(table)


def write_matrix(m: Matrix, path: str, layout: str = "wide", mode: str = "errorifexists", partition_by: str | None = None) -> None:
    if layout == "wide":
        w = m.frame().write.mode(mode)
    elif layout == "packed":
        w = m.frame().select("key", F.array(*ops.names(m.ncol)).alias("v")).write.mode(mode)
    elif layout == "cell":
        w = m.cells().write.mode(mode)
    elif layout == "block":
        w = blocks(m).write.mode(mode)
    else:
        raise ValueError(layout)
    (w.partitionBy(partition_by) if partition_by else w).parquet(path)


def blocks(m: Matrix) -> DataFrame:
    """BLOCK layout: one row per Arrow batch, with its keys and row-major doubles."""
    n = m.ncol
    cols = ops.names(n)

    def pack(batches):
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_pydict({"keys": [b.column("key").to_pylist()], "nrow": pa.array([b.num_rows], pa.int32()), "ncol": pa.array([n], pa.int32()), "payload": [ops._array(b, cols).T.tobytes()]})

    return m.frame().mapInArrow(pack, "keys array<long>, nrow int, ncol int, payload binary")


def from_blocks(df: DataFrame, ncol: int) -> Matrix:
    cols = ops.names(ncol)

    def unpack(batches):
        for b in batches:
            for keys, payload in zip(b.column("keys").to_pylist(), b.column("payload")):
                a = np.frombuffer(payload.as_py()).reshape(-1, ncol)
                yield pa.RecordBatch.from_pydict({"key": pa.array(keys, pa.int64()), **{c: np.ascontiguousarray(a[:, i]) for i, c in enumerate(cols)}})

    return Matrix.from_df(df.select("keys", "payload").mapInArrow(unpack, "key long, " + ", ".join(f"{c} double" for c in cols)), "key", cols)


def wide_cells(cells: DataFrame, ncol: int) -> DataFrame:
    """CELL to rows (key, c0, ..); absent cells are zero."""
    return cells.groupBy(F.col("i").alias("key")).agg(*[F.sum(F.when(F.col("j") == j, F.col("v")).otherwise(0.0)).alias(f"c{j}") for j in range(ncol)])


def from_cells(cells: DataFrame, ncol: int) -> Matrix:
    return Matrix.from_df(wide_cells(cells, ncol), "key", ops.names(ncol))


def read_coordinate(spark: SparkSession, path: str) -> DataFrame:
    """Matrix-market coordinate text as CELL, zero-based; comments and the line of sizes are skipped."""
    parts = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).where(~F.col("value").startswith("%")).select(parts.alias("p"), F.monotonically_increasing_id().alias("n"))
    sizes = lines.agg(F.min_by("p", "n")).first()[0]
    body = lines.where((F.size("p") == 3) & ~((F.concat_ws(" ", "p") == " ".join(sizes or [])) & (F.col("n") == 0)))
    return body.select((F.get("p", F.lit(0)).cast("long") - 1).alias("i"), (F.get("p", F.lit(1)).cast("int") - 1).alias("j"), F.get("p", F.lit(2)).cast("double").alias("v"))


def rekey(df: DataFrame) -> DataFrame:
    """Dense ordinals in the frame's partition order, from per-partition counts: no task sees all rows. The tagged rows are
    written first, so a lost executor can't number them differently."""
    spark = df.sparkSession
    tagged = df.withColumns({"__p": F.spark_partition_id(), "__m": F.monotonically_increasing_id()})
    kept = keep(tagged, "rekey")
    counts = sorted((r["__p"], r["count"]) for r in kept.groupBy("__p").count().collect())  # a row per partition
    shifts, total = [], 0
    for p, c in counts:
        shifts.append((p, total))
        total += c
    side = F.broadcast(spark.createDataFrame(shifts, "__p int, __shift long"))
    ordinal = F.col("__m").bitwiseAND(F.lit((1 << 33) - 1)) + F.col("__shift")
    return kept.join(side, "__p").withColumn("ordinal", ordinal.cast("long")).select(*df.columns, "ordinal")


def save_model(path: str, **arrays: np.ndarray) -> None:
    with open(path, "w") as f:
        json.dump({k: np.asarray(v).tolist() for k, v in arrays.items()}, f)


def load_model(path: str) -> dict[str, np.ndarray]:
    with open(path) as f:
        return {k: np.array(v) for k, v in json.load(f).items()}
