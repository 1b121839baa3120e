"""Gram matrices over streams: they add up over blocks of rows, so they are mergeable state."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.io import checkpoint_dir


def read_stream(spark: SparkSession, path: str, ts: str = "ts", files_per_trigger: int | None = 1) -> DataFrame:
    """Parquet files as a stream; the time column cast to the type that watermarks take. `path` is a file or
    a folder; it is given as a pattern, since the stream source takes a plain path for a folder only. With no
    `files_per_trigger`, all files make one batch: none of their rows is late, in whatever order files are listed."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{path[:-1]}[{path[-1]}]").withColumn(ts, F.col(ts).cast("timestamp"))


def windowed_gram(events: DataFrame, time_window: Column, by: dict[str, Column], delay: str, ts: str = "ts") -> DataFrame:
    """w_start and one row of moments n, s_<a>, g_<a>_<b> per window, for the named numeric expressions `by`."""
    ks = list(by)
    sums = [F.count("*").alias("n"), *[F.sum(by[k]).alias(f"s_{k}") for k in ks], *[F.sum(by[a] * by[b]).alias(f"g_{a}_{b}") for i, a in enumerate(ks) for b in ks[i:]]]
    return events.withWatermark(ts, delay).groupBy(time_window.alias("w")).agg(*sums).select(F.unix_seconds("w.start").alias("w_start"), *[c for c in ["n", *[f"s_{k}" for k in ks], *[f"g_{a}_{b}" for i, a in enumerate(ks) for b in ks[i:]]]])


def run_once(df: DataFrame, mode: str = "complete", timeout: int = 300) -> DataFrame:
    """Process all that is available into written tables, a folder per micro-batch (a replayed batch replaces its own), and
    read them: all of them, or the last where each is the complete result."""
    spark = df.sparkSession
    name = f"stream-{uuid.uuid4().hex[:12]}"
    path, done = f"{checkpoint_dir(spark)}/{name}", []

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{batch_id}")
        done.append(batch_id)

    q = df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}-offsets").trigger(availableNow=True).start()
    if not q.awaitTermination(timeout):
        q.stop()
        raise TimeoutError(f"the stream took over {timeout} s")
    batches = sorted(set(done))
    if not batches:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*[f"{path}/{k}" for k in (batches[-1:] if mode == "complete" else batches)])


class IncrementalGram:
    """X'X kept up to date by micro-batches. Each batch's cells go to a folder named by its id, so that a replayed batch
    replaces its own cells; the result sums the folders."""

    def __init__(self, spark: SparkSession, cols: list[Column], path: str | None = None):
        self.spark, self.cols = spark, cols
        self.path = path or f"{checkpoint_dir(spark)}/gram-{uuid.uuid4().hex[:8]}"

    def update(self, batch: DataFrame, batch_id: int) -> None:
        n = len(self.cols)
        one = batch.agg(*[F.sum(self.cols[i] * self.cols[j]).alias(f"g{i}_{j}") for i in range(n) for j in range(i, n)])
        cells = one.select(F.inline(F.array(*[F.struct(F.lit(i).cast("long").alias("i"), F.lit(j).alias("j"), F.col(f"g{min(i, j)}_{max(i, j)}").alias("v")) for i in range(n) for j in range(n)])))
        cells.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def run(self, stream: DataFrame, timeout: int = 300) -> DataFrame:
        q = stream.writeStream.foreachBatch(self.update).option("checkpointLocation", f"{self.path}-offsets").trigger(availableNow=True).start()
        if not q.awaitTermination(timeout):
            q.stop()
            raise TimeoutError
        return self.result()

    def result(self) -> DataFrame:
        return self.spark.read.parquet(self.path).groupBy("i", "j").agg(F.sum("v").alias("v"))


def running_moments(events: DataFrame, key: str, value: str) -> DataFrame:
    """(key, n, total, squares) per key, kept as state by a user function; one row per key and batch, the last is final."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    kind = events.schema[key].dataType.simpleString()

    def step(k, frames, state):
        import pandas as pd

        n, total, squares = state.get if state.exists else (0, 0.0, 0.0)
        for f in frames:
            v = f[value]
            n, total, squares = n + len(v), total + float(v.sum()), squares + float((v * v).sum())
        state.update((n, total, squares))
        yield pd.DataFrame({key: [k[0]], "n": [n], "total": [total], "squares": [squares]})

    return events.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n long, total double, squares double", "n long, total double, squares double", "update", GroupStateTimeout.NoTimeout)
