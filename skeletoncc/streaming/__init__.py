"""Streams beside a fitted model: norms, windowed counts, sessions, labels of new rows, drift."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from skeletoncc.matrix import AXES
from skeletoncc.methods.skeleton import assign_rows
from skeletoncc.plans import shared_dir


def event_time(df: DataFrame, at: str = "ts") -> DataFrame:
    """Zone-less time as UTC event time."""
    return df.withColumn(at, F.col(at).cast("timestamp"))


def with_lateness(df: DataFrame, delay: str, at: str = "ts") -> DataFrame:
    return df.withWatermark(at, delay)


def stream_norms(cells: DataFrame, axis: str) -> DataFrame:
    """Running sums of squares of cells that arrive once."""
    return cells.groupBy(F.col(AXES[axis]).alias("id")).agg(F.sum(F.col("value") * F.col("value")).alias("norm"))


def stream_counts(events: DataFrame, length: str, slide: str | None = None, keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """Events per window (tumbling, or sliding with ``slide``) and keys."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n")


def stream_sessions(events: DataFrame, gap: str, key: str = "user_id") -> DataFrame:
    """Sessions of a key that end after a gap."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), key, "n")


def stream_dedup(events: DataFrame, key: str) -> DataFrame:
    """First row of each key within the watermark."""
    return events.dropDuplicatesWithinWatermark([key])


def stream_join_labels(events: DataFrame, labels: DataFrame, key: str) -> DataFrame:
    """Stream with a static table of labels."""
    return events.join(labels.select(F.col("id").alias(key), "cluster"), key, "left")


def stream_join_interval(a: DataFrame, b: DataFrame, key: str, seconds: int) -> DataFrame:
    """Pairs of two watermarked streams (a: ts, b: ts2) of one key with b within ``seconds`` after a."""
    return a.join(b, (a[key] == b[key]) & (b["ts2"] >= a["ts"]) & (b["ts2"] <= a["ts"] + F.expr(f"interval {seconds} seconds")))


def stream_assign(model, cells: DataFrame, sink: Callable[[DataFrame, int], None]):
    """Label the rows of each micro-batch; a row's cells must arrive in one batch."""
    return cells.writeStream.foreachBatch(lambda batch, n: sink(assign_rows(model, batch), n))


def stream_drift(spreads: DataFrame, floor: float, share: float, least: int = 20) -> DataFrame:
    """(group, n, low, refit): running share of new rows whose label spread is at most ``floor``.

    ``spreads`` streams (group string, d double). State per group is two counters.
    """
    def update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, low = state.get if state.exists else (0, 0)
        for f in frames:
            n, low = n + len(f), low + int((f["d"] <= floor).sum())
        state.update((n, low))
        yield pd.DataFrame({"group": [key[0]], "n": [n], "low": [low], "refit": [n >= least and low > share * n]})

    return spreads.groupBy("group").applyInPandasWithState(update, "group string, n long, low long, refit boolean", "n long, low long", "update", GroupStateTimeout.NoTimeout)


def replay(spark: SparkSession, df: DataFrame, plan: Callable[[DataFrame], DataFrame], n_batches: int = 3, mode: str = "complete") -> DataFrame:
    """Run a streaming plan over ``df`` split into files, as a stream that ends; returns its last result.

    The files and the checkpoint are in the shared folder, so a restart resumes there.
    Each complete result is a table there too; no result passes the driver.
    """
    base = f"{shared_dir(spark)}/replay-{uuid.uuid4().hex}"
    df.repartition(n_batches).write.parquet(f"{base}/in")
    source = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    done: list[int] = []

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out-{n}")
        done.append(n)

    if mode == "complete":
        job = plan(source).writeStream.foreachBatch(keep).outputMode("complete")
    else:
        job = plan(source).writeStream.format("parquet").option("path", f"{base}/out").outputMode("append")
    running = job.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
    running.awaitTermination()
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(base)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    if mode != "complete":
        return spark.read.parquet(f"{base}/out")
    return spark.read.parquet(f"{base}/out-{max(done)}") if done else plan(df.where(F.lit(False)))
