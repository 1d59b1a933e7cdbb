"""Structured Streaming: enforcement of positions as they come, and densities that follow them."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from semcloak.enforce import enforce_curve
from semcloak.runtime import shared_dir
from semcloak.sources.maps import read_maps


def enforce_stream(stream: DataFrame, maps: DataFrame) -> DataFrame:
    """Stateless: every position (also a late one) is cloaked by a stream-static join on (signature, curve bucket)."""
    return enforce_curve(stream, maps, "bucket")


def windowed_density(stream: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(window, gx, gy, mass): distinct movers per cell and window; positions later than ``late`` do not enter.

    Movers are counted by a mergeable sketch-free approximate distinct count, since exact distinct counts of an unbounded
    stream would have to keep every mover.
    """
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", late).groupBy(w.alias("window"), "gx", "gy").agg(F.approx_count_distinct("mover_id", 0.02).alias("mass"))


def density_exact(stream: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(window, gx, gy, mass): distinct movers per cell and window, exactly, once the window has closed.

    Two aggregations: one row for each mover, cell and window, then their count. The state is one key for each mover, cell and open window,
    spread over the movers, so that a cell that most movers visit is no hot key.
    """
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    once = stream.withWatermark("ts", late).groupBy(w.alias("window"), "gx", "gy", "mover_id").agg(F.count("*").alias("seen"))
    return once.groupBy("window", "gx", "gy").agg(F.count("*").alias("mass"))


def daily_density_exact(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Distinct movers per cell and day, exactly."""
    return density_exact(stream, "1 day", late=late)


def disclosure_sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Sessions of a user's disclosures: many disclosures in one session are no longer sporadic."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.count("*").alias("disclosures"))


class RateGuard(StatefulProcessor):
    """Marks a disclosure that follows the last one of the user within the gap. State: one timestamp per user, for ``keep_ms`` at most."""

    GAP_SECONDS = 1800

    def __init__(self, keep_ms: int | None = None):
        self.keep_ms = keep_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "ts timestamp", self.keep_ms)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:  # noqa: N802
        pdf = pd.concat(list(rows)).sort_values("ts", kind="stable")
        before = self.last.get()[0] if self.last.exists() else None
        flags = []
        for ts in pdf["ts"]:
            flags.append(before is not None and (ts - pd.Timestamp(before)).total_seconds() < self.GAP_SECONDS)
            before = ts
        self.last.update((before,))
        yield pd.DataFrame({"user_id": [key[0]] * len(pdf), "ts": pdf["ts"], "too_soon": flags})

    def close(self) -> None:
        pass


def rate_guard(stream: DataFrame, keep_ms: int | None = None) -> DataFrame:
    """(user_id, ts, too_soon) of every disclosure. Needs the RocksDB state store.

    With ``keep_ms`` a silent user's state goes after that processing time; such a query runs until it is stopped, as Spark goes on
    with empty batches for the sake of the clock.
    """
    return stream.groupBy("user_id").transformWithStateInPandas(RateGuard(keep_ms), "user_id long, ts timestamp, too_soon boolean", "Append", "ProcessingTime" if keep_ms else "None")


def enforce_with_hot_swap(stream: DataFrame, maps_path: str, sink: Callable[[DataFrame, int], None]):
    """A writer whose every micro-batch uses the newest map version on disk at its start."""

    def each(batch: DataFrame, batch_id: int) -> None:
        sink(enforce_curve(batch, read_maps(batch.sparkSession, maps_path), "bucket"), batch_id)

    return stream.writeStream.foreachBatch(each)


def run_once(df: DataFrame, name: str, mode: str, checkpoint: str, keys: tuple[str, ...] = ()) -> DataFrame:
    """Run a query over all that is there into files of the shared folder and read them.

    ``append``: Spark's file sink, exactly once. ``complete``: every batch replaces the last one's files. ``update``: a folder for each
    batch; with ``keys`` the newest row of each, else all rows.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/semcloak/stream-{name}-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    schema = df.schema
    if mode == "append":
        writer = writer.format("parquet").option("path", path)
    elif mode == "complete":
        writer = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(path))
    else:
        writer = writer.foreachBatch(lambda batch, k: batch.write.mode("overwrite").parquet(f"{path}/batch={k}"))
        schema = T.StructType([*schema.fields, T.StructField("batch", T.LongType())])
    writer.start().awaitTermination()
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    if not there.getFileSystem(spark._jsc.hadoopConfiguration()).exists(there):
        return spark.createDataFrame([], df.schema)
    out = spark.read.schema(schema).parquet(path)
    if mode != "update":
        return out
    if not keys:
        return out.drop("batch")
    rest = [c for c in df.columns if c not in keys]
    return out.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("_last")).select(*keys, "_last.*")


def file_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
