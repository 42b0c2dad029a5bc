"""Streams over a folder of Parquet files: routed stream-static joins, hot-key windows, sampling state, refreshed splits."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.joins import Options, key_pairs, split_table
from ..operators.routing import PID, route_replicate, route_subset
from ..operators.splitters import SplitTable
from ..sources.tables import load, scratch_dir, utc


def stream_of(spark: SparkSession, sf_dir: str, name: str, files_per_trigger: int | None = None) -> DataFrame:
    """A given table as a file stream, all files in one trigger unless bounded.

    A bound needs files in order of event time: the watermark moves with each trigger and drops what comes later.
    """
    path = f"{sf_dir}/{name}.parquet"
    reader = spark.readStream.schema(load(spark, sf_dir, name).schema)
    reader = reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader
    # a file source wants a folder or a pattern, and a table may be one file
    return utc(reader.parquet(path if _is_folder(spark, path) else f"{sf_dir}/{name}.parque[t]"))


def _is_folder(spark: SparkSession, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory()


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs the stream over all that is there (available now) into a Parquet folder and returns its rows.

    "append" gives what is final under the watermark; "complete" the state of all groups at the end, open ones too.
    """
    spark = stream.sparkSession
    base = f"{scratch_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    if mode == "complete":
        last: list[str] = []

        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{base}/rows/{number}")  # a batch that is run again replaces its rows
            last.append(f"{base}/rows/{number}")

        stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(last[-1]) if last else spark.createDataFrame([], stream.schema)
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{base}/rows").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/rows")


def hot_windows(events: DataFrame, time: str, key: str, width: str = "6 hours", late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """begins, key, n: counts by window; rows later than the watermark are dropped and counted in the query's progress."""
    at = F.window(time, width, slide) if slide else F.window(time, width)
    return events.withWatermark(time, late).groupBy(at.alias("w"), key).agg(F.count("*").alias("n")).select(F.col("w.start").alias("begins"), key, "n")


def sessions(events: DataFrame, time: str, key: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """begins, ends, key, n of each session."""
    found = events.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count("*").alias("n"))
    return found.select(F.col("w.start").alias("begins"), F.col("w.end").alias("ends"), key, "n")


def routed_static_join(stream: DataFrame, static: DataFrame, on, table: SplitTable) -> DataFrame:
    """Stream rows take one range each, static rows are replicated: a fixed split table keeps hot stream keys apart."""
    pairs = key_pairs(on)
    a = route_subset(stream, [x for x, _ in pairs], table)
    b = route_replicate(static, [y for _, y in pairs], table).withColumnRenamed(PID, "_rpid")
    condition = F.col(PID) == F.col("_rpid")
    for x, y in pairs:
        condition = condition & (a[x] == b[y])
    return a.join(b, condition).drop(PID, "_rpid")


def interval_join(left: DataFrame, right: DataFrame, on: tuple[str, str], time: tuple[str, str], within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Stream-stream pairs of one key with the right time at most `within` after the left's."""
    a, b = left.withWatermark(time[0], late), right.withWatermark(time[1], late)
    return a.join(b, (F.col(on[0]) == F.col(on[1])) & (F.col(time[1]) >= F.col(time[0])) & (F.col(time[1]) <= F.col(time[0]) + F.expr(f"interval {within}")))


def deduplicated(events: DataFrame, time: str, key: str, late: str = "1 hour") -> DataFrame:
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark([key])


def reservoir(events: DataFrame, stratum: str, value: str, size: int = 64) -> DataFrame:
    """stratum, seen, kept: a bottom-k sample of value's hashes for each stratum, kept as state over micro-batches."""

    def keep(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, best = state.get if state.exists else (0, [])
        best = list(best)
        for pdf in frames:
            seen += len(pdf)
            best = sorted({*best, *(int(h) for h in pdf["_hash"])})[:size]
        state.update((seen, best))
        yield pd.DataFrame({stratum: [key[0]], "seen": [seen], "kept": [len(best)]})

    rows = events.select(stratum, F.xxhash64(value).alias("_hash"))
    kind = events.select(stratum).dtypes[0][1]
    return rows.groupBy(stratum).applyInPandasWithState(keep, f"`{stratum}` {kind}, seen long, kept int", "seen long, best array<bigint>", "update", GroupStateTimeout.NoTimeout)


def refreshed_splits(events: DataFrame, key: str, o: Options, alarm: float, on_drift: Callable[[int, float], None], location: str | None = None):
    """Starts a query that measures each micro-batch's balance under the present splits and cuts new ones past `alarm`."""
    held: dict[str, SplitTable | None] = {"table": None}

    def each(batch: DataFrame, number: int) -> None:
        if batch.isEmpty():
            return
        if held["table"] is not None:
            sizes = [r["n"] for r in route_subset(batch.select(key), [key], held["table"]).groupBy(PID).agg(F.count("*").alias("n")).collect()]  # k rows
            off = max(sizes) * o.k / sum(sizes)
            if off <= alarm:
                return
            on_drift(number, off)
        held["table"] = split_table(batch.select(key), batch.select(key), [(key, key)], o)

    where = location or f"{scratch_dir(events.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    return events.writeStream.foreachBatch(each).option("checkpointLocation", where).trigger(availableNow=True).start(), held
