"""Scans and sinks, page identities of scanned rows, and tables written to cut lineage."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables; Catalyst prunes columns and pushes filters into the scan."""
    if name not in NAMES:
        raise ValueError(f"no table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def utc(df: DataFrame) -> DataFrame:
    """Timestamps without zone become instants of UTC, whatever the session's zone; event times need instants."""
    plain = [c for c, kind in df.dtypes if kind == "timestamp_ntz"]
    return df.withColumns({c: F.concat(F.col(c).cast("string"), F.lit("Z")).cast("timestamp") for c in plain}) if plain else df


def read(spark: SparkSession, path: str, kind: str = "parquet", schema=None, **options) -> DataFrame:
    """parquet, orc, csv or json; text formats need a schema, so that nothing is inferred by an extra pass."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def save(df: DataFrame, path: str, kind: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "errorifexists", **options) -> None:
    """Writes a table; a routed frame keeps its layout with partition_by=("pid",)."""
    writer = df.write.mode(mode).options(**options).format(kind)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_bucketed(df: DataFrame, table: str, buckets: int, *keys: str) -> None:
    """A table hashed on its join keys once, so that later joins of equally bucketed tables don't shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def with_pages(df: DataFrame, page_rows: int) -> DataFrame:
    """Adds file, block, row and page of each row of a file scan: a page is a run of row ordinals inside a file."""
    return df.select(
        "*",
        F.col("_metadata.file_path").alias("file"),
        F.col("_metadata.file_block_start").alias("block"),
        F.col("_metadata.row_index").alias("row"),
        F.floor(F.col("_metadata.row_index") / page_rows).alias("page"),
    )


_OWN_DIRS: dict[str, str] = {}
_WRITTEN: list[tuple[SparkSession, str]] = []


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; where none is set, a temporary one of a local session, else an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN_DIRS:  # the setting is fixed once the session has started, so the folder is kept here
            _OWN_DIRS[app] = tempfile.mkdtemp(prefix="evenkeel-")
        found = _OWN_DIRS[app]
    return found


def written(df: DataFrame) -> DataFrame:
    """Computes the rows once into the shared folder and reads them back; survives lost executors. Removed at exit, or
    by remove_written() as soon as nothing reads them any more."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark).rstrip('/')}/evenkeel-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def remove_written() -> None:
    """Deletes the tables that written() left in the shared folder."""
    while _WRITTEN:
        spark, path = _WRITTEN.pop()
        context = spark.sparkContext
        if context._jsc is not None:
            where = context._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(context._jsc.hadoopConfiguration()).delete(where, True)


atexit.register(remove_written)
