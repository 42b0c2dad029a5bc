"""What the corpus operators share: row keys, sizes, written tables, bounded Arrow slices and word splitting."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator
from functools import wraps

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python worker takes up at once.
SLICE_BYTES = 4 << 20
#: White space of the contracts, as a Java and Python character class.
SPACE = r"[\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Reads one of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bounded(spark: SparkSession) -> None:
    """Keeps Arrow batches small enough that a few very long texts fit a worker; a runtime setting."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")


def documents(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, text (null becomes empty) and row_a, row_b: a 128-bit hash of both, never null, to join by.

    Rows of one doc_id with different texts have different keys; rows alike in both have one key and one fate.
    """
    bounded(docs.sparkSession)
    text = F.coalesce(docs["text"], F.lit(""))
    doc = docs["doc_id"].cast("long")
    keys = (F.xxhash64(F.lit(i), doc.isNull(), doc, text).alias(f"row_{'ab'[i]}") for i in range(2))
    return docs.select(doc.alias("doc_id"), text.alias("text"), *keys, *(docs[c] for c in more))


#: Names of the row keys beside a table's own columns, which may be called row_a or row_b themselves.
ROW = ("_evenkeel_row_a", "_evenkeel_row_b")


def with_rows(docs: DataFrame) -> DataFrame:
    """All columns of docs as they are, and the row keys of documents() under names of their own."""
    text, doc = F.coalesce(docs["text"], F.lit("")), docs["doc_id"].cast("long")
    return docs.select("*", *(F.xxhash64(F.lit(i), doc.isNull(), doc, text).alias(name) for i, name in enumerate(ROW)))


def whole_rows(operator):
    """For operators that return docs' own columns: the others go through under names that no working column has.

    doc_id, text and lang keep theirs; the rest may be called anything, and one name may occur twice.
    """

    @wraps(operator)
    def run(docs: DataFrame, *args, **options) -> DataFrame:
        names = [c if c in ("doc_id", "text", "lang") else f"_evenkeel_column_{i}" for i, c in enumerate(docs.columns)]
        return operator(docs.toDF(*names), *args, **options).select(*names).toDF(*docs.columns)

    return run


def input_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of the plan, which for files is their length; never runs a job."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def shards(df: DataFrame, each: int, least: int = 8, most: int = 1 << 20) -> int:
    """How many parts of about `each` bytes of input the work is dealt into; it grows with the input."""
    return int(min(most, max(least, -(-input_bytes(df) // each))))


_WRITTEN: list[tuple[SparkSession, str]] = []
_OWN_DIRS: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; where none is named, a temporary one of a local session, else an error."""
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
    """Cuts the lineage: writes the rows to the shared folder once and reads them back.

    Unlike checkpoint() it computes the rows once and compresses them; unlike persist() it outlives executors.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/evenkeel-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _WRITTEN.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def _remove_written() -> None:
    for spark, path in _WRITTEN:
        jvm = spark.sparkContext._jvm if spark.sparkContext._jsc else None
        if jvm is not None:
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


atexit.register(_remove_written)


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches cut so that the texts of each slice have about `most` bytes; a single longer text stays whole."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(column)).to_pylist()
        start, total = 0, 0
        for i, size in enumerate(sizes):
            if total and total + (size or 0) > most:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += size or 0
        if start < len(sizes):
            yield batch.slice(start)


def raw(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """A text column as UTF-8 bytes; bytes.split() and strip() know exactly the white space of SPACE."""
    return [x or b"" for x in batch.column(column).cast(pa.binary()).to_pylist()]


class Remembered(dict):
    """A dict that computes what it lacks and forgets all beyond `most` entries, so that its memory is bounded."""

    def __init__(self, compute, most: int = 400_000):
        super().__init__()
        self.compute, self.most = compute, most

    def __missing__(self, key):
        if len(self) >= self.most:
            self.clear()
        value = self[key] = self.compute(key)
        return value
