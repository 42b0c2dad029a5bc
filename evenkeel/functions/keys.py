"""Hashes and key normalisation."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def h32(*parts: Column | str) -> Column:
    """32 bits of the md5 of the parts joined by `|`, as a long; other engines compute the same number."""
    columns = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *columns).cast("binary")), 1, 8), 16, 10).cast("long")


def unit(hash32: Column) -> Column:
    """[0, 1) from a 32-bit hash."""
    return hash32 / float(1 << 32)


def row_hash(df: DataFrame, seed: int, columns: list[str] | None = None) -> Column:
    """A repeatable 32-bit hash of a row. Routing never uses rand(): a recomputed task must route as before.

    Maps can't be hashed and are left out; rows alike in all else go together, which harms balance only.
    """
    usable = columns or [f.name for f in df.schema.fields if not isinstance(f.dataType, T.MapType | T.VariantType)]
    return F.pmod(F.xxhash64(F.lit(seed), *(F.col(f"`{c}`") for c in usable)), F.lit(1 << 32))


def normalised(key: Column, kind: T.DataType) -> Column:
    """-0.0 becomes 0.0, as equality has it; ordering puts NaN last by itself."""
    return F.when(key == 0, F.lit(0).cast(kind)).otherwise(key) if isinstance(kind, T.FloatType | T.DoubleType) else key


def named(column: str) -> Column:
    """A column by its whole name, dots included."""
    return F.col("`" + column.replace("`", "``") + "`")


def key_of(columns: list[str]) -> Column:
    """A single orderable key; several columns become a struct, compared from left to right."""
    return named(columns[0]) if len(columns) == 1 else F.struct(*(named(c).alias(f"k{i}") for i, c in enumerate(columns)))


def missing(columns: list[str]) -> Column:
    """Whether any of the key's columns is null: such a row meets nothing."""
    out = named(columns[0]).isNull()
    for c in columns[1:]:
        out = out | named(c).isNull()
    return out


def fresh_names(stem: str, *frames: DataFrame) -> Iterator[str]:
    """Column names that none of the frames has in any case of letters."""
    taken = {c.lower() for df in frames for c in df.columns}
    return (name for name in (f"{stem}{i}" for i in count()) if name not in taken)


def common_type(spark: SparkSession, a: T.DataType, b: T.DataType) -> T.DataType:
    """The type in which Spark compares values of two types; an error where it has none."""
    if a == b:
        return a
    strings = [isinstance(t, T.StringType) for t in (a, b)]
    if strings[0] != strings[1] and spark.conf.get("spark.sql.ansi.enabled", "true") != "true":
        return a if strings[1] else b
    both = spark.createDataFrame([], T.StructType([T.StructField("a", a), T.StructField("b", b)]))
    try:
        return both.select(F.coalesce("a", "b").alias("c")).schema["c"].dataType
    except AnalysisException as e:
        raise ValueError(f"keys of {a.simpleString()} and {b.simpleString()} have no common type") from e
