"""Routing columns: one processor for each row of the subset side, all of a key's processors for the replicated side."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keys import fresh_names, h32, key_of, missing, named, normalised, row_hash, unit
from .splitters import SplitTable, int_array, pick, processor, with_ranges

PID = "pid"


def _key(df: DataFrame, on: list[str]) -> tuple[Column, object]:
    """The routing key and its type."""
    kind = df.select(key_of(on).alias("key")).schema["key"].dataType
    if len(on) == 1:
        return normalised(named(on[0]), kind), kind
    return F.struct(*(normalised(named(c), f.dataType).alias(f.name) for c, f in zip(on, kind.fields, strict=True))), kind


def _free(df: DataFrame, *names: str) -> None:
    """Routing columns never take the place of the frame's own."""
    clash = {n.lower() for n in names} & {c.lower() for c in df.columns}
    if clash:
        raise ValueError(f"the frame has columns {sorted(clash)}: give the routing column another name")


def route_hash(df: DataFrame, on: list[str], k: int, portable: bool = False, pid: str = PID) -> DataFrame:
    """pid by hash of the key; `portable` uses a hash that SQL engines share. Null keys are dealt by the whole row."""
    _free(df, pid)
    by_key = F.pmod(h32(*(named(c).cast("string") for c in on)), F.lit(k)) if portable else F.pmod(F.xxhash64(*(named(c) for c in on)), F.lit(k))
    return df.withColumn(pid, F.when(missing(on), F.pmod(row_hash(df, 11), F.lit(k))).otherwise(by_key).cast("int"))


def route_buckets(df: DataFrame, on: list[str], k: int, per_processor: int, lower: list[int] | None = None, portable: bool = False, pid: str = PID) -> DataFrame:
    """Many hash buckets for each processor, dealt round robin or by `lower`. One key still has one bucket."""
    _free(df, pid)
    bucket = next(fresh_names("_bucket", df))
    routed = route_hash(df, on, k * per_processor, portable, bucket)
    to = F.pmod(bucket, F.lit(k)) if lower is None else F.element_at(int_array(lower), F.col(bucket) + 1)
    return routed.withColumn(pid, to.cast("int")).drop(bucket)


def _uniform(df: DataFrame, seed: int, row_id: list[str] | None) -> Column:
    return unit(h32(F.lit(f"pick{seed}"), *(named(c).cast("string") for c in row_id))) if row_id else unit(row_hash(df, seed))


def route_subset(df: DataFrame, on: list[str], table: SplitTable, seed: int = 17, row_id: list[str] | None = None, keep_range: bool = False, pid: str = PID) -> DataFrame:
    """Each row to one candidate range, chosen by a hash of the row (of row_id by md5, which SQL can repeat).

    keep_range leaves the range's number in range_id.
    """
    _free(df, pid, *(["range_id"] if keep_range else []))
    names = fresh_names("_route", df)
    found, at = next(names), "range_id" if keep_range else next(names)
    key, kind = _key(df, on)
    u = _uniform(df, seed, row_id)
    chosen = with_ranges(df, table, key, kind, found).withColumn(at, pick(table, F.col(found), u))
    to = F.when(missing(on), F.pmod(row_hash(df, seed), F.lit(table.k)).cast("int")).otherwise(processor(table, F.col(found), F.col(at)))
    out = chosen.withColumn(pid, to).drop(found)
    return out if keep_range else out.drop(at)


def route_replicate(df: DataFrame, on: list[str], table: SplitTable, pid: str = PID) -> DataFrame:
    """Each row to every processor that holds a candidate range, once; arrays are built for keys with several only."""
    _free(df, pid)
    found = next(fresh_names("_route", df))
    key, kind = _key(df, on)
    lo, hi = F.col(f"{found}.lo"), F.col(f"{found}.hi")
    to = lambda r: processor(table, F.col(found), r)
    many = F.array_distinct(F.transform(F.sequence(lo, hi), to))
    return with_ranges(df, table, key, kind, found).withColumn(pid, F.explode(F.when(lo == hi, F.array(to(lo))).otherwise(many))).drop(found)


def route_everywhere(df: DataFrame, on: list[str], table: SplitTable, pid: str = PID) -> DataFrame:
    """A negative control: spanning keys of both sides to all their processors gives every such pair several times."""
    return route_replicate(df, on, table, pid)


def split_table_of(spark, table: SplitTable) -> DataFrame:
    """range_id, low, high, pid as rows, for inspection; ends are null at the outside."""
    ends = [None, *table.splits, None]
    rows = [(i, None if ends[i] is None else str(ends[i]), None if ends[i + 1] is None else str(ends[i + 1]), table.lower[i]) for i in range(table.parts)]
    return spark.createDataFrame(rows, "range_id int, low string, high string, pid int")
