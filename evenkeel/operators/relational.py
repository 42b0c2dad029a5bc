"""Operators around the joins: band and as-of joins, skew-aware aggregation, sorts by sampled ranges, hot keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .routing import PID, route_subset
from .sampling import sample_keys
from .splitters import SplitTable, lookup, sample_splits, with_ranges


def band_join(left: DataFrame, right: DataFrame, left_on: str, right_on: str, below, above, parts: int = 32, n_samples: int = 4096) -> DataFrame:
    """Pairs with right_on between left_on - below and left_on + above.

    Ranges are cut from a sample of the right side; a right row has one range, a left row all that its band meets, so
    each pair meets once. below and above are numbers, or intervals for timestamps.
    """
    sample, _ = sample_keys(right, [right_on], n_samples)
    table = sample_splits(sample, parts, "lower")
    kind = right.schema[right_on].dataType
    low, high = F.col(left_on) - below, F.col(left_on) + above
    at = lambda c: lookup(table, c.cast(kind), kind)["lo"]
    a = left.where(F.col(left_on).isNotNull()).withColumn("_range", F.explode(F.sequence(at(low), at(high))))
    b = right.where(F.col(right_on).isNotNull()).withColumn("_at", at(F.col(right_on)))
    return a.join(b, (F.col("_range") == F.col("_at")) & F.col(right_on).between(low, high)).drop("_range", "_at")


def asof_join(left: DataFrame, right: DataFrame, by: tuple[str, str], time: tuple[str, str], values: list[str], id_column: str) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before its time.

    Both sides are laid end to end and a window carries the last right row forward; ties take the greatest values.
    """
    cells = F.struct(F.col(time[1]).alias("t"), *values)
    a = left.select(F.col(by[0]).alias("_by"), F.col(time[0]).alias("_time"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(cells.alias("c")).schema["c"].dataType).alias("_found"), F.col(id_column).alias("_id"))
    b = right.select(F.col(by[1]).alias("_by"), F.col(time[1]).alias("_time"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), cells.alias("_found"), F.lit(None).cast(a.schema["_id"].dataType).alias("_id"))
    order = W.partitionBy("_by").orderBy("_time", "_side", "_found", "_id").rowsBetween(W.unboundedPreceding, 0)
    met = a.unionByName(b).withColumn("_last", F.last("_found", ignorenulls=True).over(order)).where("_side = 1")
    return met.select("_row.*", *(F.col(f"_last.{v}").alias(v) for v in values))


def sample_hot_keys(df: DataFrame, on: str, n_samples: int = 8192, least_share: float = 0.01) -> list:
    """Keys that hold at least a share of a sample."""
    sample, _ = sample_keys(df, [on], n_samples)
    counts: dict = {}
    for v in sample:
        counts[v] = counts.get(v, 0) + 1
    return [v for v, c in sorted(counts.items(), key=lambda x: -x[1]) if c >= least_share * len(sample)]


def hot_keys_exact(df: DataFrame, on: str, top: int) -> DataFrame:
    """The most frequent keys with their counts; ties by key."""
    return df.groupBy(on).agg(F.count("*").alias("n")).orderBy(F.desc("n"), on).limit(top)


def skew_group_by(df: DataFrame, keys: list[str], partial: dict[str, Column], final: dict[str, Column], salts: int = 16, hot: list | None = None) -> DataFrame:
    """Two-stage aggregation: hot keys (of the first key column, sampled if not given) are dealt over `salts` groups.

    partial: aggregates over rows; final: over the partial columns. For aggregates that Spark can't pre-aggregate in
    the mapper, such as collected lists, this bounds what one task holds.
    """
    from ..functions.keys import row_hash

    hot = sample_hot_keys(df, keys[0]) if hot is None else hot
    salt = F.when(F.col(keys[0]).isin(hot), F.pmod(row_hash(df, 31), F.lit(salts))).otherwise(0) if hot else F.lit(0)
    first = df.withColumn("_salt", salt).groupBy(*keys, "_salt").agg(*(c.alias(n) for n, c in partial.items()))
    return first.groupBy(*keys).agg(*(c.alias(n) for n, c in final.items()))


def range_sort(df: DataFrame, on: str, parts: int, n_samples: int | None = None) -> DataFrame:
    """Rows in global order of (pid, on): sampled ranges, one exchange, a sort in each."""
    sample, _ = sample_keys(df, [on], n_samples or 64 * parts)
    table = sample_splits(sample, parts, "lower")
    return route_subset(df, [on], table).repartitionById(max(1, table.parts), F.col(PID)).sortWithinPartitions(PID, on)


def positions(df: DataFrame, on: str, parts: int, tie: str) -> DataFrame:
    """Adds position (from 0) in the order of (on, tie), by ranges: no window spans all rows."""
    sorted_rows = range_sort(df, on, parts)
    sizes = {r[PID]: r["n"] for r in sorted_rows.groupBy(PID).agg(F.count("*").alias("n")).collect()}  # one row for each range
    before, total = {}, 0
    for p in sorted(sizes):
        before[p], total = total, total + sizes[p]
    base = F.create_map(*(F.lit(x) for p, b in before.items() for x in (p, b)))[F.col(PID)] if before else F.lit(0)
    return sorted_rows.withColumn("position", F.row_number().over(W.partitionBy(PID).orderBy(on, tie)) - 1 + base).drop(PID)


def equi_depth(df: DataFrame, on: str, parts: int) -> DataFrame:
    """Exact and sketched quantiles at i / parts, to compare with split tables."""
    shares = [i / parts for i in range(1, parts)]
    both = df.agg(F.percentile(on, shares).alias("exact"), F.percentile_approx(on, shares, 10_000).alias("sketched"))
    return both.select(F.posexplode(F.arrays_zip("exact", "sketched")).alias("i", "q")).select((F.col("i") + 1).alias("i"), "q.exact", "q.sketched")


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Whether two frames are one multiset."""
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def range_lookup(df: DataFrame, on: str, table: SplitTable) -> DataFrame:
    """Adds lo and hi, the candidate ranges of each row."""
    kind = df.schema[on].dataType
    return with_ranges(df, table, F.col(on), kind, "_f").select("*", F.col("_f.lo").alias("lo"), F.col("_f.hi").alias("hi")).drop("_f")
