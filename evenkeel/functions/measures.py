"""Load and accuracy measures over logical processors, computed from routed frames; exact on any machine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.routing import PID
from ..operators.splitters import SplitTable


def load(routed: DataFrame, name: str = "rows") -> DataFrame:
    """pid, rows."""
    return routed.groupBy(PID).agg(F.count("*").alias(name))


def build_load(routed: DataFrame) -> DataFrame:
    return load(routed, "build_rows")


def probe_load(routed: DataFrame) -> DataFrame:
    return load(routed, "probe_rows")


def _key_counts(routed: DataFrame, on: str, name: str) -> DataFrame:
    return routed.groupBy(PID, F.col(on).alias("key")).agg(F.count("*").alias(name))


def output_load(build: DataFrame, probe: DataFrame, build_on: str, probe_on: str) -> DataFrame:
    """pid, output_rows of the join, from counts by key: the result itself is never made."""
    b, p = _key_counts(build, build_on, "b"), _key_counts(probe, probe_on, "p")
    return b.join(p, [PID, "key"]).groupBy(PID).agg(F.sum(F.col("b") * F.col("p")).alias("output_rows"))


def loads(build: DataFrame, probe: DataFrame, build_on: str, probe_on: str, k: int) -> DataFrame:
    """pid, build_rows, probe_rows, output_rows, cost for all k processors, idle ones with zeros. Each side is read once."""
    everyone = build.sparkSession.range(k).select(F.col("id").cast("int").alias(PID))
    counts = _key_counts(build, build_on, "b").join(_key_counts(probe, probe_on, "p"), [PID, "key"], "full")  # null keys meet nothing
    found = counts.groupBy(PID).agg(F.sum("b").alias("build_rows"), F.sum("p").alias("probe_rows"), F.sum(F.col("b") * F.col("p")).alias("output_rows"))
    out = everyone.join(found, PID, "left").select(PID, *(F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("build_rows", "probe_rows", "output_rows")))
    return out.withColumn("cost", F.col("build_rows") + F.col("probe_rows") + F.col("output_rows"))


def makespan(all_loads: DataFrame) -> DataFrame:
    """The largest cost of a processor, and the mean."""
    return all_loads.agg(F.max("cost").alias("makespan"), F.round(F.avg("cost"), 3).alias("mean_cost"))


def imbalance(all_loads: DataFrame, column: str = "cost") -> DataFrame:
    """max / mean, max / min and spread in percent of a load."""
    c = F.col(column)
    return all_loads.agg(
        F.max(c).alias("most"), F.min(c).alias("least"),
        F.round(F.max(c) / F.avg(c), 6).alias("max_over_mean"),
        F.round(F.max(c) / F.nullif(F.min(c), F.lit(0)), 6).alias("max_over_min"),
        F.round(100 * (F.max(c) - F.min(c)) / F.nullif(F.min(c), F.lit(0)), 6).alias("spread_percent"),
    )


def hot_spread(routed: DataFrame, on: str, value) -> DataFrame:
    """pid, hot_rows: where the rows of one value are."""
    return routed.where(F.col(on) == F.lit(value)).groupBy(PID).agg(F.count("*").alias("hot_rows"))


def fits_memory(routed: DataFrame, on: str, capacity_rows: int) -> DataFrame:
    """Whether the rows of each processor's most frequent key fit its memory; a hash table can't split one key."""
    most = _key_counts(routed, on, "n").agg(F.coalesce(F.max("n"), F.lit(0)).alias("hot_rows"))
    return most.select("hot_rows", (F.col("hot_rows") <= capacity_rows).alias("fits"))


def replication(routed: DataFrame, original_rows: int) -> DataFrame:
    """Rows after replication, and the copies among them."""
    return routed.agg(F.count("*").alias("routed_rows")).select("routed_rows", (F.col("routed_rows") - original_rows).alias("extra_rows"))


def bucket_count(routed: DataFrame, capacity_rows: int) -> DataFrame:
    """pid, buckets that the building rows need at a time, and rows that are spooled past the first."""
    out = build_load(routed)
    return out.select(PID, F.ceil(F.col("build_rows") / capacity_rows).cast("long").alias("buckets"), F.greatest(F.lit(0), F.col("build_rows") - capacity_rows).cast("long").alias("spooled_rows"))


def split_error(df: DataFrame, on: str, table: SplitTable) -> DataFrame:
    """Largest deviation of a range from n / P rows when each key goes to its first candidate."""
    from ..operators.routing import route_subset

    sizes = route_subset(df, [on], table, keep_range=True).groupBy("range_id").agg(F.count("*").alias("n"))
    all_ranges = df.sparkSession.range(table.parts).select(F.col("id").cast("int").alias("range_id"))
    filled = all_ranges.join(sizes, "range_id", "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return filled.agg(F.round(F.max(F.abs(F.col("n") - F.lit(df.count() / table.parts))), 6).alias("largest_deviation"))


def estimate_error(spark: SparkSession, costs: list[dict], actual: DataFrame, table: SplitTable) -> DataFrame:
    """Relative error of the estimated cost of each processor against its exact load."""
    by_pid: dict[int, float] = {}
    for c in costs:
        by_pid[table.lower[c["range"]]] = by_pid.get(table.lower[c["range"]], 0.0) + c["cost"]
    estimated = spark.createDataFrame(list(by_pid.items()), "pid int, estimated double")
    return actual.join(estimated, PID).select(PID, "cost", "estimated", (F.abs(F.col("estimated") - F.col("cost")) / F.greatest(F.col("cost"), F.lit(1))).alias("error"))


def selectivity(all_loads: DataFrame) -> DataFrame:
    """pid, output / (build x probe)."""
    return all_loads.where("build_rows > 0 and probe_rows > 0").select(PID, F.round(F.col("output_rows") / (F.col("build_rows").cast("double") * F.col("probe_rows")), 12).alias("selectivity"))


def self_join_size(df: DataFrame, on: str) -> DataFrame:
    """Sum of squared frequencies, the number of rows, and the largest share."""
    counts = df.groupBy(on).agg(F.count("*").alias("n"))
    return counts.agg(F.sum(F.col("n") * F.col("n")).alias("pairs"), F.sum("n").alias("rows"), F.max("n").alias("largest"))


def buffer_pages(k: int, ranges: int, levels: int) -> int:
    """Output buffers that a processor holds: one for each range, or one for each processor behind two levels."""
    return k * ranges if levels == 1 else k
