"""The scalar-skew generator: integer attributes with one hot constant in exactly so many rows."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import h32
from .tables import load, written

#: The published attributes and the relation size that they refer to. Fixed values.
HOT_ROWS = (1, 10, 100, 1000, 10000, 20000, 30000, 40000, 50000)
BASE_ROWS = 500_000
TUPLE_BYTES = 100
#: What identifies a row of lineitem.
LINEITEM_ID = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")


def scaled(hot: int, n: int, rule: str = "linear") -> int:
    """The hot rows of n that stand for `hot` of the published size: in proportion, or so that products keep theirs."""
    if hot == 1:
        return 1
    share = n / BASE_ROWS
    # half up, as SQL rounds
    return max(1, math.floor(hot * (share if rule == "linear" else math.sqrt(share)) + 0.5))


def _cut(counts: DataFrame, place: int) -> tuple[int, int, int] | None:
    """Of value and n: the value that holds the row at `place` of all in order, the rows before it and its own."""
    before = 0
    for value, n in sorted(map(tuple, counts.collect())):
        if before + n >= place:
            return value, before, n
        before += n
    return None


def least_rows(df: DataFrame, rank: Column, row_id: str, hot: int) -> Column:
    """Whether a row is among the `hot` first by (rank, row_id); ranks have 32 bits and row_id is unique.

    A comparison with the last of them, found from counts by the rank's upper and then its lower half: at most 2^16 counts
    at a time reach the driver, and ids only where the cut falls among rows of one rank. Nothing is sorted or joined.
    """
    if hot < 1:
        return F.lit(False)
    ranks = df.select(rank.alias("rank"), F.col(row_id).alias("id"))
    if hot == 1:
        first = ranks.agg(F.min(F.struct("rank", "id")).alias("first")).first()["first"]
        return F.lit(True) if first is None else (rank == first["rank"]) & (F.col(row_id) == F.lit(first["id"]))
    upper = _cut(ranks.groupBy(F.shiftright("rank", 16)).count(), hot)
    if upper is None:
        return F.lit(True)
    near = ranks.where(F.shiftright("rank", 16) == upper[0])
    last, before, n = _cut(near.groupBy("rank").count(), hot - upper[1])
    left = hot - upper[1] - before
    if left == n:
        return rank <= last
    ids = sorted(r["id"] for r in near.where(F.col("rank") == last).select("id").collect())  # some 2^-32 of the rows
    return (rank < last) | ((rank == last) & (F.col(row_id) <= F.lit(ids[left - 1])))


def scalar_skew(df: DataFrame, row_id: str, hot: int, n: int, seed: str, name: str = "x", keep: bool = False) -> DataFrame:
    """Adds `name`: 1 in the `hot` rows whose hash of seed and row_id is least, else 2 + hash mod (n - 1).

    keep writes rows and hashes first, so that md5 is computed once and not by each pass.
    """
    hashed = df.select("*", h32(F.lit(seed), F.col(row_id)).alias("_rank"), h32(F.lit(f"{seed}v"), F.col(row_id)).alias("_value"))
    hashed = written(hashed) if keep else hashed
    is_hot = least_rows(hashed, F.col("_rank"), row_id, hot)
    cold = 2 + F.col("_value") % F.lit(max(1, n - 1))
    return hashed.withColumn(name, F.when(is_hot, F.lit(1)).otherwise(cold).cast("long")).drop("_rank", "_value")


def relation(spark: SparkSession, sf_dir: str, seed: str, attributes: dict[str, int], n: int | None = None, padded: bool = False, keep: bool = False) -> DataFrame:
    """rid, pay and the attributes (name -> hot rows) on lineitem's rows; padded tuples have 100 bytes."""
    base = load(spark, sf_dir, "lineitem")
    n = n or base.count()
    df = base.select(F.concat_ws("|", *(F.col(c).cast("string") for c in LINEITEM_ID)).alias("rid"), F.col("l_partkey").alias("pay"))
    for name, hot in attributes.items():
        df = scalar_skew(df, "rid", hot, n, f"{seed}{name}", name, keep)
    if padded:
        df = df.withColumn("pad", F.rpad("rid", TUPLE_BYTES - 8 * (1 + len(attributes)), "."))
    return df


def register_source(spark: SparkSession) -> None:
    """A Python data source `scalar_skew` (options rows, hot, seed, partitions): id long, x long.

    Partition p makes its own rows; the hot ones are the first of a fixed affine permutation of the ids.
    """
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Part(InputPartition):
        pass

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.hot = int(options.get("rows", 1000)), int(options.get("hot", 1))
            self.seed, self.parts = int(options.get("seed", 1)), int(options.get("partitions", 8))

        def partitions(self):
            return [Part(p) for p in range(self.parts)]

        def read(self, partition):
            import numpy as np

            factor = next(f for f in range(self.n // 3 + 2 * self.seed + 1, 10 * self.n + 10) if math.gcd(f, self.n) == 1)
            for i in range(partition.value, self.n, self.parts):
                is_hot = i * factor % self.n < self.hot
                yield i, 1 if is_hot else 2 + int(np.random.default_rng((self.seed, i)).integers(0, max(1, self.n - 1)))

    class ScalarSkew(DataSource):
        @classmethod
        def name(cls):
            return "scalar_skew"

        def schema(self):
            return "id long, x long"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(ScalarSkew)
