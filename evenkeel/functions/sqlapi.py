"""The methods from SQL and Python functions: a vectorised range lookup, a split aggregate and a split-table function."""

from __future__ import annotations

from bisect import bisect_right

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.routing import route_replicate, route_subset
from ..operators.splitters import SplitTable, int_array, sample_splits


def arrow_lookup(table: SplitTable):
    """A pandas UDF: number of splits below a key, that is the first range that it may go to under "upper"."""
    splits = np.array(table.splits)

    @F.pandas_udf("int")
    def first_range(keys: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(splits, keys.to_numpy(), side="left").astype("int32"))

    return first_range


def bucketizer_lookup(df: DataFrame, on: str, table: SplitTable, output: str = "range_id") -> DataFrame:
    """Spark's own binary search, over doubles: exact for integers up to 2**53 and one candidate ("lower") only."""
    from pyspark.ml.feature import Bucketizer

    u = [float(x) for x in table.distinct]
    base = int_array([0] + [bisect_right(table.splits, x) for x in table.distinct])
    found = Bucketizer(splits=[-float("inf"), *u, float("inf")], inputCol="_d", outputCol="_b", handleInvalid="keep").transform(df.withColumn("_d", F.col(on).cast("double")))
    return found.withColumn(output, F.element_at(base, F.col("_b").cast("int") + 1)).drop("_d", "_b")


def splits_of_groups(df: DataFrame, group: str, on: str, parts: int) -> DataFrame:
    """group, splits: each group's partitioning vector; a grouped function, so groups must fit a worker."""

    def cut(pdf: pd.DataFrame) -> pd.DataFrame:
        keys = np.sort(pdf[on].to_numpy())
        return pd.DataFrame({group: [pdf[group].iloc[0]], "splits": [[int(keys[i * len(keys) // parts]) for i in range(1, parts)]]})

    kind = df.select(group).dtypes[0][1]
    return df.select(group, on).where(F.col(on).isNotNull()).groupBy(group).applyInPandas(cut, f"`{group}` {kind}, splits array<bigint>")


def register(spark: SparkSession) -> None:
    """split_table(values, parts): a table function of range_id, low, high, share_of_low for long values."""

    @F.udtf(returnType="range_id int, low bigint, high bigint, weight_of_low double")
    class SplitTableFunction:
        def eval(self, values, parts: int):
            table = sample_splits([int(v) for v in values], parts, "weighted")
            ends = [None, *table.splits, None]
            for i in range(table.parts):
                share = table.candidates(ends[i]).get(i, 0.0) if ends[i] is not None else None
                yield i, ends[i], ends[i + 1], share

    spark.udtf.register("split_table", SplitTableFunction)


def register_routed(build: DataFrame, probe: DataFrame, on: tuple[str, str], table: SplitTable, names: tuple[str, str] = ("routed_build", "routed_probe")) -> None:
    """Temporary views of both routed sides: a range join is then SQL on (pid, key)."""
    from pyspark.sql.functions import col

    route_subset(build, [on[0]], table).repartitionById(table.k, col("pid")).createOrReplaceTempView(names[0])
    route_replicate(probe, [on[1]], table).repartitionById(table.k, col("pid")).createOrReplaceTempView(names[1])
