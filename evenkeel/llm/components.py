"""Connected components of an undirected graph, by DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def _least(edges: DataFrame) -> DataFrame:
    """Each u with the least of itself and its neighbours; aggregated before the shuffle, so hubs cost little."""
    return edges.groupBy(F.col("u").alias("n")).agg(F.min("v").alias("m")).select("n", F.least("n", "m").alias("m"))


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, component (its least node) for every node of edges (u, v).

    Rounds of two steps: link every larger neighbour to the least one, then every smaller neighbour and the node itself.
    A round at least halves the longest path; edges never exceed their first number. A hub's edges meet its minimum in a
    join, whose hot side Spark may split. Null ends and loops are ignored; no edges give no rows.
    """
    edges = written(edges.where("u is not null and v is not null and u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = _state(edges)
    for _ in range(most_rounds):
        if not state[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.join(_least(both), F.col("u") == F.col("n")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = large.join(_least(large), F.col("u") == F.col("n")).select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        edges, before = written(small), state
        if (state := _state(edges)) == before:
            break
    else:
        raise RuntimeError("components did not settle")
    roots = edges.select(F.col("v").alias("node")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
