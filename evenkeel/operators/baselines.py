"""What the methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from collections.abc import Callable

from ..functions.keys import fresh_names, row_hash
from .assign import assign_lpt
from .joins import dealt_join, key_pairs, local_method, sides_of, with_keys
from .routing import route_buckets, route_everywhere, route_hash
from .splitters import SplitTable


def _inner(build: DataFrame, probe: DataFrame, on, k: int, left_route: Callable, right_route: Callable) -> DataFrame:
    """An inner join of two sides routed by functions of a frame, its keys and the routing column's name."""
    s = sides_of(build, probe, on)
    names = fresh_names("_pid", s.left, s.right)
    pids = next(names), next(names)
    lk, rk = [a for a, _ in s.pairs], [b for _, b in s.pairs]
    routed = left_route(with_keys(s.left, lk), lk, pids[0]), right_route(with_keys(s.right, rk), rk, pids[1])
    return s.finished(dealt_join(*routed, s.pairs, pids, "inner", k, local_method(s.left, k, "auto", False)), "inner")


def hashed_buckets_join(build: DataFrame, probe: DataFrame, on, k: int = 30, per_processor: int = 60, portable: bool = False) -> DataFrame:
    """Many hash buckets for each processor, dealt round robin: evens out keys, can't divide one."""
    route = lambda df, keys, pid: route_buckets(df, keys, k, per_processor, None, portable, pid)
    return _inner(build, probe, on, k, route, route)


def scheduled_buckets(build: DataFrame, probe: DataFrame, on, k: int, per_processor: int) -> list[int]:
    """Each bucket's processor by longest first, from exact counts over both whole sides."""
    s = sides_of(build, probe, on)
    buckets = k * per_processor

    def counts(df: DataFrame, keys: list[str]) -> dict[int, int]:
        # one row for each bucket comes to the driver
        bucket = next(fresh_names("_bucket", df))
        return {r[0]: r["n"] for r in route_hash(df.select(*keys), keys, buckets, pid=bucket).groupBy(bucket).agg(F.count("*").alias("n")).collect()}

    b, p = counts(s.left, [x for x, _ in s.pairs]), counts(s.right, [y for _, y in s.pairs])
    return assign_lpt([float(b.get(i, 0) + p.get(i, 0)) for i in range(buckets)], k)


def scheduled_buckets_join(build: DataFrame, probe: DataFrame, on, k: int = 30, per_processor: int = 60) -> DataFrame:
    """Hash buckets scheduled by full-scan statistics: two extra passes."""
    lower = scheduled_buckets(build, probe, on, k, per_processor)
    route = lambda df, keys, pid: route_buckets(df, keys, k, per_processor, lower, False, pid)
    return _inner(build, probe, on, k, route, route)


def fragment_replicate_join(build: DataFrame, probe: DataFrame, on, k: int = 30) -> DataFrame:
    """Building rows dealt by the row, probing rows to all k processors: immune to skew, k times the probing side."""
    deal = lambda df, keys, pid: df.withColumn(pid, F.pmod(row_hash(df, 23), F.lit(k)).cast("int"))
    copy = lambda df, keys, pid: df.withColumn(pid, F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    return _inner(build, probe, on, k, deal, copy)


def send_all_join(build: DataFrame, probe: DataFrame, on, table: SplitTable) -> DataFrame:
    """A negative control that repeats answers: spanning keys of both sides go everywhere."""
    route = lambda df, keys, pid: route_everywhere(df, keys, table, pid)
    return _inner(build, probe, on, table.k, route, route)


def spark_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", hint: str | None = None) -> DataFrame:
    """Spark's own join: hint is broadcast, merge, shuffle_hash or None (its choice, with adaptive skew splitting)."""
    pairs = key_pairs(on)
    build = build.hint(hint) if hint else build
    if all(a == b for a, b in pairs):
        return build.join(probe, [a for a, _ in pairs], how)
    condition = F.lit(True)
    for a, b in pairs:
        condition = condition & (build[a] == probe[b])
    return build.join(probe, condition, how)


def salted_join(build: DataFrame, probe: DataFrame, on, fan_out: int = 8) -> DataFrame:
    """Building rows get one of `fan_out` salts, probing rows all of them, whether their key is hot or not."""
    s = sides_of(build, probe, on)
    names = fresh_names("_salt", s.left, s.right)
    mine, other = next(names), next(names)
    a = s.left.withColumn(mine, F.pmod(row_hash(s.left, 29), F.lit(fan_out)).cast("int"))
    b = s.right.withColumn(other, F.explode(F.sequence(F.lit(0), F.lit(fan_out - 1))))
    condition = F.col(mine) == F.col(other)
    for x, y in s.pairs:
        condition = condition & (F.col(x) == F.col(y))
    return s.finished(a.join(b, condition), "inner")


def nested_loop_join(build: DataFrame, probe: DataFrame, condition, most_rows: int = 5000) -> DataFrame:
    """All pairs, then a filter: for tests on small inputs only."""
    if build.count() > most_rows or probe.count() > most_rows:
        raise ValueError("a nested loop is for small inputs")
    return build.crossJoin(probe).where(condition)
