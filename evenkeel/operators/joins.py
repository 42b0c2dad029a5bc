"""The join methods: plain hash redistribution and the sampled range methods, for all join types.

All share one shape: a routing column on both sides, one exchange each that deals rows by it, and a local join on
(processor, key). Sampling runs first, on the keys alone; the join that is returned is lazy.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keys import common_type, fresh_names, key_of, missing, named
from .assign import assign_lpt, assign_round_robin, range_costs
from .routing import route_hash, route_replicate, route_subset
from .sampling import sample_keys
from .splitters import SplitTable, exact_splits, sample_splits, with_ranges

HOWS = ("inner", "left", "right", "full", "semi", "anti")
#: Samples for each range when none are asked for.
SAMPLES_PER_RANGE = 8


@dataclass(frozen=True)
class Options:
    """k: processors (shuffle partitions); ranges: per processor; subset: the side whose rows go to one range each.

    local: "merge" sorts and spills, so that a partition beyond memory still ends; "hash" builds one side in memory and
    fails if it can't; "auto" takes hash where that side is surely small. unit: what is sampled, a "row", a "page" of a file or pages by "strata" (files).
    assign: round_robin, lpt, or a function of costs and k that gives each range's processor.
    """

    how: str = "inner"
    k: int = 30
    ranges: int = 1
    n_samples: int | None = None
    membership: str = "upper"
    assign: str | Callable = "round_robin"
    balance: str = "build"
    subset: str = "build"
    local: str = "auto"
    stats: str = "sample"
    output: str | Callable = "uniform"
    seed: int = 17
    row_id: tuple[str, ...] = ()
    residual: Column | Callable | None = None
    unit: str = "row"


def key_pairs(on) -> list[tuple[str, str]]:
    """Names, or (left, right) pairs, as pairs."""
    return [(c, c) if isinstance(c, str) else tuple(c) for c in ([on] if isinstance(on, str) else on)]


def _place(df: DataFrame, name: str) -> int:
    exact = [i for i, c in enumerate(df.columns) if c == name] or [i for i, c in enumerate(df.columns) if c.lower() == name.lower()]
    if len(exact) != 1:
        raise ValueError(f"{len(exact)} columns are called {name}")
    return exact[0]


@dataclass(frozen=True)
class Sides:
    """Two frames under names of which no two are alike, their keys in one type a pair, and the way back.

    A right column whose name the left has too is renamed while the join runs. Keys of different types get a helper
    column in the type that Spark would compare them in, so that hashes, samples, splits and the join itself agree.
    """

    left: DataFrame
    right: DataFrame
    pairs: list[tuple[str, str]]
    outer: tuple[tuple[tuple[str, str], ...], tuple[tuple[str, str], ...]]  # (name here, own name) of each side
    shared: dict[str, str]  # left key -> right key, for keys of one name
    residual: Column | None

    def finished(self, out: DataFrame, how: str) -> DataFrame:
        """Own names again: the left's columns, then the right's but for keys of one name; both sides' equal names stay."""
        mine, other = self.outer
        key = {
            "right": lambda a: F.col(self.shared[a]),
            "full": lambda a: F.coalesce(F.col(a), F.col(self.shared[a])),
        }.get(how, F.col)
        columns = [(key(a) if a in self.shared else named(a)).alias(name) for a, name in mine]
        if how not in ("semi", "anti"):
            columns += [named(b).alias(name) for b, name in other if b not in self.shared.values()]
        return out.select(*columns)


def sides_of(build: DataFrame, probe: DataFrame, on, residual: Column | Callable | None = None) -> Sides:
    """residual: a further condition as a Column, in which a name that both sides have means the building side's, or a
    function of two lookups, `lambda b, p: b("x") < p("x")`."""
    names = fresh_names("_side", build, probe)
    seen: set[str] = set()
    outer, plain = [], []
    for df in (build, probe):
        here = []
        for c in df.columns:
            here.append(next(names) if c.lower() in seen else c)
            seen.add(c.lower())
        outer.append(tuple(zip(here, df.columns, strict=True)))
        # toDF renames by position, so that a frame may have one name twice
        plain.append(df if here == df.columns else df.toDF(*here))
    pairs, shared = [], {}
    for x, y in key_pairs(on):
        i, j = _place(build, x), _place(probe, y)
        a, b = outer[0][i][0], outer[1][j][0]
        if build.columns[i] == probe.columns[j]:
            shared[a] = b
        kinds = build.schema.fields[i].dataType, probe.schema.fields[j].dataType
        kind = common_type(build.sparkSession, *kinds)
        typed = []
        for side, (c, own) in enumerate(((a, kinds[0]), (b, kinds[1]))):
            typed.append(c if own == kind else next(names))
            if own != kind:
                plain[side] = plain[side].withColumn(typed[side], named(c).cast(kind))
        pairs.append(tuple(typed))
    if callable(residual) and not isinstance(residual, Column):
        lookups = [lambda c, side=side, df=df: named(outer[side][_place(df, c)][0]) for side, df in enumerate((build, probe))]
        residual = residual(*lookups)
    return Sides(plain[0], plain[1], pairs, tuple(outer), shared, residual)


_HINT = {"hash": "shuffle_hash", "merge": "merge"}
#: Bytes, as Catalyst estimates them, of a building side that "auto" hashes in memory: of one processor's even share where
#: ranges divide hot keys, of the whole side where one processor may get most of it.
HASHED_SHARE, HASHED_WHOLE = 64 << 20, 256 << 20


def local_method(df: DataFrame, k: int, local: str, divided: bool) -> str:
    """What "auto" stands for; no job runs."""
    if local != "auto":
        return local
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return "hash" if size <= (HASHED_SHARE * k if divided else HASHED_WHOLE) else "merge"


def with_keys(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows that can meet another: those without a null in their key."""
    return df.where(~missing(keys))


def dealt_join(left: DataFrame, right: DataFrame, pairs: list[tuple[str, str]], pids: tuple[str, str], how: str, k: int, local: str, build: str = "left", residual: Column | None = None) -> DataFrame:
    """Deals two routed frames by their routing columns and joins them locally; routing columns are dropped.

    No column name may be on both sides (see Sides). how: inner, left, semi or anti.
    """
    condition = F.col(pids[0]) == F.col(pids[1])
    for a, b in pairs:
        condition = condition & (named(a) == named(b))
    if how in ("semi", "anti"):
        return _met(left, right, pairs, pids, condition, how, k, local, residual).drop(pids[0])
    if residual is not None:
        condition = condition & residual
    left, right = left.repartitionById(k, F.col(pids[0])), right.repartitionById(k, F.col(pids[1]))
    side = "right" if how == "left" else build
    left, right = (left.hint(_HINT[local]), right) if side == "left" else (left, right.hint(_HINT[local]))
    return left.join(right, condition, how).drop(*pids)


def _met(left: DataFrame, right: DataFrame, pairs: list, pids: tuple[str, str], condition: Column, how: str, k: int, local: str, residual: Column | None) -> DataFrame:
    """Semi and anti joins. Spark pushes its own below the exchange, which would undo the routing.

    Without a further condition the right side is one mark for each processor and key, joined as rows. With one, the
    left rows pass a column that only the task knows, which Spark doesn't push a join below.
    """
    keys = [b for _, b in pairs]
    if residual is None:
        mark = next(fresh_names("_mark", left, right))
        marks = right.select(pids[1], *keys).dropDuplicates([pids[1], *keys]).withColumn(mark, F.lit(1))
        left, marks = left.repartitionById(k, F.col(pids[0])), marks.repartitionById(k, F.col(pids[1])).hint(_HINT[local])
        if how == "semi":
            return left.join(marks, condition, "inner").drop(pids[1], *keys, mark)
        return left.join(marks, condition, "left").where(F.col(mark).isNull()).drop(pids[1], *keys, mark)
    number = next(fresh_names("_number", left, right))
    dealt = left.repartitionById(k, F.col(pids[0])).withColumn(number, F.monotonically_increasing_id()).where(F.col(number) >= 0)
    right = right.repartitionById(k, F.col(pids[1])).hint(_HINT[local])
    return dealt.join(right, condition & residual, f"left_{how}").drop(number)


def _pids(left: DataFrame, right: DataFrame) -> tuple[str, str]:
    names = fresh_names("_pid", left, right)
    return next(names), next(names)


def hash_redistribute_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", k: int = 30, local: str = "auto", residual: Column | Callable | None = None) -> DataFrame:
    """Both sides by a hash of the key, then a local join: cheapest without skew, but one key has one processor."""
    if how not in HOWS:
        raise ValueError(f"how is one of {HOWS}")
    s = sides_of(build, probe, on, residual)

    def run(left: DataFrame, right: DataFrame, pairs: list, how: str) -> DataFrame:
        pids = _pids(left, right)
        lk, rk = [a for a, _ in pairs], [b for _, b in pairs]
        left = with_keys(left, lk) if how in ("inner", "semi") else left
        return dealt_join(route_hash(left, lk, k, pid=pids[0]), route_hash(with_keys(right, rk), rk, k, pid=pids[1]), pairs, pids, how, k, local_method(left if how == "inner" else right, k, local, False), "left", s.residual)

    return s.finished(_by_preserved(s.left, s.right, s.pairs, how, run), how)


def _by_preserved(left: DataFrame, right: DataFrame, pairs: list, how: str, run: Callable) -> DataFrame:
    """Right joins as turned left joins; full ones as a left join and the right rows that meet nothing."""
    turned = [(b, a) for a, b in pairs]
    if how == "right":
        return run(right, left, turned, "left")
    if how == "full":
        return run(left, right, pairs, "left").unionByName(run(right, left, turned, "anti"), allowMissingColumns=True)
    return run(left, right, pairs, how)


def split_table(build: DataFrame, probe: DataFrame, pairs: list[tuple[str, str]], o: Options, samples: tuple | None = None) -> SplitTable | None:
    """Samples and cuts; None if there is nothing to cut. `samples` are those of the two sides taken before."""
    lk, rk = [a for a, _ in pairs], [b for _, b in pairs]
    parts = o.k * o.ranges
    n = o.n_samples or SAMPLES_PER_RANGE * parts
    first, second = samples or (None, None)
    if o.stats == "exact":
        whole, on = {"build": (build, lk), "probe": (probe, rk), "sum": (_both(build, lk, probe, rk), ["_key"])}[o.balance]
        table = exact_splits(whole, on, parts, o.membership, o.k)
    else:
        if o.balance in ("build", "sum") or o.assign != "round_robin":
            first = first or sample_keys(build, lk, n, seed=o.seed, unit=o.unit)
        if o.balance in ("probe", "sum") or o.assign != "round_robin":
            second = second or sample_keys(probe, rk, n, seed=o.seed + 1, unit=o.unit)
        cut_from = {"build": lambda: first[0], "probe": lambda: second[0], "sum": lambda: first[0] + second[0]}[o.balance]()
        if not cut_from:
            return None
        table = sample_splits(cut_from, parts, o.membership, o.k)
    if not table.splits:
        return None
    if o.assign == "round_robin":
        return table.with_assignment(assign_round_robin(table.parts, o.k), o.k)
    costs = exact_costs(build, probe, lk, rk, table) if o.stats == "exact" else range_costs(first[0], second[0], table, first[1], second[1], o.output)
    schedule = assign_lpt if o.assign == "lpt" else o.assign
    return table.with_assignment(schedule([c["cost"] for c in costs], o.k), o.k)


def _both(build: DataFrame, lk: list[str], probe: DataFrame, rk: list[str]) -> DataFrame:
    return with_keys(build, lk).select(key_of(lk).alias("_key")).union(with_keys(probe, rk).select(key_of(rk).alias("_key")))


def exact_costs(build: DataFrame, probe: DataFrame, lk: list[str], rk: list[str], table: SplitTable) -> list[dict]:
    """Building, probing and output rows of each range from counts of all keys: one row for each range is collected.

    A key on several ranges counts with an even share of its building rows in each, and all of its probing rows.
    """
    kind = build.select(key_of(lk).alias("key")).schema["key"].dataType
    b = with_keys(build, lk).groupBy(key_of(lk).alias("key")).agg(F.count("*").alias("b"))
    p = with_keys(probe, rk).groupBy(key_of(rk).alias("key")).agg(F.count("*").alias("p"))
    at = with_ranges(b.join(p, "key", "full"), table, F.col("key"), kind, "at").select(F.coalesce("b", F.lit(0)).alias("b"), F.coalesce("p", F.lit(0)).alias("p"), "at")
    share = F.col("b") / (F.col("at.hi") - F.col("at.lo") + 1)
    by_range = at.select("p", share.alias("b"), F.explode(F.sequence("at.lo", "at.hi")).alias("r")).groupBy("r").agg(F.sum("b").alias("b"), F.sum("p").alias("p"), F.sum(F.col("b") * F.col("p")).alias("o"))
    found = {r["r"]: r for r in by_range.collect()}
    out = []
    for r in range(table.parts):
        rows, probed, output = (found[r]["b"], found[r]["p"], found[r]["o"]) if r in found else (0.0, 0, 0.0)
        out.append({"range": r, "build": rows, "probe": probed, "output": output, "cost": rows + probed + output})
    return out


def range_join(build: DataFrame, probe: DataFrame, on, o: Options, samples: tuple | None = None, table: SplitTable | None = None) -> DataFrame:
    """A range method by its options. Outer, semi and anti joins keep the preserved side as the subset side.

    table: splits known before, of the keys in their common type; samples: those of the two sides taken before.
    """
    if o.how not in HOWS:
        raise ValueError(f"how is one of {HOWS}")
    s = sides_of(build, probe, on, o.residual)
    row_id = [dict((own, here) for here, own in s.outer[0])[c] for c in o.row_id if o.how != "right"] or None

    def run(left: DataFrame, right: DataFrame, pairs: list, how: str) -> DataFrame:
        turned = pairs != s.pairs
        # the right rows of a full join that meet nothing are found by the same splits
        cuts = table or split_table(left, right, pairs, o, samples and (samples[::-1] if turned else samples))
        pids = _pids(left, right)
        lk, rk = [a for a, _ in pairs], [b for _, b in pairs]
        left, right = with_keys(left, lk) if how in ("inner", "semi") else left, with_keys(right, rk)
        if cuts is None:
            routed = route_hash(left, lk, o.k, pid=pids[0]), route_hash(right, rk, o.k, pid=pids[1])
        elif how == "inner" and o.subset == "probe":
            routed = route_replicate(left, lk, cuts, pids[0]), route_subset(right, rk, cuts, o.seed, pid=pids[1])
        else:
            routed = route_subset(left, lk, cuts, o.seed, None if turned else row_id, pid=pids[0]), route_replicate(right, rk, cuts, pids[1])
        local = local_method(left if how == "inner" else right, o.k, o.local, cuts is not None)
        return dealt_join(*routed, pairs, pids, how, o.k, local, "left", s.residual)

    return s.finished(_by_preserved(s.left, s.right, s.pairs, o.how, run), o.how)


def even_range_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", k: int = 30, **options) -> DataFrame:
    """One sampled range for each processor; a key on several takes one of them at random."""
    return range_join(build, probe, on, Options(how=how, k=k, ranges=1, **options))


def weighted_range_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", k: int = 30, **options) -> DataFrame:
    """As even_range_join, but a key takes its ranges in proportion to how much of each its samples fill."""
    return range_join(build, probe, on, Options(how=how, k=k, ranges=1, **({"membership": "weighted"} | options)))


def fine_range_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", k: int = 30, ranges_per_proc: int = 60, assign: str | Callable = "round_robin", **options) -> DataFrame:
    """Many ranges for each processor, dealt round robin, by estimated cost ("lpt") or by a scheduler of the caller's."""
    return range_join(build, probe, on, Options(how=how, k=k, ranges=ranges_per_proc, assign=assign, **options))


def task_per_range_join(build: DataFrame, probe: DataFrame, on, how: str = "inner", ranges: int = 240, n_samples: int | None = None, seed: int = 17, unit: str = "row", **options) -> DataFrame:
    """A task for each range, numbered by falling estimated cost: Spark starts tasks by number, so its scheduler deals
    the longest first to whichever core is free. A one-level table; there are as many exchange partitions as ranges."""
    s = sides_of(build, probe, on)
    n = n_samples or SAMPLES_PER_RANGE * ranges
    first, second = sample_keys(s.left, [a for a, _ in s.pairs], n, seed=seed, unit=unit), sample_keys(s.right, [b for _, b in s.pairs], n, seed=seed + 1, unit=unit)
    o = Options(how=how, k=ranges, ranges=1, seed=seed, **options)
    if not first[0]:
        return range_join(build, probe, on, o, (first, second))
    table = sample_splits(first[0], ranges, o.membership, ranges)
    costs = [c["cost"] for c in range_costs(first[0], second[0], table, first[1], second[1], o.output)]
    number = {r: i for i, r in enumerate(sorted(range(table.parts), key=lambda r: (-costs[r], r)))}
    return range_join(build, probe, on, o, (first, second), table.with_assignment([number[r] for r in range(table.parts)], ranges))
