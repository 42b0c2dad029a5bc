"""Split tables: range boundaries from samples or whole columns, and which ranges a key value may go to."""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from dataclasses import dataclass, field
from functools import cached_property
from typing import Any

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.keys import fresh_names, key_of, missing
from ..sources.tables import written

MEMBERSHIPS = ("lower", "upper", "closed", "weighted")


@dataclass(frozen=True)
class SplitTable:
    """Sorted splits (repeats kept) that cut keys into len(splits) + 1 ranges, and each range's processor.

    spans: for each distinct split, the first and last range that a key equal to it may go to; weights: cumulative
    probabilities over those ranges, equal shares unless membership is "weighted".
    """

    splits: tuple
    membership: str = "upper"
    k: int = 1
    lower: tuple[int, ...] = ()
    n_samples: int = 0
    spans: tuple[tuple[int, int], ...] = field(default=())
    weights: tuple[tuple[float, ...], ...] = field(default=())

    @property
    def parts(self) -> int:
        return len(self.splits) + 1

    @cached_property
    def distinct(self) -> list:
        return sorted(set(self.splits))

    @cached_property
    def round_robin(self) -> bool:
        return self.lower == tuple(i % self.k for i in range(self.parts))

    def candidates(self, value: Any) -> dict[int, float]:
        """Range -> probability for one value; the driver-side twin of lookup()."""
        u = self.distinct
        j = bisect_left(u, value)
        if j < len(u) and u[j] == value:
            lo, _ = self.spans[j]
            before = [0.0, *self.weights[j]]
            return {lo + i: b - a for i, (a, b) in enumerate(zip(before, before[1:], strict=False)) if b > a}
        return {bisect_left(self.splits, value): 1.0}

    def processors(self, value: Any) -> list[int]:
        return sorted({self.lower[r] for r in self.candidates(value)})

    def with_assignment(self, lower: list[int], k: int) -> SplitTable:
        if len(lower) != self.parts or any(not 0 <= p < k for p in lower):
            raise ValueError("an assignment names a processor below k for each range")
        return SplitTable(self.splits, self.membership, k, tuple(lower), self.n_samples, self.spans, self.weights)


def _spans(splits: list, membership: str, sample: list | None) -> tuple[tuple, tuple]:
    spans, weights, parts = [], [], len(splits) + 1
    for v in sorted(set(splits)):
        first, after = bisect_left(splits, v), bisect_right(splits, v)
        if membership == "lower":
            lo = hi = after
        elif membership == "upper":
            lo, hi = first, after - 1
        elif membership == "closed":
            lo, hi = first, after
        else:
            # copies take sample places [f, g); range i owns [i s / P, (i + 1) s / P); all times P to stay exact
            s = len(sample)
            f, g = parts * bisect_left(sample, v), parts * bisect_right(sample, v)
            lo, hi = f // s, (g - 1) // s
            cumulative = [(min(g, (i + 1) * s) - f) / (g - f) for i in range(lo, hi + 1)]
            spans.append((lo, hi))
            weights.append(tuple(cumulative))
            continue
        spans.append((lo, hi))
        weights.append(tuple((i + 1) / (hi - lo + 1) for i in range(hi - lo + 1)))
    return tuple(spans), tuple(weights)


def table_of(splits: list, membership: str = "upper", sample: list | None = None, k: int | None = None) -> SplitTable:
    """A split table from known splits; "weighted" also needs the sorted sample they were cut from."""
    if membership not in MEMBERSHIPS:
        raise ValueError(f"membership is one of {MEMBERSHIPS}")
    if membership == "weighted" and sample is None:
        raise ValueError("weights come from a sample")
    spans, weights = _spans(list(splits), membership, sample)
    parts = len(splits) + 1
    k = k or parts
    return SplitTable(tuple(splits), membership, k, tuple(i % k for i in range(parts)), len(sample or ()), spans, weights)


def cut(sample: list, parts: int) -> list:
    """The values at places floor(i s / P) of the sorted sample; none of an empty one."""
    s = len(sample)
    return [sample[i * s // parts] for i in range(1, parts)] if s else []


def sample_splits(sample: list, parts: int, membership: str = "upper", k: int | None = None) -> SplitTable:
    """An approximate partitioning vector."""
    ordered = sorted(sample)
    return table_of(cut(ordered, parts), membership, ordered, k)


def _plain(key: Any) -> Any:
    return tuple(key) if isinstance(key, Row) else key


def exact_splits(df: DataFrame, on: str | list[str], parts: int, membership: str = "upper", k: int | None = None) -> SplitTable:
    """The exact vector of the whole key: counts by key, sorted by ranges; each row finds the cuts that fall on it.

    Only the P - 1 splits (with key counts, for weights) reach the driver. No window spans more than one range.
    """
    on = [on] if isinstance(on, str) else list(on)
    keys = df.where(~missing(on)).groupBy(key_of(on).alias("key")).agg(F.count("*").alias("n"))
    width = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ranged = written(keys.repartitionByRange(width, "key").withColumn("part", F.spark_partition_id()))
    sums = {r["part"]: r["n"] for r in ranged.groupBy("part").agg(F.sum("n").alias("n")).collect()}  # one row for each range
    total, before = 0, {}
    for p in sorted(sums):
        before[p], total = total, total + sums[p]
    if not total:
        return table_of([], "upper" if membership == "weighted" else membership, None, k)
    base = F.create_map(*(F.lit(x) for p, b in before.items() for x in (p, b)))[F.col("part")]
    ordered = W.partitionBy("part").orderBy("key")
    placed = ranged.select("key", "n", (F.sum("n").over(ordered) - F.col("n") + base).alias("f"))
    # cut i lies at place floor(i n / P): from i0, the first with i n >= f P, up to the last below (f + n) P
    first = F.greatest(F.lit(1), F.ceil(F.col("f") * parts / F.lit(total)))
    last = F.least(F.lit(parts - 1), F.ceil((F.col("f") + F.col("n")) * parts / F.lit(total)) - 1)
    found = placed.where(first <= last).select("key", "f", "n", (last - first + 1).alias("times")).orderBy("key").collect()
    splits = [_plain(r["key"]) for r in found for _ in range(r["times"])]
    if membership != "weighted":
        return table_of(splits, membership, None, k)
    return _weighted_exact(splits, {_plain(r["key"]): (r["f"], r["n"]) for r in found}, total, k)


def _weighted_exact(splits: list, places: dict, total: int, k: int | None) -> SplitTable:
    parts, spans, weights = len(splits) + 1, [], []
    for v in sorted(set(splits)):
        f, n = places[v]
        lo, hi = f * parts // total, ((f + n) * parts - 1) // total
        run, cumulative = 0, []
        for i in range(lo, hi + 1):
            run += min((f + n) * parts, (i + 1) * total) - max(f * parts, i * total)
            cumulative.append(run / (n * parts))
        spans.append((lo, hi))
        weights.append(tuple(cumulative))
    k = k or parts
    return SplitTable(tuple(splits), "weighted", k, tuple(i % k for i in range(parts)), total, tuple(spans), tuple(weights))


# Lookup as Spark expressions ------------------------------------------------------------------------------------------

_BY_TEXT = (T.BooleanType, T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType, T.DateType, T.TimestampNTZType, T.StringType)


def literal_array(values: list, kind: T.DataType) -> Column:
    """A constant array. Most types travel as one text that the optimizer folds into the array: a call, not one a value.

    Timestamps without zone must go as text, so that no session's zone has a say.
    """
    if not values:
        return F.array().cast(T.ArrayType(kind))
    texts = [str(v) if isinstance(v, str) else repr(v) if isinstance(v, float) else v.isoformat() if hasattr(v, "isoformat") else str(v) for v in values]
    if isinstance(kind, _BY_TEXT) and not any("\x01" in t for t in texts):
        return F.split(F.lit("\x01".join(texts)), "\x01").cast(T.ArrayType(kind))
    if isinstance(kind, T.StructType):
        # the optimizer folds arrays of structs, not zipped arrays
        one = lambda x, t: literal_array([x], t)[0] if hasattr(x, "isoformat") else F.lit(x).cast(t)
        return F.array(*(F.struct(*(one(x, f.dataType).alias(f.name) for x, f in zip(v, kind.fields, strict=True))) for v in values)).cast(T.ArrayType(kind))
    return F.lit(values).cast(T.ArrayType(kind))


def int_array(values: list[int]) -> Column:
    return literal_array(values, T.IntegerType())


#: Distinct splits that stand in the plan as constants; larger tables add a second, broadcast level.
MOST_LITERALS = 4_000
#: Distinct splits of the largest table that is broadcast: some 100 MB of long keys.
MOST_SPLITS = 4_000_000


def _search(values: Column, most: int, key: Column) -> Column:
    """How many of at most `most` ascending values are no greater than the key: a fold over the powers of two."""
    steps = int_array([1 << i for i in reversed(range(most.bit_length()))])
    return F.aggregate(steps, F.lit(0), lambda at, s: F.when(F.try_element_at(values, at + s) <= key, at + s).otherwise(at))


def _found(t: dict[str, Column], at: Column, key: Column, first: Column | int = 0) -> Column:
    """struct(lo, hi, at, ...) from a segment's arrays and how many of its splits are at most the key."""
    # the search's result is bound once, as a lambda's variable
    bound = F.transform(F.array(at), lambda a: F.struct(a.alias("a"), ((a > 0) & F.coalesce(F.try_element_at(t["values"], F.greatest(a, F.lit(1))) == key, F.lit(False))).alias("hit")))
    extra = [n for n in ("pids", "weights") if n in t]

    def ranges(x: Column) -> Column:
        a, gap = x["a"], F.element_at(t["base"], x["a"] + 1)
        hit = F.struct(F.element_at(t["lows"], a).alias("lo"), F.element_at(t["highs"], a).alias("hi"), (a + first).alias("at"), *(F.element_at(t[n], a).alias(n) for n in extra))
        none = {"pids": lambda: F.array(F.element_at(t["gap_pids"], a + 1)), "weights": lambda: F.array(F.lit(1.0))}
        miss = F.struct(gap.alias("lo"), gap.alias("hi"), F.lit(0).alias("at"), *(none[n]().alias(n) for n in extra))
        return F.when(x["hit"], hit).otherwise(miss)

    return F.transform(bound, ranges)[0]


def _parts_of(table: SplitTable) -> dict[str, list]:
    u = table.distinct
    return {
        "values": u,
        "base": [bisect_left(table.splits, v) for v in u] + [len(table.splits)],
        "lows": [lo for lo, _ in table.spans],
        "highs": [hi for _, hi in table.spans],
    }


def lookup(table: SplitTable, key: Column, kind: T.DataType) -> Column:
    """struct(lo, hi, at): the candidate ranges lo..hi, and which distinct split the key equals (0: none).

    Any orderable type, inside the JVM; the table's arrays are constants. Null keys get lo = hi = 0.
    """
    zero = F.lit(0)
    if not table.splits:
        return F.struct(zero.alias("lo"), zero.alias("hi"), zero.alias("at"))
    parts = _parts_of(table)
    arrays = {n: literal_array(x, kind) if n == "values" else int_array(x) for n, x in parts.items()}
    return _found(arrays, _search(arrays["values"], len(parts["values"]), key), key)


def with_ranges(df: DataFrame, table: SplitTable, key: Column, kind: T.DataType, name: str) -> DataFrame:
    """Adds `name`, a lookup(). Past MOST_LITERALS splits the table has two levels: constants name the key's segment, and a
    broadcast row of each segment holds its splits, ranges and, if those aren't round robin, processors and weights."""
    size = len(table.distinct)
    if size <= MOST_LITERALS:
        return df.withColumn(name, lookup(table, key, kind))
    if size > MOST_SPLITS:
        raise ValueError(f"more than {MOST_SPLITS} distinct splits: fewer ranges, or a coarser key")
    names = fresh_names("_segment", df)
    at, segment, mine = next(names), next(names), next(names)
    g = -(-size // MOST_LITERALS)
    parts = _parts_of(table)
    upper = SplitTable(tuple(parts["values"][g::g]), "lower", 1, (), 0, tuple((i + 1, i + 1) for i in range(len(parts["values"][g::g]))))
    fields = {"values": T.ArrayType(kind), **dict.fromkeys(("base", "lows", "highs"), T.ArrayType(T.IntegerType()))}
    if not table.round_robin:
        parts["pids"] = [list(table.lower[lo : hi + 1]) for lo, hi in table.spans]
        parts["gap_pids"] = [table.lower[b] for b in parts["base"]]
        fields |= {"pids": T.ArrayType(T.ArrayType(T.IntegerType())), "gap_pids": T.ArrayType(T.IntegerType())}
    if table.membership == "weighted":
        parts["weights"] = [[float(x) for x in w] for w in table.weights]
        fields["weights"] = T.ArrayType(T.ArrayType(T.DoubleType()))
    rows = [(i, tuple(parts[n][i * g : (i + 1) * g + (n in ("base", "gap_pids"))] for n in fields)) for i in range(-(-size // g))]
    schema = T.StructType([T.StructField(segment, T.IntegerType()), T.StructField(mine, T.StructType([T.StructField(n, t) for n, t in fields.items()]))])
    segments = df.sparkSession.createDataFrame(rows, schema)
    near = df.withColumn(at, lookup(upper, key, kind)["lo"]).join(F.broadcast(segments), F.col(at) == F.col(segment))
    arrays = {n: F.col(f"{mine}.{n}") for n in fields}
    found = _found(arrays, _search(arrays["values"], g, key), key, F.col(segment) * g)
    return near.withColumn(name, found).drop(at, segment, mine)


def pick(table: SplitTable, found: Column, u: Column) -> Column:
    """One range of found (a with_ranges() column) for a row with the uniform number u."""
    even = found["lo"] + F.floor(u * (found["hi"] - found["lo"] + 1)).cast("int")
    if table.membership != "weighted" or not table.weights:
        return F.when(found["lo"] == found["hi"], found["lo"]).otherwise(even)
    if len(table.distinct) > MOST_LITERALS:
        mine = found["weights"]
    else:
        # the cumulative weights of all spans end to end, and where each span's begin
        flat = literal_array([float(x) for w in table.weights for x in w], T.DoubleType())
        begins, at = [], 1
        for w in table.weights:
            begins.append(at)
            at += len(w)
        mine = F.slice(flat, F.element_at(int_array(begins), F.greatest(found["at"], F.lit(1))), found["hi"] - found["lo"] + 1)
    among = F.size(F.filter(mine, lambda c: c <= u))
    return F.when(found["lo"] == found["hi"], found["lo"]).otherwise(F.least(found["lo"] + among, found["hi"]))


def processor(table: SplitTable, found: Column, r: Column) -> Column:
    """The processor of r, one of found's ranges; round robin is arithmetic."""
    if table.round_robin:
        return F.pmod(r, F.lit(table.k)).cast("int")
    if len(table.distinct) > MOST_LITERALS:
        return F.element_at(found["pids"], r - found["lo"] + 1)
    return F.element_at(int_array(list(table.lower)), r + 1)
