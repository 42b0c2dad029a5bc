"""The adaptive method: a pilot sample of both sides decides between plain hash and fine ranges."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.joins import Options, hash_redistribute_join, range_join, sides_of
from ..operators.sampling import sample_keys

RULES = ("excess", "repeats", "joint")


@dataclass(frozen=True)
class SampleSkew:
    rows: int
    samples: int
    repeats: int
    expected: float
    top_share: float

    @property
    def excess(self) -> float:
        return self.repeats - self.expected


@dataclass(frozen=True)
class PlanDecision:
    rule: str
    left: SampleSkew
    right: SampleSkew
    method: str
    build_side: str
    balance: str
    reason: str


def sample_skew(sample: list, rows: int) -> SampleSkew:
    """Repeats of a sample, and as many as an even key with that many values would give."""
    counts = Counter(sample)
    times = Counter(counts.values())
    return skew_of_counts(rows, len(sample), len(counts), times[1], times[2], max(counts.values(), default=0))


def skew_of_counts(rows: int, samples: int, distinct: int, once: int, twice: int, most: int) -> SampleSkew:
    """The same of a sample's counts: rows, values, values that occur once and twice, and rows of the most frequent one.

    The number of values is estimated from how many occur once and twice, which one hot key hardly moves.
    """
    values = min(float(max(rows, 1)), distinct + once * (once - 1) / (2 * (twice + 1))) if distinct else 1.0
    values = max(values, 1.0)
    expected = samples - values * (1 - (1 - 1 / values) ** samples) if samples else 0.0
    return SampleSkew(rows, samples, samples - distinct, expected, most / max(1, samples))


def frame_skew(sample: DataFrame, rows: int) -> SampleSkew:
    """sample_skew() of a sample that is a share of the data: counted by the executors, one row comes to the driver."""
    n = F.col("n")
    counts = sample.toDF("key").groupBy("key").agg(F.count("*").alias("n"))
    found = counts.agg(F.coalesce(F.sum(n), F.lit(0)), F.count("*"), F.count_if(n == 1), F.count_if(n == 2), F.coalesce(F.max(n), F.lit(0)))
    return skew_of_counts(rows, *found.first())


def flagged(x: SampleSkew, k: int, rule: str, threshold: float) -> bool:
    """Whether a side appears skewed. "repeats" is the literal rule, which even low-cardinality keys fool."""
    if not x.samples:
        return False
    if rule == "repeats":
        return x.repeats > threshold * x.samples
    return x.excess > 3 * max(x.expected, 1.0) ** 0.5 or x.top_share > 2 / k


def joint_pairs(left: list, right: list, n_left: int, n_right: int) -> float:
    """Estimated result rows of keys that both samples hold."""
    a, b = Counter(left), Counter(right)
    scale = n_left / max(1, len(left)) * n_right / max(1, len(right))
    return scale * sum(n * b[v] for v, n in a.items() if v in b and (n > 1 or b[v] > 1))


def decide(left: SampleSkew, right: SampleSkew, k: int = 30, rule: str = "excess", threshold: float = 0.025, size_ratio: float = 4.0, pairs: float = 0.0, fixed: str | None = None) -> PlanDecision:
    """Plain hash if neither side appears skewed; else fine ranges, cut from and building on the more skewed side.

    If the sizes differ greatly the smaller side builds and the larger one, if skewed, gives the splits and is the
    subset side. fixed: the side that must build, as in outer joins; if only the other appears skewed, splits can't
    divide its hot keys and plain hash is the cheapest.
    """
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")
    hot = {"left": flagged(left, k, rule, threshold), "right": flagged(right, k, rule, threshold)}
    smaller = "left" if left.rows <= right.rows else "right"
    if rule == "joint" and not any(hot.values()) and pairs > (left.rows + right.rows) / k:
        hot = dict.fromkeys(hot, True)
    if not any(hot.values()):
        return PlanDecision(rule, left, right, "hash", smaller, "build", "neither side appears skewed")
    if fixed:
        other = "right" if fixed == "left" else "left"
        if hot[other] and not hot[fixed]:
            return PlanDecision(rule, left, right, "hash", fixed, "build", "only the probing side appears skewed, and the join can't turn")
        return PlanDecision(rule, left, right, "fine", fixed, "build", "the side that must build appears skewed")
    measure = (lambda x: x.repeats) if rule == "repeats" else (lambda x: x.excess)
    worse = "left" if measure(left) > measure(right) else "right" if measure(right) > measure(left) else smaller
    sizes = sorted((max(1, left.rows), max(1, right.rows)))
    if sizes[1] > size_ratio * sizes[0] and worse != smaller:
        return PlanDecision(rule, left, right, "fine", smaller, "probe", "the larger side appears skewed: it gives the splits")
    return PlanDecision(rule, left, right, "fine", worse, "build", "the more skewed side builds")


def pilot(left: DataFrame, right: DataFrame, pairs: list[tuple[str, str]], n: int, seed: int = 3, unit: str = "row") -> tuple[tuple, tuple]:
    """Both samples, by two jobs at once."""
    with ThreadPoolExecutor(2) as pool:
        a = pool.submit(sample_keys, left, [x for x, _ in pairs], n, None, seed, unit)
        b = pool.submit(sample_keys, right, [y for _, y in pairs], n, None, seed + 1, unit)
        return a.result(), b.result()


def choose_plan(left: DataFrame, right: DataFrame, on, k: int = 30, ranges: int = 60, n_samples: int | None = None, unit: str = "row", **options) -> tuple[PlanDecision, tuple, tuple]:
    s = sides_of(left, right, on)
    a, b = pilot(s.left, s.right, s.pairs, n_samples or 8 * k * ranges, unit=unit)
    joint = joint_pairs(a[0], b[0], a[1], b[1]) if options.get("rule") == "joint" else 0.0
    return decide(sample_skew(*a), sample_skew(*b), k, pairs=joint, **options), a, b


def decision_frame(decision: PlanDecision, spark) -> DataFrame:
    row = {f"{side}_{k}": float(v) if isinstance(v, float) else v for side in ("left", "right") for k, v in asdict(getattr(decision, side)).items()}
    return spark.createDataFrame([row | {"rule": decision.rule, "method": decision.method, "build_side": decision.build_side, "balance": decision.balance}])


def adaptive_skew_join(left: DataFrame, right: DataFrame, on, how: str = "inner", k: int = 30, ranges: int = 60, local: str = "auto", n_samples: int | None = None, unit: str = "row", residual: Column | Callable | None = None, **options) -> tuple[DataFrame, PlanDecision]:
    """The join and its decision. The pilot sample of the building side is used again to cut its ranges.

    Inner joins may turn round, so that the more skewed side builds; the columns stay left before right.
    """
    options.setdefault("fixed", None if how == "inner" else "right" if how == "right" else "left")
    decision, a, b = choose_plan(left, right, on, k, ranges, n_samples, unit, **options)
    turn = how == "inner" and decision.build_side == "right"
    s = sides_of(left, right, on, residual)
    build, probe, pairs, samples = (s.right, s.left, [(y, x) for x, y in s.pairs], (b, a)) if turn else (s.left, s.right, s.pairs, (a, b))
    if decision.method == "hash":
        out = hash_redistribute_join(build, probe, pairs, how, k, local, s.residual)
    else:
        o = Options(how=how, k=k, ranges=ranges, local=local, balance=decision.balance, subset="probe" if decision.balance == "probe" and how == "inner" else "build", residual=s.residual, unit=unit)
        out = range_join(build, probe, pairs, o, samples)
    return s.finished(out, how), decision
