"""The experiment workloads on the given tables, as queries."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures as M
from ..operators import baselines as B
from ..operators.joins import even_range_join, fine_range_join, hash_redistribute_join, task_per_range_join, weighted_range_join
from ..operators.routing import route_hash, route_replicate, route_subset
from ..operators.splitters import SplitTable, exact_splits
from ..sources.tables import load
from ..sources.workload import relation, scaled
from .planner import PlanDecision, adaptive_skew_join

K = 30
#: Fine ranges a processor, and the sampled shares of the published sizes of samples (1,800 to 14,400 of 500,000).
FINE = 60
SWEEP = (1, 5, 10, 20, 30, 60)
SHARES = (0.0036, 0.0072, 0.0144, 0.0288)
SHARE = SHARES[-1]
#: Building rows of one key that a processor's memory holds, as a share of the relation: 20,000 of 500,000 were joined,
#: 30,000 were not.
MEMORY_SHARE = 0.05

METHODS: dict[str, Callable[..., DataFrame]] = {
    "hash": hash_redistribute_join,
    "even_range": even_range_join,
    "weighted_range": weighted_range_join,
    "fine_rr": partial(fine_range_join, ranges_per_proc=FINE),
    "fine_lpt": partial(fine_range_join, ranges_per_proc=FINE, assign="lpt"),
}


def adaptive(build: DataFrame, probe: DataFrame, on, how: str = "inner", k: int = K) -> DataFrame:
    return adaptive_skew_join(build, probe, on, how, k, FINE)[0]


#: Name -> (building table, its columns, probing table, its columns, key pair). Keys of two names keep both.
PAIRS = {
    "orders_lineitem": ("orders", "o_orderkey o_custkey o_orderpriority", "lineitem", "l_orderkey l_partkey l_suppkey l_linenumber l_quantity", ("o_orderkey", "l_orderkey")),
    "customer_orders": ("customer", "c_custkey c_nationkey c_mktsegment", "orders", "o_orderkey o_custkey o_orderstatus", ("c_custkey", "o_custkey")),
    "part_lineitem": ("part", "p_partkey p_brand p_size", "lineitem", "l_orderkey l_partkey l_suppkey l_linenumber", ("p_partkey", "l_partkey")),
    "supplier_lineitem": ("supplier", "s_suppkey s_nationkey", "lineitem", "l_orderkey l_partkey l_suppkey l_linenumber", ("s_suppkey", "l_suppkey")),
    "customer_events": ("customer", "c_custkey c_nationkey", "events", "event_id user_id event_type", ("c_custkey", "user_id")),
    "documents_labels": ("documents", "doc_id lang source", "labels", "doc_id quality toxic", ("doc_id", "doc_id")),
}


def pair(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, list]:
    a, ac, b, bc, (x, y) = PAIRS[name]
    return load(spark, sf_dir, a).select(ac.split()), load(spark, sf_dir, b).select(bc.split()), [x if x == y else (x, y)]


def skewed(spark: SparkSession, sf_dir: str, build_hot: int, probe_hot: int, rule: str, keep: bool = False) -> tuple[DataFrame, DataFrame]:
    """The two generated relations: bx, bpay, brid and px, ppay, prid; keep writes rows and hashes once."""
    n = load(spark, sf_dir, "lineitem").count()
    out = []
    for side, hot in (("b", build_hot), ("p", probe_hot)):
        r = relation(spark, sf_dir, side, {"x": scaled(hot, n, rule)}, n, keep=keep)
        out.append(r.select(F.col("x").alias(f"{side}x"), F.col("pay").alias(f"{side}pay"), F.col("rid").alias(f"{side}rid")))
    return out[0], out[1]


#: Name -> (hot rows of the building side, of the probing side, scaling rule).
SKEWS = {
    "build_x1": (1, 1, "linear"),
    "build_x10k": (10000, 1, "linear"),
    "build_x20k": (20000, 1, "linear"),
    "build_x30k": (30000, 1, "linear"),
    "build_x40k": (40000, 1, "linear"),
    "build_x50k": (50000, 1, "linear"),
    "probe_x10k": (1, 10000, "linear"),
    "probe_x20k": (1, 20000, "linear"),
    "product_10k_10": (10000, 10, "product"),
    "product_1k_100": (1000, 100, "product"),
    "product_100_1000": (100, 1000, "product"),
}


def skew_join(spark: SparkSession, sf_dir: str, name: str, method: str) -> DataFrame:
    """key, rows and payload sums of a generated join."""
    b, p = skewed(spark, sf_dir, *SKEWS[name])
    out = METHODS[method](b, p, [("bx", "px")], k=K)
    return out.groupBy(F.col("bx").alias("key")).agg(F.count("*").alias("n"), F.sum("bpay").alias("build_pay"), F.sum("ppay").alias("probe_pay"))


def stored(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """The two generated relations, made once and written."""
    return skewed(spark, sf_dir, *SKEWS[name], keep=True)


Pair = tuple[DataFrame, DataFrame]


def routed(spark: SparkSession, sf_dir: str, name: str, ranges: int, k: int = K, sides: Pair | None = None) -> tuple[DataFrame, DataFrame, SplitTable]:
    """Both sides routed by the exact vector of the building side; ranges 0 is the hash method."""
    b, p = sides or stored(spark, sf_dir, name)
    if not ranges:
        return route_hash(b, ["bx"], k, portable=True), route_hash(p, ["px"], k, portable=True), SplitTable((), k=k, lower=(0,))
    table = exact_splits(b, "bx", k * ranges, "upper", k)
    return route_subset(b, ["bx"], table, row_id=["brid"]), route_replicate(p, ["px"], table), table


def all_loads(spark: SparkSession, sf_dir: str, name: str, ranges: int, k: int = K, sides: Pair | None = None) -> DataFrame:
    b, p, _ = routed(spark, sf_dir, name, ranges, k, sides)
    return M.loads(b, p, "bx", "px", k)


def probe_vector_loads(spark: SparkSession, sf_dir: str, name: str, ranges: int, k: int = K) -> DataFrame:
    """Loads if the probing side's exact vector routes both sides: even probing rows, uneven building rows."""
    b, p = stored(spark, sf_dir, name)
    table = exact_splits(p, "px", k * ranges, "upper", k)
    return M.loads(route_subset(b, ["bx"], table, row_id=["brid"]), route_replicate(p, ["px"], table), "bx", "px", k)


def sized_sides(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Sides of very different size, the large one with a hot key: suppliers and generated references to them."""
    suppliers = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    n = suppliers.count()
    _, p = skewed(spark, sf_dir, 1, 50000, "linear")
    return suppliers, p.select(F.when(F.col("px") == 1, 1).otherwise(F.col("px") % n).alias("ref"), "ppay")


def fine_loads(spark: SparkSession, sf_dir: str, name: str, build_side: str, sides: Pair, ranges: int = FINE, k: int = K) -> DataFrame:
    """Loads of fine ranges cut from the exact vector of either side, which then builds."""
    b, p = sides
    if build_side == "right":
        table = exact_splits(p, "px", k * ranges, "upper", k)
        return M.loads(route_subset(p, ["px"], table, row_id=["prid"]), route_replicate(b, ["bx"], table), "px", "bx", k)
    return all_loads(spark, sf_dir, name, ranges, k, sides)


def choice_regret(spark: SparkSession, sf_dir: str, name: str, chosen: PlanDecision, sides: Pair) -> DataFrame:
    """The chosen method and building side, the makespans of plain hash and of fine ranges with either side building, and
    the chosen one over the best."""
    cost = {"hash": all_loads(spark, sf_dir, name, 0, sides=sides), "fine_left": fine_loads(spark, sf_dir, name, "left", sides), "fine_right": fine_loads(spark, sf_dir, name, "right", sides)}
    most = None
    for m, found in cost.items():
        one = found.agg(F.max("cost").alias(m))
        most = one if most is None else most.join(F.broadcast(one))  # one row each
    took = F.col("hash" if chosen.method == "hash" else f"fine_{chosen.build_side}")
    return most.select(F.lit(name).alias("workload"), F.lit(chosen.method).alias("chosen"), F.lit(chosen.build_side).alias("build_side"), *cost, F.round(took / F.least(*cost), 4).alias("regret"))


def feasibility(spark: SparkSession, sf_dir: str, name: str, method: str) -> DataFrame:
    """The most building rows of one key on a processor, and whether its memory holds them."""
    b, _ = skewed(spark, sf_dir, *SKEWS[name])
    n = load(spark, sf_dir, "lineitem").count()
    if method == "hash":
        routed_rows = route_hash(b, ["bx"], K, portable=True)
    else:
        table = exact_splits(b, "bx", K * (FINE if method == "fine" else 1), "weighted" if method == "weighted" else "upper", K)
        routed_rows = route_subset(b, ["bx"], table, row_id=["brid"])
    found = M.fits_memory(routed_rows, "bx", int(MEMORY_SHARE * n))
    return found.select(F.lit(name).alias("workload"), F.lit(method).alias("method"), "hot_rows", "fits")


BASELINES: dict[str, Callable[[DataFrame, DataFrame, list], DataFrame]] = {
    "hash_buckets_rr": lambda a, b, on: B.hashed_buckets_join(a, b, on, K, FINE),
    "hash_buckets_lpt": lambda a, b, on: B.scheduled_buckets_join(a, b, on, K, FINE),
    "fragment_replicate": lambda a, b, on: B.fragment_replicate_join(a, b, on, 8),
    "spark_broadcast": lambda a, b, on: B.spark_join(a, b, on, hint="broadcast"),
    "spark_merge": lambda a, b, on: B.spark_join(a, b, on, hint="merge"),
    "spark_shuffle_hash": lambda a, b, on: B.spark_join(a, b, on, hint="shuffle_hash"),
    "spark_adaptive": lambda a, b, on: B.spark_join(a, b, on),
    "salted": lambda a, b, on: B.salted_join(a, b, on, 4),
    "exact_stats": lambda a, b, on: fine_range_join(a, b, on, k=K, ranges_per_proc=FINE, stats="exact"),
    "merge_local": lambda a, b, on: fine_range_join(a, b, on, k=K, ranges_per_proc=FINE, local="merge"),
    "inverse_subset": lambda a, b, on: fine_range_join(a, b, on, k=K, ranges_per_proc=FINE, subset="probe"),
    "balance_probe": lambda a, b, on: even_range_join(a, b, on, k=K, balance="probe"),
    "balance_sum": lambda a, b, on: even_range_join(a, b, on, k=K, balance="sum"),
    "weighted_fine": lambda a, b, on: fine_range_join(a, b, on, k=K, ranges_per_proc=FINE, membership="weighted"),
    "lpt_joint": lambda a, b, on: fine_range_join(a, b, on, k=K, ranges_per_proc=FINE, assign="lpt", output="joint"),
    "closed_even": lambda a, b, on: even_range_join(a, b, on, k=K, membership="closed"),
    "task_per_range": lambda a, b, on: task_per_range_join(a, b, on, ranges=K * 4),
}
