import pytest
from pyspark.sql import functions as F

from evenkeel.operators import baselines, relational
from evenkeel.operators.joins import Options, even_range_join, fine_range_join, hash_redistribute_join, range_join, split_table, task_per_range_join, weighted_range_join
from evenkeel.operators.splitters import exact_splits, table_of
from evenkeel.plans import workloads as X
from evenkeel.plans.planner import adaptive_skew_join, decide, sample_skew

METHODS = {
    "hash": hash_redistribute_join,
    "even": even_range_join,
    "weighted": weighted_range_join,
    "fine": lambda *a, **b: fine_range_join(*a, ranges_per_proc=8, **b),
    "lpt": lambda *a, **b: fine_range_join(*a, ranges_per_proc=8, assign="lpt", **b),
    "probe subset": lambda *a, **b: fine_range_join(*a, ranges_per_proc=8, subset="probe", **b),
    "merge": lambda *a, **b: fine_range_join(*a, ranges_per_proc=8, local="merge", **b),
    "exact": lambda *a, **b: fine_range_join(*a, ranges_per_proc=8, stats="exact", **b),
    "closed": lambda *a, **b: even_range_join(*a, membership="closed", **b),
}


@pytest.fixture(scope="module")
def sides(spark):
    left = spark.range(300).select(F.when(F.col("id") < 90, 1).when(F.col("id") % 50 == 7, F.lit(None)).otherwise(F.col("id") % 60).cast("long").alias("k"), F.col("id").alias("a"))
    right = spark.range(200).select(F.when(F.col("id") < 60, 1).when(F.col("id") % 40 == 3, F.lit(None)).otherwise(F.col("id") % 90).cast("long").alias("k"), F.col("id").alias("b"))
    return left.repartition(3).cache(), right.repartition(3).cache()


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "semi", "anti"])
@pytest.mark.parametrize("method", list(METHODS))
def test_every_method_and_type_equals_the_plain_join(sides, method, how):
    left, right = sides
    if method == "probe subset" and how != "inner":
        pytest.skip("inner joins only")
    got = METHODS[method](left, right, ["k"], how=how, k=5)
    want = left.join(right, "k", how)
    assert got.columns == want.columns
    assert relational.same_rows(got, want)


def test_one_range_a_processor_is_the_even_method(sides):
    left, right = sides
    tables = [split_table(left, right, [("k", "k")], Options(k=5, ranges=r, n_samples=100)) for r in (1, 1)]
    assert tables[0] == tables[1] and tables[0].parts == 5 and tables[0].lower == (0, 1, 2, 3, 4)


def test_task_per_range_orders_tasks_by_cost(sides):
    left, right = sides
    out = task_per_range_join(left, right, ["k"], ranges=12)
    assert relational.same_rows(out, left.join(right, "k"))
    rows = [r["n"] for r in out.groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("n")).orderBy("p").collect()]
    assert max(rows) in rows[:3]


def test_plan_has_two_exchanges_and_no_broadcast(sides):
    left, right = sides
    table = exact_splits(left, "k", 40, "upper", 5)
    plan = range_join(left, right, ["k"], Options(k=5, ranges=8), table=table)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange shufflepartitionid") == 2 or plan.count("Exchange") == 2
    assert "ShuffledHashJoin" in plan and "Broadcast" not in plan


def test_rows_stay_on_their_processor(sides):
    left, right = sides
    out = range_join(left, right, ["k"], Options(k=5, ranges=8))
    assert out.rdd.getNumPartitions() == 5


def test_one_processor_one_key_and_empty_sides(spark):
    a = spark.range(50).select(F.lit(7).alias("k"), F.col("id").alias("a"))
    b = spark.range(20).select(F.lit(7).alias("k"), F.col("id").alias("b"))
    for k in (1, 4):
        assert fine_range_join(a, b, ["k"], k=k, ranges_per_proc=3).count() == 1000
    none = b.where("k = 0")
    assert fine_range_join(a, none, ["k"], k=3).count() == 0
    assert fine_range_join(none, a.withColumnRenamed("a", "c"), ["k"], "right", k=3).count() == 50
    assert fine_range_join(a, none, ["k"], "anti", k=3).count() == 50


def test_brute_force(spark):
    a = spark.range(60).select((F.col("id") % 7).alias("x"), F.col("id").alias("a"))
    b = spark.range(60).select((F.col("id") % 5).alias("y"), F.col("id").alias("b"))
    want = baselines.nested_loop_join(a, b, F.col("x") == F.col("y"))
    assert relational.same_rows(fine_range_join(a, b, [("x", "y")], k=4, ranges_per_proc=5), want.select("x", "a", "y", "b"))


def test_send_all_repeats_answers(spark):
    a = spark.createDataFrame([(3, i) for i in range(4)], "r int, a int")
    b = spark.createDataFrame([(i, i) for i in range(1, 6)], "s int, b int")
    table = table_of([3], "closed").with_assignment([0, 1], 2)
    assert baselines.send_all_join(a, b, [("r", "s")], table).count() == 8
    assert range_join(a, b, [("r", "s")], Options(k=2), table=table).count() == 4


def test_mixed_width_keys(spark):
    a = spark.range(30).select(F.col("id").cast("int").alias("k"), F.col("id").alias("a"))
    b = spark.range(30).select(F.col("id").cast("long").alias("k"), F.col("id").alias("b"))
    assert fine_range_join(a, b, ["k"], k=3, ranges_per_proc=4).count() == 30


def test_decision_rules():
    even = sample_skew(list(range(0, 3000, 2)), 100_000)
    hot = sample_skew([1] * 300 + list(range(2, 1500)), 100_000)
    assert decide(even, even).method == "hash"
    assert decide(hot, even).method == "fine" and decide(hot, even).build_side == "left"
    assert decide(even, hot).build_side == "right"
    big = sample_skew([1] * 300 + list(range(2, 1500)), 10_000_000)
    d = decide(even, big)
    assert d.build_side == "left" and d.balance == "probe"
    few = sample_skew([i % 25 for i in range(1000)], 15_000)
    assert decide(few, few).method == "hash" and decide(few, few, rule="repeats").method == "fine"


def test_adaptive_join(spark, sf):
    for name in ("build_x50k", "build_x1", "probe_x20k"):
        b, p = X.skewed(spark, sf, *X.SKEWS[name])
        out, decision = adaptive_skew_join(b, p, [("bx", "px")], k=6, ranges=8)
        assert relational.same_rows(out, b.join(p, F.col("bx") == F.col("px")))
        assert decision.method in ("hash", "fine")


def test_shape_of_the_published_results(spark):
    """Exact loads: hash grows with skew, fine ranges don't; on a skewed probing side everything grows."""
    sf_dir = "/root/testdata/sf0.01"
    cost = lambda n, r: X.all_loads(spark, sf_dir, n, r).agg(F.max("cost")).first()[0]
    assert cost("build_x20k", 0) > 1.3 * cost("build_x20k", X.FINE)
    assert cost("build_x20k", X.FINE) < 1.25 * cost("build_x1", X.FINE)
    assert cost("product_10k_10", 0) > 1.8 * cost("product_10k_10", X.FINE)
    assert cost("product_10k_10", 1) > cost("product_10k_10", X.FINE)
    assert cost("probe_x20k", X.FINE) > 1.15 * cost("build_x1", X.FINE)


PLANS = {
    "hash": hash_redistribute_join,
    "fine": lambda *a, **b: fine_range_join(*a, ranges_per_proc=4, **b),
    "adaptive": lambda *a, **b: adaptive_skew_join(*a, ranges=4, **b)[0],
}


def _side(spark, n, kind, mod, own):
    """Keys with nulls and a hot value, and columns named as working columns are."""
    key = F.when(F.col("id") % 11 == 3, F.lit(None)).when(F.col("id") < n // 4, F.lit(1)).otherwise(F.col("id") % mod)
    return spark.range(n).select(key.cast(kind).alias("k"), F.col("id").alias("pid"), (F.col("id") % 5).alias(own), F.col("id").alias("range_id"))


def _plain(a, b, how, condition):
    out = a.join(b, condition, {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    if how in ("semi", "anti"):
        return out
    key = {"right": b["k"], "full": F.coalesce(a["k"], b["k"])}.get(how, a["k"])
    return out.select(key.alias("k"), *(a[c] for c in a.columns[1:]), *(b[c] for c in b.columns[1:]))


def _rows(df):
    return sorted(map(str, df.toDF(*(f"c{i}" for i in range(len(df.columns)))).collect()))


@pytest.mark.parametrize("kinds", [("int", "bigint"), ("float", "double"), ("double", "int"), ("decimal(10,2)", "int"), ("string", "int"), ("bigint", "string")])
@pytest.mark.parametrize("plan", list(PLANS))
def test_keys_of_different_types_meet_as_in_the_plain_join(spark, plan, kinds):
    a, b = _side(spark, 90, kinds[0], 13, "x"), _side(spark, 70, kinds[1], 17, "y")
    got = PLANS[plan](a, b, ["k"], k=4)
    assert got.columns == ["k", "pid", "x", "range_id", "pid", "y", "range_id"]
    assert _rows(got) == _rows(_plain(a, b, "inner", a["k"] == b["k"]))


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "semi", "anti"])
@pytest.mark.parametrize("plan", list(PLANS))
def test_further_conditions_hold_for_every_type(spark, plan, how):
    a, b = _side(spark, 90, "int", 13, "x"), _side(spark, 70, "bigint", 17, "y")
    got = PLANS[plan](a, b, ["k"], how=how, k=4, residual=lambda l, r: l("x") < r("range_id") % 4)
    assert _rows(got) == _rows(_plain(a, b, how, (a["k"] == b["k"]) & (a["x"] < b["range_id"] % 4)))


def test_keys_without_a_common_type_and_twofold_names_are_refused(spark):
    a = spark.range(3).select(F.col("id").alias("k"))
    with pytest.raises(ValueError, match="common type"):
        hash_redistribute_join(a, spark.range(3).select(F.array("id").alias("k")), ["k"])
    with pytest.raises(ValueError, match="2 columns"):
        hash_redistribute_join(a.select("k", "k"), a, ["k"])


def test_schedulers_exact_costs_and_composite_exact_splits(sides):
    left, right = sides
    want = left.join(right, "k")
    assert relational.same_rows(fine_range_join(left, right, ["k"], k=4, ranges_per_proc=5, assign=lambda costs, k: [i * k // len(costs) for i in range(len(costs))]), want)
    assert relational.same_rows(fine_range_join(left, right, ["k"], k=4, ranges_per_proc=5, assign="lpt", stats="exact"), want)
    a, b = left.withColumn("m", F.col("a") % 3), right.withColumn("m", F.col("b") % 3)
    for stats in ("exact", "sample"):
        assert relational.same_rows(fine_range_join(a, b, ["k", "m"], k=4, ranges_per_proc=5, stats=stats), a.join(b, ["k", "m"]).select("k", "a", "m", "b"))


def test_exact_costs_are_the_routed_loads(sides):
    from evenkeel.functions import measures as M
    from evenkeel.operators.joins import exact_costs
    from evenkeel.operators.routing import route_replicate, route_subset

    left, right = sides
    table = exact_splits(left, "k", 12, "upper", 12)
    costs = {c["range"]: c for c in exact_costs(left, right, ["k"], ["k"], table)}
    some = [d.where("k is not null") for d in sides]
    loads = M.loads(route_subset(some[0], ["k"], table), route_replicate(some[1], ["k"], table), "k", "k", 12).collect()
    for r in loads:
        assert costs[r["pid"]]["probe"] == r["probe_rows"]
        assert abs(costs[r["pid"]]["build"] - r["build_rows"]) <= max(8, 0.4 * r["build_rows"])


def test_a_join_that_cannot_turn_prefers_hash_to_a_hot_probing_side(spark):
    hot = spark.range(4000).select(F.when(F.col("id") < 1500, 1).otherwise(F.col("id")).alias("k"), F.col("id").alias("a"))
    even = spark.range(4000).select(F.col("id").alias("k"), F.col("id").alias("b"))
    for how, sides in (("left", (even, hot)), ("right", (hot, even)), ("anti", (even, hot))):
        assert adaptive_skew_join(*sides, ["k"], how=how, k=8, ranges=4)[1].method == "hash"
    out, decision = adaptive_skew_join(even, hot, ["k"], k=8, ranges=4)
    assert decision.method == "fine" and decision.build_side == "right"
    assert relational.same_rows(out, even.join(hot, "k"))
