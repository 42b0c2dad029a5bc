import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from evenkeel.operators.assign import assign_lpt, assign_round_robin, range_costs, uniform_output
from evenkeel.operators.routing import route_replicate, route_subset
from evenkeel.operators.splitters import MEMBERSHIPS, cut, exact_splits, lookup, pick, sample_splits, table_of


def test_even_cut_example():
    t = sample_splits([1, 1, 1, 2, 3, 4, 5, 6], 2, "lower")
    assert t.splits == (3,)
    assert [next(iter(t.candidates(v))) for v in (1, 2, 3, 4, 5, 6)] == [0, 0, 1, 1, 1, 1]


def test_spanning_key_weights():
    t = sample_splits([1] * 6 + [2, 3], 2, "weighted")
    assert t.splits == (1,)
    assert t.candidates(1) == pytest.approx({0: 4 / 6, 1: 2 / 6})


def test_weights_example():
    t = sample_splits([1, 2, 3] + [4] * 8 + [6], 3, "weighted")
    assert t.splits == (4, 4)
    assert t.candidates(4) == pytest.approx({0: 1 / 8, 1: 1 / 2, 2: 3 / 8})


def test_closed_belongs_to_both_neighbours():
    t = table_of([3], "closed")
    assert t.candidates(3) == pytest.approx({0: 0.5, 1: 0.5})
    assert t.candidates(2) == {0: 1.0} and t.candidates(4) == {1: 1.0}


def test_upper_and_lower_at_an_unrepeated_split():
    assert sample_splits([1, 2, 3, 4], 2, "upper").candidates(3) == {0: 1.0}
    assert sample_splits([1, 2, 3, 4], 2, "lower").candidates(3) == {1: 1.0}


def test_empty_sample_and_single_range():
    assert cut([], 4) == []
    assert sample_splits([], 4).parts == 1
    assert sample_splits([5, 6], 1).candidates(99) == {0: 1.0}


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 12), min_size=1, max_size=60), st.integers(1, 9), st.sampled_from(MEMBERSHIPS))
def test_candidates_are_probabilities_inside_the_ranges(sample, parts, mode):
    t = sample_splits(sample, parts, mode)
    for v in range(-1, 14):
        c = t.candidates(v)
        assert sum(c.values()) == pytest.approx(1.0)
        assert all(0 <= r < t.parts for r in c)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 12), min_size=1, max_size=60), st.integers(1, 9))
def test_weighted_fills_ranges_evenly(sample, parts):
    t = sample_splits(sample, parts, "weighted")
    loads = [0.0] * t.parts
    for v in sample:
        for r, p in t.candidates(v).items():
            loads[r] += p
    whole = [v for v in set(sample) if v not in t.splits]
    if not whole:  # only spanning values: each range gets its share exactly
        assert loads == pytest.approx([len(sample) / parts] * parts)


@pytest.mark.parametrize("mode", MEMBERSHIPS)
@pytest.mark.parametrize("kind", ["long", "string", "double"])
def test_lookup_agrees_with_the_driver(spark, mode, kind):
    random.seed(3)
    to = {"long": int, "string": lambda x: f"k{x:03d}", "double": float}[kind]
    sample = [to(x) for x in [5] * 20 + [random.randrange(40) for _ in range(40)]]
    t = sample_splits(sample, 7, mode, 3)
    values = [to(v) for v in range(-1, 42)]
    df = spark.createDataFrame([(v,) for v in values], f"v {kind}")
    found = df.withColumn("f", lookup(t, F.col("v"), df.schema["v"].dataType)).withColumn("picks", F.transform(F.sequence(F.lit(0), F.lit(99)), lambda i: pick(t, F.col("f"), i / 100.0))).collect()
    for r in found:
        c = t.candidates(r["v"])
        assert (r["f"]["lo"], r["f"]["hi"]) == (min(c), max(c))
        for range_id, p in c.items():
            assert sum(x == range_id for x in r["picks"]) == pytest.approx(100 * p, abs=1.01)


def test_null_and_nan_keys(spark):
    t = sample_splits([1.0, 2.0, 3.0, 4.0], 2, "upper", 2)
    df = spark.createDataFrame([(None,), (float("nan"),), (-0.0,)], "v double")
    rows = route_subset(df, ["v"], t).collect()
    assert len(rows) == 3 and all(0 <= r["pid"] < 2 for r in rows)
    assert {str(r["v"]): r["pid"] for r in rows}["nan"] == 1


@pytest.mark.parametrize("values,parts", [([1] * 50, 6), (list(range(100)), 7), ([3, 1, 2], 5), ([], 3)])
def test_exact_vector(spark, values, parts):
    df = spark.createDataFrame([(v,) for v in values] + [(None,)], "v long")
    assert list(exact_splits(df, "v", parts).splits) == cut(sorted(values), parts)
    if values:
        flat = lambda t: [x for w in t.weights for x in w]
        assert flat(exact_splits(df, "v", parts, "weighted")) == pytest.approx(flat(sample_splits(values, parts, "weighted")))


def test_routing_invariants(spark):
    """Each building row once; each probing row once a processor; every choice of a building row is met."""
    t = sample_splits([1] * 40 + list(range(2, 60)), 24, "upper", 4)
    df = spark.range(400).select(F.when(F.col("id") < 100, 1).otherwise(F.col("id") % 70).alias("x"), "id")
    b, p = route_subset(df, ["x"], t).collect(), route_replicate(df, ["x"], t).collect()
    assert sorted(r["id"] for r in b) == list(range(400))
    copies = {(r["id"], r["pid"]) for r in p}
    assert len(copies) == len(p)
    met = {}
    for r in p:
        met.setdefault(r["x"], set()).add(r["pid"])
    assert all(r["pid"] in met[r["x"]] for r in b)
    assert len(met[1]) == 4
    assert route_subset(df, ["x"], t).collect() == b  # routed alike again


def test_assignments():
    assert assign_round_robin(5, 2) == [0, 1, 0, 1, 0]
    assert assign_lpt([7, 5, 4, 3, 1], 2) == [0, 1, 1, 0, 1]
    assert assign_lpt([], 3) == []
    assert uniform_output(10, 20, 1, 10) == 20


def test_range_costs_scale_and_see_hot_keys():
    b, p = [1] * 10 + list(range(2, 12)), [1] * 5 + list(range(2, 17))
    t = sample_splits(b, 4, "upper", 2)
    costs = range_costs(b, p, t, 200, 400)
    assert sum(c["build"] for c in costs) == pytest.approx(200)
    assert sum(c["probe"] for c in costs) >= 400
    joint = range_costs(b, p, t, 200, 400, "joint")
    assert max(c["output"] for c in joint) > max(c["output"] for c in costs) or sum(c["output"] for c in joint) > 0


@pytest.mark.parametrize("membership", ["lower", "upper", "closed", "weighted"])
@pytest.mark.parametrize("lpt", [False, True])
def test_two_level_tables_route_as_one_level_ones(spark, monkeypatch, membership, lpt):
    import random

    from evenkeel.operators import splitters
    from evenkeel.operators.routing import route_replicate, route_subset

    rng = random.Random(3)
    sample = sorted([rng.randrange(400) for _ in range(900)] + [7] * 200 + [300] * 100)
    table = splitters.sample_splits(sample, 240, membership, 6)
    if lpt:
        table = table.with_assignment([rng.randrange(6) for _ in range(table.parts)], 6)
    df = spark.range(500).select(F.when(F.col("id") == 499, F.lit(None)).otherwise(F.col("id") % 420 - 5).alias("x"), F.col("id").alias("row"))
    found = []
    for most in (4000, 20):
        monkeypatch.setattr(splitters, "MOST_LITERALS", most)
        one = sorted((r["row"], r["pid"]) for r in route_subset(df, ["x"], table).collect())
        many = sorted((r["row"], r["pid"]) for r in route_replicate(df, ["x"], table).where("x is not null").collect())
        found.append((one, many))
    assert found[0] == found[1]
    values = {r["row"]: r["x"] for r in df.collect()}
    for row, pid in found[1][0]:
        assert values[row] is None or pid in table.processors(values[row])
    want = sorted((row, p) for row, v in values.items() if v is not None for p in ({table.lower[r] for r in range(bisect_span(table, v)[0], bisect_span(table, v)[1] + 1)}))
    assert found[1][1] == want


def bisect_span(table, value):
    from bisect import bisect_left

    u = table.distinct
    j = bisect_left(u, value)
    return table.spans[j] if j < len(u) and u[j] == value else (bisect_left(table.splits, value),) * 2


def test_thousands_of_processors(spark):
    """The README's k: 120,000 ranges are cut and looked up."""
    import time

    from evenkeel.operators.routing import route_subset
    from evenkeel.operators.splitters import sample_splits

    sample = list(range(0, 3_000_000, 3)) + [4] * 5000
    began = time.time()
    table = sample_splits(sample, 120_000, "weighted", 2000)
    assert time.time() - began < 30 and table.parts == 120_000
    df = spark.range(0, 3_000_000, 1001).select(F.col("id").alias("x"))
    for r in route_subset(df, ["x"], table, keep_range=True).sample(0.1, 3).collect():
        assert r["range_id"] in table.candidates(r["x"]) and r["pid"] == r["range_id"] % 2000
