import datetime

import pytest
from pyspark.sql import functions as F

from evenkeel.functions import measures
from evenkeel.operators import sampling
from evenkeel.plans import queries, workloads
from evenkeel.plans.planner import frame_skew, sample_skew
from evenkeel.plans.queries import QUERIES, SQL
from evenkeel.sources.workload import least_rows


@pytest.mark.parametrize("name", ["join_orders_lineitem_fine_rr", "join_documents_labels_adaptive", "skew_product_10k_10_weighted_range", "loads_build_x20k_even", "fine_ranges_sweep", "choose_plan_skew_build_x20k_excess", "band_join", "asof_join", "stream_static_join", "stream_hot_windows", "load_report_cube", "range_lookups", "exact_splits_documents_lang", "baseline_hash_buckets_lpt", "full_fine_documents_labels", "udtf_split_table", "split_error", "stratified_sample"])
def test_query_equals_its_sql(compare, sf, name):
    compare(QUERIES[name], SQL[name], sf)


@pytest.mark.parametrize("name", [n for n in QUERIES if n not in SQL])
def test_query_without_sql_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_every_query_is_named_in_the_entry():
    import __spark_entry__

    assert set(QUERIES) <= set(__spark_entry__.queries()) and set(SQL) <= set(__spark_entry__.oracle_sql())


def test_interval_join_covers_every_order(compare, spark, sf):
    """All orders with a line in reach have a row."""
    compare(QUERIES["interval_join"], SQL["interval_join"], sf)
    found = {r["o_orderkey"] for r in QUERIES["interval_join"](spark, sf).collect()}
    days = {r["l_shipdate"] for r in spark.read.parquet(f"{sf}/lineitem.parquet").select("l_shipdate").collect()}
    orders = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", "o_orderdate").collect()
    reach = datetime.timedelta(days=1)
    assert found == {r["o_orderkey"] for r in orders if any(r["o_orderdate"] <= d <= r["o_orderdate"] + reach for d in days)}


def _collected(monkeypatch, spark):
    """Counts of the rows that collect() brings to the driver."""
    frame, seen = type(spark.range(1)), []
    plain = frame.collect

    def collect(self):
        rows = plain(self)
        seen.append(len(rows))
        return rows

    monkeypatch.setattr(frame, "collect", collect)
    return seen


def test_decision_brings_no_sample_to_the_driver(monkeypatch, spark, sf):
    """A tenth of the rows is counted by the executors: one row for each side is collected, and it says the same."""
    seen = _collected(monkeypatch, spark)
    d = queries.decided(spark, sf, "orders_lineitem", "excess")
    assert seen and max(seen) == 1
    for side, (df, on, ids) in zip((d.left, d.right), queries._choice_sides(spark, sf, "orders_lineitem"), strict=True):
        rows = [r[0] for r in sampling.hashed_sample(df, on, 0.1, "pilot", ids).collect()]
        assert len(rows) > 100 and side == sample_skew(rows, df.count())


def test_skew_of_frames_with_nulls_and_without_rows(spark):
    values = [None, None, 1, 1, 1, 2, 2, 3, 4]
    assert frame_skew(spark.createDataFrame([(v,) for v in values], "x int"), 90) == sample_skew(values, 90)
    assert frame_skew(spark.createDataFrame([], "x int"), 0) == sample_skew([], 0)


def test_hot_rows_are_cut_by_a_comparison(spark, sf):
    """No sort, join or broadcast of hot rows, however many there are."""
    b, _ = workloads.skewed(spark, sf, 30000, 1, "linear")
    plan = b._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("TakeOrdered", "Join", "Broadcast", "Exchange"))
    ids = [(f"r{i:04}", i // 7 + (1 << 16) * (i % 3)) for i in range(300)]  # ties, over several upper halves
    df, order = spark.createDataFrame(ids, "id string, rank long"), sorted(ids, key=lambda r: (r[1], r[0]))
    for hot in (0, 1, 2, 5, 100, 103, 299, 300, 400):
        found = {r["id"] for r in df.where(least_rows(df, F.col("rank"), "id", hot)).collect()}
        assert found == {i for i, _ in order[:hot]}


def test_loads_read_each_side_once(spark):
    b = spark.createDataFrame([(0, 1), (0, 1), (1, 2), (1, None), (2, 5)], "pid int, bx int")
    p = spark.createDataFrame([(0, 1), (0, 3), (1, 2), (1, None), (3, 2)], "pid int, px int")
    out = measures.loads(b, p, "bx", "px", 5)
    assert sorted(tuple(r)[:4] for r in out.collect()) == [(0, 2, 2, 2), (1, 2, 2, 1), (2, 1, 0, 0), (3, 0, 1, 0), (4, 0, 0, 0)]
    assert out._jdf.queryExecution().optimizedPlan().toString().count("LogicalRDD") == 2
