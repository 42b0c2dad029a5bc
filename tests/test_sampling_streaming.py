import numpy as np
from pyspark.sql import functions as F

from evenkeel.operators import relational, sampling
from evenkeel.operators.joins import Options
from evenkeel.sources import tables, workload
from evenkeel.streaming import streams


def test_extent_map_finds_pages_and_rows():
    m = sampling.ExtentMap([sampling.Extent("a", 0, 250), sampling.Extent("b", 0, 100)], 100)
    assert m.total == 4 and [m.rows_on(p) for p in range(4)] == [100, 100, 50, 100]
    assert m.place(3) == (1, 0)


def test_accepted_pages_make_rows_equally_likely():
    m = sampling.ExtentMap([sampling.Extent("a", 0, 1000 + 25)], 100)
    rows = m.random_rows(4000, 1)
    assert len(rows) == 4000
    on_short = sum(r >= 1000 for _, r in rows)
    assert abs(on_short - 4000 * 25 / 1025) < 5 * np.sqrt(4000 * 25 / 1025)


def test_io_costs():
    half = sampling.ExtentMap([sampling.Extent("a", 0, 50), sampling.Extent("b", 0, 50)], 100)
    assert half.io_cost(10) == 20 and half.io_cost(10, by_page=True) == 0.4


def test_quota():
    assert sampling.stratum_quota({"a": 600, "b": 300, "c": 100}, 10) == {"a": 6, "b": 3, "c": 1}
    assert sum(sampling.stratum_quota({i: 7 for i in range(9)}, 20).values()) == 20
    assert sampling.stratum_quota({"a": 0}, 5) == {"a": 0}


def test_page_sample_takes_whole_pages(spark, sf):
    rows = sampling.page_sample(tables.load(spark, sf, "lineitem"), ["l_orderkey"], 300, 100).groupBy("page").count().collect()
    assert rows and all(r["count"] == 100 for r in rows)


def test_sample_keys_follow_the_filter(spark, sf):
    keys, n = sampling.sample_keys(tables.load(spark, sf, "orders").where("o_orderkey < 500"), ["o_orderkey"], 100)
    assert n == 500 and 40 < len(keys) < 180 and max(keys) < 500 and keys == sorted(keys)


def test_merge_of_presorted_samples(spark, sf):
    parts = sampling.presorted(tables.load(spark, sf, "orders").repartition(3), "o_custkey")
    assert sampling.merge_sorted_samples(parts) == sorted(r[0] for r in tables.load(spark, sf, "orders").select("o_custkey").collect())


def test_generator_has_exactly_so_many_hot_rows(spark, sf):
    r = workload.relation(spark, sf, "t", {"x100": 100, "x1": 1}, padded=True)
    got = r.agg(F.sum((F.col("x100") == 1).cast("int")), F.sum((F.col("x1") == 1).cast("int")), F.min("x100"), F.max(F.length("pad"))).first()
    assert tuple(got) == (100, 1, 1, 76)
    assert workload.scaled(10000, 60000) == 1200 and workload.scaled(10000, 600000, "product") == 10954 and workload.scaled(1, 60000) == 1


def test_data_source(spark):
    workload.register_source(spark)
    df = spark.read.format("scalar_skew").option("rows", "500").option("hot", "40").load()
    assert df.count() == 500 and df.where("x = 1").count() == 40


def test_sources_and_sinks(spark, sf, tmp_path):
    df = tables.load(spark, sf, "nation")
    for kind in ("orc", "csv", "json"):
        tables.save(df, str(tmp_path / kind), kind)
        assert relational.same_rows(tables.read(spark, str(tmp_path / kind), kind, df.schema), df)
    tables.save_bucketed(df, "nation_bucketed", 4, "n_nationkey")
    assert spark.table("nation_bucketed").count() == 25


def test_range_sort_is_global_order(spark, sf):
    rows = [r["o_custkey"] for r in relational.range_sort(tables.load(spark, sf, "orders").select("o_custkey"), "o_custkey", 6).collect()]
    assert rows == sorted(rows)


def test_skew_group_by_collects_in_two_stages(spark):
    df = spark.range(300).select(F.when(F.col("id") < 200, 1).otherwise(F.col("id")).alias("k"), "id")
    out = relational.skew_group_by(df, ["k"], {"ids": F.collect_list("id")}, {"n": F.sum(F.size("ids"))}, hot=[1])
    assert {r["k"]: r["n"] for r in out.collect()}[1] == 200


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    base = spark.createDataFrame([(i, f"2024-01-0{1 + i // 10} {i % 10:02d}:00:00") for i in range(40)], "k int, s string").select("k", F.to_timestamp("s").alias("ts"))
    base.coalesce(1).write.parquet(str(tmp_path / "in/a"))
    spark.createDataFrame([(99, "2023-12-01 00:00:00")], "k int, s string").select("k", F.to_timestamp("s").alias("ts")).coalesce(1).write.parquet(str(tmp_path / "in/b"))
    stream = spark.readStream.schema(base.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    out = streams.drained(streams.hot_windows(stream.withColumn("kind", F.lit("a")), "ts", "kind", "1 day"))
    assert out.where("begins < '2024-01-01'").count() <= 1 and out.count() >= 1


def test_reservoir_state(spark, sf, tmp_path):
    query = streams.reservoir(streams.stream_of(spark, sf, "events"), "event_type", "event_id", 16).writeStream.format("memory").queryName("kept").outputMode("update").option("checkpointLocation", str(tmp_path)).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.table("kept").collect()
    assert rows and all(r["kept"] == min(16, r["seen"]) for r in rows)


def test_refreshed_splits(spark, sf, tmp_path):
    drift = []
    query, held = streams.refreshed_splits(streams.stream_of(spark, sf, "events").select("user_id"), "user_id", Options(k=4), 1.5, lambda n, x: drift.append(x), str(tmp_path))
    query.awaitTermination()
    assert held["table"] is not None and held["table"].parts == 4


def test_sessions_and_interval_join_plan(spark, sf):
    events = streams.stream_of(spark, sf, "events")
    assert streams.drained(streams.sessions(events, "ts", "user_id")).count() > 0
    a = events.select(F.col("user_id").alias("u"), F.col("ts").alias("t"))
    b = streams.stream_of(spark, sf, "events").select(F.col("user_id").alias("w"), F.col("ts").alias("v"))
    assert streams.drained(streams.interval_join(a, b, ("u", "w"), ("t", "v"))).count() > 0


def test_samples_by_page_and_stratum(spark, tmp_path):
    from evenkeel.operators import sampling

    path = str(tmp_path / "rows")
    for i, n in enumerate((1000, 3000, 130)):
        spark.range(i * 10_000, i * 10_000 + n, 1, 1).select(F.col("id").alias("x")).write.mode("append").parquet(path)
    df = spark.read.parquet(path)
    extents = sampling.ExtentMap.of_table(df, 64)
    assert sorted(e.rows for e in extents.extents) == [130, 1000, 3000]
    for stratified in (False, True):
        rows = sampling.page_sample(df, ["x"], 640, 64, 5, stratified=stratified).collect()
        pages = {}
        for r in rows:
            pages.setdefault((r["file"], r["page"]), []).append(r["x"])
        assert len(pages) == 10 and all(max(p) - min(p) == len(p) - 1 and (min(p) % 10_000) % 64 == 0 for p in pages.values())
        if stratified:
            assert sorted(sum(x // 10_000 == i for x in (min(p) for p in pages.values())) for i in range(3)) == [0, 3, 7]
    ordinals = sampling.row_sample(df, ["x"], 100, 5).collect()
    assert 80 <= len(ordinals) <= 100 and all(r["x"] % 10_000 == r["row"] for r in ordinals)
    for unit in sampling.UNITS:
        sample, total = sampling.sample_keys(df, ["x"], 640, unit=unit)
        assert total == 4130 and sample == sorted(sample) and 400 < len(sample) < 900
    # no scan has no pages: rows are sampled
    assert sampling.sample_keys(df.groupBy("x").count(), ["x"], 640, unit="page")[1] == 4130


def test_streams_in_many_triggers_and_with_open_windows(spark, sf, tmp_path):
    from evenkeel.sources.tables import load
    from evenkeel.streaming import streams

    events = load(spark, sf, "events").select("event_id", "event_type", "ts").orderBy("ts").repartitionByRange(5, "ts")
    events.write.parquet(str(tmp_path / "events.parquet"))
    whole = streams.drained(streams.hot_windows(streams.stream_of(spark, str(tmp_path), "events", 1), "ts", "event_type"), "complete")
    assert whole.agg(F.sum("n")).first()[0] == events.count()
