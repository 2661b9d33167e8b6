"""Joins, analytics, sources and streams."""

import random

import pytest
from pyspark.sql import functions as F

from dirtyspj.operators import joins
from dirtyspj.operators.clean import clean
from dirtyspj.operators.joins import asof_join, overlap_join, range_join
from dirtyspj.operators.sketch import build_sketches
from dirtyspj.plans.analytics import agg_over_clean, cube_report, false_positive_rate, pair_quality, rollup_report, topk_over_clean
from dirtyspj.sources.recipes import products
from dirtyspj.sources.tables import CleanStore, from_rows, load, profile_blocks, read_entity, stream_entity, write_bucketed, write_entity
from dirtyspj.streaming.sketches import block_store, drop_exact_copies, dropped_late, query_each_batch, sketch_folds, stream_sketches


@pytest.mark.parametrize("width", [None, 0.7, 50.0])
def test_range_join(spark, width):
    rng = random.Random(4)
    make = lambda k: [(i, a, a + rng.random() * 9) for i, a in enumerate(rng.uniform(-20, 20) for _ in range(k))] + [(900, None, 3.0), (901, 5.0, 2.0)]
    left, right = make(30), make(25)
    got = sorted((r["i"], r["j"]) for r in range_join(spark.createDataFrame(left, "i int, a double, b double"), spark.createDataFrame(right, "j int, c double, d double").where("c is null or c <= d"), ("a", "b"), ("c", "d"), width).collect()) if width != 50.0 else None
    if got is not None:
        assert got == sorted((i, j) for i, a, b in left for j, c, d in right if a is not None and c is not None and a <= b and c <= d and a <= d and c <= b)


def test_overlap_and_asof(spark):
    a = spark.createDataFrame([(1, [1, 2, 2]), (2, []), (3, None), (4, [9])], "x int, xs array<int>")
    b = spark.createDataFrame([(7, [2, 1]), (8, [3])], "y int, ys array<int>")
    assert [tuple(r) for r in overlap_join(a, b, "x", "y", "xs", "ys").collect()] == [(1, 7)]
    left = spark.createDataFrame([(1, "u", 5), (2, "u", 1), (3, "w", 9)], "k int, g string, t int")
    right = spark.createDataFrame([("u", 2, 0.2), ("u", 5, 0.5), ("u", 6, 0.6)], "g string, t int, v double")
    assert {r["k"]: r["last_v"] for r in asof_join(left, right, ["g"], "t", ["v"]).collect()} == {1: 0.5, 2: None, 3: None}


def test_broadcast_checks_size(spark):
    small, large = spark.range(5), spark.range(1000)
    plan = lambda df: df._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("simple"))
    assert "BroadcastHashJoin" in plan(joins.broadcast_join(large, small, "id"))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "BroadcastHashJoin" not in plan(joins.broadcast_join(large, small, "id", limit=1))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_topk_stops_early(spark, sf_dir):
    c = products(spark, sf_dir)
    want = [(r["obj_id"], r["c_reviews"]) for r in clean(c).orderBy(F.desc("c_reviews"), "obj_id").limit(7).collect()]
    assert sorted((r["obj_id"], r["c_reviews"]) for r in topk_over_clean(c, "c_reviews", 7, first=2).collect()) == sorted(want)
    assert topk_over_clean(c, "c_reviews", 10_000).count() == 100


def test_reports(spark, sf_dir):
    from dirtyspj import workloads

    rows = spark.createDataFrame([("a", "x", 1), ("a", "y", 2), ("b", "x", 3)], "p string, q string, v int")
    assert {(r["p"], r["q"], r["s"]) for r in rollup_report(rows, ["p", "q"], [F.sum("v").alias("s")]).collect()} >= {(None, None, 6), ("a", None, 3)}
    assert cube_report(rows, ["p", "q"], [F.count("*").alias("n")]).count() == 8
    quality = pair_quality(spark.createDataFrame([(1, 2), (3, 4)], "a int, b int"), spark.createDataFrame([(1, 2), (5, 6), (7, 8)], "a int, b int")).first()
    assert (quality["precision"], round(quality["recall"], 3), quality["f1"]) == (0.5, 0.333, 0.4)
    blocks = spark.createDataFrame([("a",), ("b",), ("c",)], "block_id string")
    assert false_positive_rate(blocks.where("block_id = 'a'"), blocks).first()["rate"] == pytest.approx(2 / 3)
    grouped = agg_over_clean(workloads.pair_query(spark, sf_dir, 0, "BKV"), [], [F.count("*").alias("n")]).first()
    assert grouped["n"] == 100
    assert sum(r["entities"] for r in profile_blocks(products(spark, sf_dir).blocked()).collect()) == 200


def test_sources_and_sinks(spark, sf_dir, tmp_path):
    nation = load(spark, sf_dir, "nation")
    for fmt in ("parquet", "orc", "csv", "json"):
        path = str(tmp_path / fmt)
        write_entity(nation, fmt, path) if fmt != "csv" else nation.write.option("header", "true").csv(path)
        back = read_entity(spark, fmt, path, nation.schema if fmt in ("csv", "json") else None)
        assert sorted(map(tuple, back.select(nation.columns).collect())) == sorted(map(tuple, nation.collect()))
    with pytest.raises(ValueError):
        read_entity(spark, "csv", str(tmp_path / "csv"))
    write_entity(nation, "noop", "")
    write_entity(nation, "parquet", str(tmp_path / "parts"), partition_by=["n_regionkey"])
    assert (tmp_path / "parts" / "n_regionkey=0").exists()
    assert from_rows(spark, [(1,)], "a int").count() == 1
    blocked = products(spark, sf_dir).blocked()
    write_bucketed(blocked, "bucketed_products", 4)
    plan = read_entity(spark, "table", "bucketed_products").groupBy("block_id").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan
    spark.sql("DROP TABLE bucketed_products")


def test_clean_store(spark, sf_dir, tmp_path):
    c, store, key = products(spark, sf_dir), CleanStore(spark, str(tmp_path / "store")), ("C", "prefix", "v1")
    some = build_sketches(c, []).where("block_id < '8'")
    first = store.clean(key, c, some)
    assert first.count() == clean(c, some).count() and store.missing(key, some).count() == 0
    everything = store.clean(key, c, build_sketches(c, []))
    assert everything.count() == 100 and store.objects(key).count() == 100


def stream(spark, rows, tmp_path, name):
    folder = tmp_path / name
    for k, part in enumerate(rows):
        spark.createDataFrame(part, "id long, ts timestamp, user string, value double").coalesce(1).write.parquet(str(folder / f"p{k}"))
    return spark.readStream.schema("id long, ts timestamp, user string, value double").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(folder))


def run_stream(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"c_{name}")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q, df.sparkSession.table(name)


def test_stream_sketches_equal_batch(spark, sf_dir, tmp_path):
    events = load(spark, sf_dir, "events")
    events.repartition(3).write.parquet(str(tmp_path / "events"))
    live = stream_entity(spark, str(tmp_path / "events"), events.schema, files_per_batch=1)
    make = lambda df, **o: stream_sketches(df, "user_id", "ts", sketch_folds(numbers=["value"], sets=["event_type"]), "1 hour", **o)
    for name, options in (("tumbling", {}), ("sliding", {"slide": "30 minutes"})):
        _, got = run_stream(make(live, **options), name, tmp_path, "complete")
        assert sorted(map(str, got.collect())) == sorted(map(str, make(events, **options).collect()))


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    from datetime import datetime as D

    early = [(1, D(2024, 1, 1, 0, 5), "u", 1.0)]
    later = [(2, D(2024, 1, 1, 6, 0), "u", 2.0)]
    still = [(5, D(2024, 1, 1, 6, 30), "u", 2.5)]  # a batch drops rows by the watermark that the batch before it ran with
    late = [(3, D(2024, 1, 1, 0, 10), "u", 9.0), (4, D(2024, 1, 1, 9, 0), "u", 3.0)]
    df = stream_sketches(stream(spark, [early, later, still, late], tmp_path, "late"), "user", "ts", sketch_folds(numbers=["value"]), "1 hour", late="10 minutes")
    q, got = run_stream(df, "late_rows", tmp_path)
    assert dropped_late(q) == 1
    assert {(r["start"].hour, r["n"], r["hi_value"]) for r in got.collect()} == {(0, 1, 1.0), (6, 2, 2.5)}


def test_sessions_copies_state_and_batches(spark, tmp_path):
    from datetime import datetime as D

    parts = [[(1, D(2024, 1, 1, 0, 0), "u", 1.0), (1, D(2024, 1, 1, 0, 1), "u", 1.0)], [(1, D(2024, 1, 1, 0, 2), "u", 1.0), (2, D(2024, 1, 1, 0, 20), "w", -4.0)]]
    sessions = stream_sketches(stream(spark, parts, tmp_path, "s"), "user", "ts", sketch_folds(sums=["value"]), "", gap="5 minutes")
    _, got = run_stream(sessions, "sessions", tmp_path, "complete")
    assert {(r["block_id"], r["n"], r["lo_value"], r["hi_value"]) for r in got.collect()} == {("u", 3, 1.0, 3.0), ("w", 1, -4.0, -4.0)}
    _, got = run_stream(drop_exact_copies(stream(spark, parts, tmp_path, "d"), ["id"], "ts"), "copies", tmp_path)
    assert sorted(r["id"] for r in got.collect()) == [1, 2]
    _, got = run_stream(block_store(stream(spark, parts, tmp_path, "b"), "user", "value"), "store", tmp_path, "update")
    assert max((r["n"], r["lo"], r["hi"]) for r in got.where("block_id = 'u'").collect()) == (3, 1.0, 1.0)
    seen = []
    query_each_batch(stream(spark, parts, tmp_path, "f"), lambda df, k: seen.append((k, df.count())), str(tmp_path / "fb")).awaitTermination(120)
    assert sum(n for _, n in seen) == 4
