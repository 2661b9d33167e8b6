"""What larger tables showed: results that differ only there, and plans that must not grow with the square of the input."""

import random
import re

import duckdb
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from dirtyspj import workloads
from dirtyspj.functions.resolve import jaro_winkler, token_jaccard_match
from dirtyspj.model import AttrSpec
from dirtyspj.operators import joins
from dirtyspj.operators.clean import candidate_pairs, clean, closure_edges, match_edges, resolved, transitive_closure
from dirtyspj.operators.poly import poly_join
from dirtyspj.operators.sketch import block_items, build_sketches, object_items
from dirtyspj.operators.wordjoin import joins_by_words
from dirtyspj.plans.strategies import Run
from dirtyspj.sources import recipes
from dirtyspj.sources.recipes import small_set


def test_jaro_winkler_is_that_of_the_sql():
    rng, pairs = random.Random(3), []
    word = lambda: "".join(rng.choice("0123abc") for _ in range(rng.randint(1, 9))) + rng.choice(["", " Inc", " Inc."])
    for _ in range(3000):
        a = word()
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            k = rng.randrange(len(b))
            b[k : k + 2] = b[k : k + 2][::-1]
        pairs.append((a, "".join(b) if rng.random() < 0.7 else word()))
    con = duckdb.connect()
    con.execute("CREATE TABLE p (a VARCHAR, b VARCHAR)")
    con.executemany("INSERT INTO p VALUES (?, ?)", pairs)
    assert [(a, b, jaro_winkler(a, b)) for a, b, _ in con.execute("SELECT a, b, 0 FROM p").fetchall()] == con.execute("SELECT a, b, jaro_winkler_similarity(a, b) FROM p").fetchall()


def test_alike_words_meet_without_all_pairs(spark):
    rng = random.Random(5)
    base = [[rng.choice("abcdefghijklmnopqrstuvwxyz") * rng.randint(1, 3) for _ in range(rng.randint(1, 30))] for _ in range(40)]
    texts = [" ".join(w) for w in base]
    for w in base:
        for _ in range(3):
            near = list(w)
            near[rng.randrange(len(near))] = rng.choice(["zzzz", w[0], ""])
            texts.append(" ".join(near))
    texts += ["", "", " ", "a b", "b  a", "b a b", None, None]
    rows = [(k, "xy"[k % 2], t) for k, t in enumerate(texts)]
    es = small_set(spark, rows, "id int, block string, t string", "id", {"id": AttrSpec("identifier", "UNION"), "t": AttrSpec("categorical", "UNION")}, token_jaccard_match("t", 0.8))
    plain = resolved(es, candidate_pairs(es.blocked(), "id", ["t"]))
    edges = lambda df: sorted((r["block_id"], r["a"], r["b"]) for r in df.collect())
    roots = lambda df: sorted(map(tuple, transitive_closure(df).select("block_id", "id", "cluster_id").collect()))
    assert joins_by_words(es) and len(edges(plain)) >= 100
    assert edges(match_edges(es)) == edges(plain)
    assert roots(closure_edges(es)) == roots(plain) == roots(match_edges(es))


def test_copies_make_few_edges(spark):
    rows = [(k, "x", "the same words" if k % 2 else "words same the the") for k in range(300)]
    es = small_set(spark, rows, "id int, block string, t string", "id", {"id": AttrSpec("identifier", "UNION"), "t": AttrSpec("categorical", "UNION")}, token_jaccard_match("t", 0.8))
    assert closure_edges(es).count() == 299 and {r["members"] for r in clean(es).select(F.size("members").alias("members")).collect()} == {300}


def test_a_packed_side_is_not_broadcast(spark, tmp_path):
    spark.range(200_000).selectExpr("id div 1000 as id", "'always the same' as v").coalesce(1).write.parquet(str(tmp_path / "packed"))
    packed, left = spark.read.parquet(str(tmp_path / "packed")), spark.range(10)
    limit = 1 << 20
    assert joins.plan_bytes(packed) < limit < joins.row_bytes(packed)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan(joins.broadcast_join(left, packed, "id", limit=limit))
    assert "BroadcastHashJoin" in plan(joins.broadcast_join(left, packed, "id"))


def test_plain_strings_meet_in_hash_joins(spark, sf_dir):
    q = workloads.pair_query(spark, sf_dir, 0, "U2")
    state = Run(q)
    state.sketch_all()
    plan = state.composites()._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    m = recipes.makers(spark, sf_dir)
    items = block_items(m, build_sketches(m, ["m_country"], {"m_country": "U2"}), ["m_country"]).unionByName(object_items(m, clean(m), ["m_country"]))
    met = lambda **how: sorted((r["l"]["kind"], r["l"]["ref"], r["r"]["kind"], r["r"]["ref"]) for r in poly_join(items, items, "m_country", "m_country", **how).collect())
    assert met(plain=True) == met(exhaustive=True)


def test_one_bin_is_dealt_to_many_tasks(spark):
    left = spark.range(4000).selectExpr("id as i", "0 as a", "cast(id % 7 as int) as b")
    right = spark.range(50).selectExpr("id as j", "cast(id % 9 as int) as c", "9 as d")
    got = joins.range_join(left, right, ("a", "b"), ("c", "d"), width=100.0)
    assert got.count() == sum(1 for i in range(4000) for j in range(50) if j % 9 <= i % 7)
    tasks = got.withColumn("task", F.spark_partition_id()).groupBy("task").count().collect()
    assert len(tasks) > 1


def test_one_bin_is_not_sent_to_each_cell(spark):
    left = spark.range(4000).selectExpr("id as i", "cast(id % 50 * 2 as int) as a", "cast(id % 50 * 2 as int) as b")
    right = spark.range(4000).selectExpr("id as j", "cast(if(id < 3, id, id % 50) * 2 + if(id < 3, 0, 1) as int) as c", "cast(id % 50 * 2 + if(id < 3, 0, 1) as int) as d")
    got = joins.range_join(left, right, ("a", "b"), ("c", "d"), width=100.0, cell=16)
    assert sorted((r["i"], r["j"]) for r in got.collect()) == [(i, i % 50) for i in range(4000) if i % 50 < 3]
    plan = got._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    sent = re.findall(r"ShuffleQueryStage.*?rowCount=([\d.E+]+)", plan)
    assert sent and max(map(float, sent)) <= 16 * 4000


@pytest.mark.parametrize(("width", "cell", "cells"), [(None, 512, 16), (0.9, 1, 1), (4.0, 2, 16), (300.0, 1, 16), (300.0, 5, 3)])
def test_each_overlap_is_made_once(spark, width, cell, cells):
    rng = random.Random(11)
    make = lambda k: [(i, a, a + rng.choice([0.0, 1.0, 3.0, 25.0]) * rng.choice([1, 1, 1, rng.random()])) for i, a in enumerate(float(rng.randint(-30, 30)) for _ in range(k))] + [(900, None, 3.0), (901, 5.0, None), (902, 9.0, -9.0), (903, 0.0, 0.0), (904, 0.0, 0.0)]
    left, right = make(120), make(70)
    got = joins.range_join(spark.createDataFrame(left, "i int, a double, b double"), spark.createDataFrame(right, "j int, c double, d double"), ("a", "b"), ("c", "d"), width, cell=cell, cells=cells)
    assert sorted((r["i"], r["j"]) for r in got.collect()) == sorted((i, j) for i, a, b in left for j, c, d in right if None not in (a, b, c, d) and a <= d and c <= b)


@pytest.mark.parametrize("name", ["cost_model", "factor_directions", "q1_fig2"])
def test_reads_given_tables(spark, tmp_path, name):
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        workloads.queries()[name](spark, str(tmp_path))
