"""Blocking, pairs, closure and merge against plain Python."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from dirtyspj.functions.blocking import key_udtf, merge_overlapping_blocks, multi_key
from dirtyspj.functions.combine import combine
from dirtyspj.functions.resolve import cosine_match, edit_match, exact_match, jaro_winkler, jaro_winkler_match, token_jaccard_match
from dirtyspj.model import AttrSpec
from dirtyspj.operators.clean import candidate_pairs, clean, match_edges, sorted_window_pairs, transitive_closure
from dirtyspj.operators.components import components, more_components
from dirtyspj.sources.recipes import small_set

UNION = AttrSpec("categorical", "UNION")


@pytest.mark.parametrize("cap", [1, 3, 100])
def test_every_pair_once(spark, cap):
    rows = [(k, f"b{k % 3 if k < 40 else 9}") for k in range(47)]
    df = spark.createDataFrame(rows, "id int, block_id string")
    got = sorted(tuple(sorted((r["l_id"], r["r_id"]))) for r in candidate_pairs(df, "id", [], cap).collect())
    assert got == sorted((a, b) for (a, x), (b, y) in itertools.combinations(rows, 2) if x == y)


def test_sorted_window(spark):
    df = spark.createDataFrame([(k, "b", f"{(k * 7) % 10:02}") for k in range(10)], "id int, block_id string, name string")
    got = {tuple(sorted((r["l_name"], r["r_name"]))) for r in sorted_window_pairs(df, "id", ["name"], F.col("name"), 2).collect()}
    assert got == {(f"{i:02}", f"{j:02}") for i in range(10) for j in range(i + 1, min(10, i + 3))}


def test_closure_joins_ends_that_do_not_match(spark):
    rows = [(k, "b", name) for k, name in enumerate(["a" * 10, "a" * 9 + "b", "a" * 8 + "bb", "z"])]
    es = small_set(spark, rows, "id int, block string, name string", "id", {"name": UNION}, edit_match("name", 10))
    assert sorted(tuple(r["members"]) for r in clean(es).collect()) == [(0, 1, 2), (3,)]
    again = sorted(tuple(r["members"]) for r in clean(es.but(most_edges=1)).collect())
    assert again == [(0, 1, 2), (3,)]


@pytest.mark.parametrize("seed", range(3))
def test_components_of_random_graphs(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + k, 101 + k) for k in range(12)]
    root = {x: x for e in edges for x in e}
    for _ in range(100):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    got = {r["id"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: r for x, r in root.items() if any(a != b and x in (a, b) for a, b in edges)}


@pytest.mark.parametrize("seed", range(2))
def test_further_edges(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(80), rng.randrange(80)) for _ in range(50)]
    frame = lambda some: spark.createDataFrame(some, "a long, b long")
    whole = {r["id"]: r["root"] for r in components(frame(edges)).collect()}
    got = more_components(components(frame(edges[:25])), frame(edges[25:]))
    assert {r["id"]: r["root"] for r in got.collect()} == whole and got.count() == len(whole)


def test_no_edges(spark):
    empty = spark.createDataFrame([], "a long, b long")
    assert components(empty).count() == 0
    assert transitive_closure(spark.createDataFrame([], "block_id string, a long, b long")).count() == 0


def test_combine_functions_ignore_order_and_nulls(spark):
    values = [3, None, -2, 7, 7]
    for order in (values, values[::-1]):
        df = spark.createDataFrame([(1, v) for v in order], "g int, v int")
        row = df.groupBy("g").agg(*(combine(n, F.col("v")).alias(n) for n in ("ADD", "AVG", "MAX", "MIN", "UNION"))).first()
        assert (row["ADD"], row["AVG"], row["MAX"], row["MIN"], row["UNION"]) == (15, 3.75, 7, -2, [-2, 3, 7])
    names = spark.createDataFrame([("Apple",), (None,), ("Apple Inc.",), ("Azzzz Inc.",)], "v string")
    assert names.agg(combine("EXEMPLAR", F.col("v"))).first()[0] == "Azzzz Inc."


def test_resolve_functions(spark):
    assert jaro_winkler("MARTHA", "MARHTA") == pytest.approx(0.961, abs=1e-3) and jaro_winkler("DIXON", "DICKSONX") == pytest.approx(0.813, abs=1e-3)
    assert jaro_winkler("", "a") == 0.0 and jaro_winkler("", "") == 1.0
    rows = [(1, "b", "Acme Inc", [1.0, 0.0]), (2, "b", "Acme Inc.", [0.99, 0.01]), (3, "b", "Inc Acme", [0.0, 1.0]), (4, "b", None, None)]
    es = small_set(spark, rows, "id int, block string, name string, e array<double>", "id", {"name": UNION})
    edges = lambda fn: {tuple(sorted((r["a"], r["b"]))) for r in match_edges(es.but(resolve=fn)).collect()}
    assert edges(jaro_winkler_match("name", 0.92)) == {(1, 2)}
    assert edges(edit_match("name", 12)) == edges(edit_match("name", 12, longest=10)) == {(1, 2)}
    assert edges(token_jaccard_match("name", 1.0)) == {(1, 3)}
    assert edges(cosine_match("e", 0.95)) == {(1, 2)}
    assert edges(exact_match("name") | cosine_match("e", 0.95)) == {(1, 2)} and edges(exact_match("name") & cosine_match("e", 0.95)) == set()


def test_overlapping_blocks(spark):
    rows = [(1, "a b", "x"), (2, "b c", "x"), (3, "c", "x"), (4, "z", "x")]
    df = spark.createDataFrame(rows, "id int, keys string, name string")
    es = small_set(spark, rows, "id int, keys string, name string", "id", {"name": UNION}, exact_match("name"), key="keys")
    es = es.but(key=F.split("keys", " "), overlapping=True)
    assert es.blocked().count() == 6
    merged = {r["id"]: r["block_id"] for r in merge_overlapping_blocks(es.blocked(), "id").collect()}
    assert merged == {1: "a", 2: "a", 3: "a", 4: "z"}
    keys = df.select(multi_key(F.col("name"), F.lit(None), F.col("keys"))).first()[0]
    assert keys == ["x", "a b"]


def test_key_table_function(spark):
    spark.udtf.register("keys_of", key_udtf(lambda s: [s[:1], s[-1:], s[:1]]))
    got = spark.sql("SELECT v, k.block_id FROM VALUES ('ab'), ('c'), (NULL) t(v), LATERAL keys_of(v) k").collect()
    assert sorted(map(tuple, got)) == [("ab", "a"), ("ab", "b"), ("c", "c")]


def test_rows_without_a_key_stand_alone(spark):
    es = small_set(spark, [(1, None, "x"), (2, None, "x")], "id int, block string, name string", "id", {"name": UNION}, exact_match("name"))
    assert clean(es).count() == 2


def test_iterative_merge(spark):
    """A merged record may match what none of its parts does."""
    rows = [(1, "b", "abcd"), (2, "b", "abcde"), (3, "b", "abcdef")]
    es = small_set(spark, rows, "id int, block string, name string", "id", {"name": UNION}, edit_match("name", 20))
    assert sorted(tuple(r["members"]) for r in clean(es.but(dedup="iterative_merge")).collect()) == [(1, 2, 3)]
    assert clean(es.but(dedup="sorted_window", window=1)).count() == 1


def test_model_checks(spark):
    es = small_set(spark, [(1, "a", "x"), (1, "a", "y")], "id int, block string, name string", "id", {"name": UNION})
    with pytest.raises(ValueError):
        es.check_ids()
    with pytest.raises(ValueError):
        small_set(spark, [(1, "a")], "id int, block string", "id", {"name": UNION})
    assert [f.name for f in es.object_schema()] == ["obj_id", "block_id", "members", "name"] and clean(es).schema["name"].dataType.simpleString() == es.object_schema()["name"].dataType.simpleString() == "array<string>"
