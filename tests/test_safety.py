"""Sketches never miss an answer: signatures against all potential objects of small random blocks."""

import random

import pytest

from dirtyspj.functions.resolve import exact_match
from dirtyspj.model import AttrSpec
from dirtyspj.operators.poly import poly_join, poly_select, potential_objects
from dirtyspj.operators.sketch import block_items, build_sketches, object_items
from dirtyspj.operators.clean import clean
from dirtyspj.plans.strategies import run
from dirtyspj.plans.query import SPJQuery
from dirtyspj.sources.recipes import small_set

FOLD = {"ADD": sum, "MAX": max, "MIN": min, "AVG": lambda v: sum(v) / len(v)}
TEST = {"=": lambda x, c: x == c, "<": lambda x, c: x < c, "<=": lambda x, c: x <= c, ">": lambda x, c: x > c, ">=": lambda x, c: x >= c, "<>": lambda x, c: x != c, "between": lambda x, c: c[0] <= x <= c[1]}


def random_rows(seed, blocks=12):
    rng = random.Random(seed)
    rows, k = [], 0
    for b in range(blocks):
        for _ in range(rng.randint(1, 6)):
            rows.append((k, f"b{b}", rng.choice([None, *range(-6, 7)]) if rng.random() < 0.9 else None, rng.choice(["p", "q", "r", None])))
            k += 1
    return rows


@pytest.mark.parametrize("name", ["ADD", "AVG", "MAX", "MIN"])
def test_ranges_keep_every_potential_object(spark, name):
    rows = random_rows(len(name))
    es = small_set(spark, rows, "id int, block string, v int, s string", "id", {"v": AttrSpec("numeric", name)})
    items = block_items(es, build_sketches(es, ["v"]), ["v"]).cache()
    for op, consts in {**{op: (-7, -5, -2, 0, 3, 8) for op in TEST if op != "between"}, "between": ((-3, -1), (2, 2), (5, 9))}.items():
        for c in consts:
            kept = {r["ref"] for r in poly_select(items, es, [("v", op, c)]).collect()}
            for b in {r[1] for r in rows}:
                values = [r[2] for r in rows if r[1] == b and r[2] is not None]
                if any(TEST[op](FOLD[name]([x["v"] for x in o["of"]]), c) for o in potential_objects([{"v": v} for v in values], lambda of: {"of": of})):
                    assert b in kept, (name, op, c, b, values)


def test_printed_sum_range_would_miss(spark):
    es = small_set(spark, [(1, "b", -5), (2, "b", 3)], "id int, block string, v int", "id", {"v": AttrSpec("numeric", "ADD")})
    items = block_items(es, build_sketches(es, ["v"]), ["v"])
    row = items.first()
    assert (row["lo_v"], row["hi_v"]) == (-5, 3)  # [-5, -2] as printed holds neither 3 nor "at least 2"
    assert poly_select(items, es, [("v", ">=", 2)]).count() == poly_select(items, es, [("v", "=", -5)]).count() == 1


@pytest.mark.parametrize("mode", ["U1", "U2"])
def test_joins_keep_every_potential_pair(spark, mode):
    sets = [small_set(spark, random_rows(s), "id int, block string, v int, s string", "id", {"s": AttrSpec("categorical", "UNION")}) for s in (1, 2)]
    items = [block_items(es, build_sketches(es, ["s"], {"s": mode}), ["s"]) for es in sets]
    met = {(r["l"]["ref"], r["r"]["ref"]) for r in poly_join(*items, "s", "s", exhaustive=mode == "U2").collect()}
    values = [{b: {r[3] for r in random_rows(s) if r[1] == b and r[3]} for b in {r[1] for r in random_rows(s)}} for s in (1, 2)]
    assert met == {(a, b) for a, x in values[0].items() for b, y in values[1].items() if x & y}


def test_objects_are_compared_exactly(spark):
    es = small_set(spark, random_rows(5), "id int, block string, v int, s string", "id", {"s": AttrSpec("categorical", "UNION"), "v": AttrSpec("numeric", "MAX")}, exact_match("s"))
    items = object_items(es, clean(es), ["s", "v"])
    got = poly_select(items, es, [("s", "=", "p"), ("v", ">=", 2)]).count()
    want = sum(1 for r in clean(es).collect() if "p" in r["s"] and r["v"] is not None and r["v"] >= 2)
    assert got == want


def test_nulls_match_nothing(spark):
    rows = [(1, "a", None, None), (2, "a", None, None), (3, "b", 1, "p")]
    es = small_set(spark, rows, "id int, block string, v int, s string", "id", {"v": AttrSpec("numeric", "MAX"), "s": AttrSpec("categorical", "UNION")})
    items = block_items(es, build_sketches(es, ["v", "s"]), ["v", "s"])
    assert [r["ref"] for r in poly_select(items, es, [("v", "<>", 7)]).collect()] == ["b"]
    assert {(r["l"]["ref"], r["r"]["ref"]) for r in poly_join(items, items, "s", "s").collect()} == {("b", "b")}


def test_large_signatures_are_cleaned_at_once(spark):
    rows = [(k, "a", k, f"s{k}") for k in range(20)] + [(100 + k, "b", k, "t") for k in range(3)]
    es = small_set(spark, rows, "id int, block string, v int, s string", "id", {"v": AttrSpec("numeric", "MAX"), "s": AttrSpec("categorical", "UNION")}, sketch_cap=5)
    q = SPJQuery().scan("X", es).where("X", "s", "=", "t").project(("x", "X", "obj_id"), ("v", "X", "v"))
    got = run(q, "lazy", measure=True)
    assert got.cleaned["S"] == 2 and got.answer.count() == 3


def test_empty_set(spark):
    es = small_set(spark, [], "id int, block string, v int", "id", {"v": AttrSpec("numeric", "MAX")})
    q = SPJQuery().scan("X", es).where("X", "v", ">=", 1).project(("x", "X", "obj_id"))
    for strategy in ("lazy", "clean_first", "static", "adaptive", "dirty"):
        assert run(q, strategy).answer.count() == 0
