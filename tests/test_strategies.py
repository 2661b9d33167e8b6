"""All strategies give the clean-first answer; what they clean keeps the order that the method promises."""

import random
import re

import pytest

from dirtyspj import workloads
from dirtyspj.functions.resolve import exact_match
from dirtyspj.model import AttrSpec
from dirtyspj.operators.clean import clean
from dirtyspj.plans.cost import CostBook
from dirtyspj.plans.picking import PickPolicy
from dirtyspj.plans.query import SPJQuery
from dirtyspj.plans.strategies import assert_equivalent, answer, explain_plan, reference_answer, run, run_per_blocking
from dirtyspj.sources.recipes import products, makers, small_set

ATTRS = {"s": AttrSpec("categorical", "UNION"), "t": AttrSpec("categorical", "EXEMPLAR"), "v": AttrSpec("numeric", "ADD"), "w": AttrSpec("numeric", "AVG"), "name": AttrSpec("categorical", "UNION")}


def random_set(spark, seed, name, n=60):
    rng = random.Random(seed)
    rows = [(k, rng.choice("abcdefgh"), rng.choice(["p", "q", "r", None]), rng.choice(["x", "yy", None]), rng.choice([None, -4, -1, 2, 5]), rng.random() * 4, f"{rng.choice('abcdefgh')}{rng.randrange(3)}") for k in range(n)]
    return small_set(spark, rows, "id int, block string, s string, t string, v int, w double, name string", "id", ATTRS, exact_match("name"), name=name)


def random_query(spark, seed):
    a, b = random_set(spark, seed, "A"), random_set(spark, seed + 100, "B", 40)
    q = SPJQuery().scan("X", a).scan("Y", b).scan("Z", a).join("X", "name", "Y", "name").join("Y", "s", "Z", "s").where("Y", "v", ">=", -3).where("X", "t", "in", ["x", "yy"]).where("Z", "w", "<", 2.5)
    return q.project(("x", "X", "obj_id"), ("y", "Y", "obj_id"), ("z", "Z", "obj_id"))


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("seed", [1, 2])
def test_equivalence_on_random_sets(spark, seed):
    q = random_query(spark, seed)
    want = rows(reference_answer(q))
    assert want and rows(answer(q, "clean_first")) == want
    for strategy in ("select_then_clean", "static", "lazy"):
        assert rows(answer(q, strategy)) == want, strategy
    assert rows(answer(q, "mixed", eager=("B",))) == want
    assert rows(answer(q, "adaptive", book=CostBook.fixed(1e-3, bb=0.05, bo=1e-4, oo=1e-5, blocks={"X": 8, "Y": 8, "Z": 8}))) == want
    assert rows(answer(q, "lazy", waves=2)) == want
    assert rows(answer(q, "lazy", share_aliases=False, policy=PickPolicy.smallest())) == want
    assert rows(answer(q.signature("A", "s", "U2").signature("B", "s", "U2"), "lazy")) == want


@pytest.mark.parametrize("policy", [PickPolicy.leftmost(), PickPolicy.largest(), PickPolicy.selective({"X": 0.1})])
def test_policies(spark, policy):
    q = random_query(spark, 3)
    assert rows(answer(q, "lazy", policy=policy)) == rows(answer(q, "clean_first"))


def test_resolves_keep_their_order(spark, sf_dir):
    """Anchors of the smallest scale: answer rows, and resolve calls of lazy, static and clean-first."""
    for place, t, n, c, m in (("ASIA", 40, 1, 702, 3), ("EUROPE", 44, 3, 244, 9)):
        q = workloads.q1(spark, sf_dir, "m_region", place, t)
        got = {s: run(q, s, measure=True) for s in ("lazy", "static", "clean_first")}
        assert {s: r.answer.count() for s, r in got.items()} == dict.fromkeys(got, n)
        assert got["lazy"].resolves == got["static"].resolves == {"C": c, "M": m} and got["clean_first"].resolves == {"C": 1376, "M": 9}
        assert got["lazy"].rounds <= 3


def test_sampled_adaptive_run(spark, sf_dir):
    q = workloads.pair_query(spark, sf_dir, 32, "BKV")
    got = run(q, "adaptive", measure=True)
    assert got.book.p and rows(got.answer.drop("x_names")) == rows(answer(q, "clean_first").drop("x_names"))


def test_counted_tests_match_closed_forms(spark, sf_dir):
    for level, blocks in ((0, 1), (2, 100)):
        got = run(workloads.synth_query(spark, sf_dir, 1000, level), "lazy", count_tests=True, measure=True)
        size = 1000 // blocks
        assert sum(got.resolves.values()) == 2 * blocks * size * (size - 1) // 2
        bb = next(t for t in got.tests if t["kind"] == "BB")
        assert (bb["logical"], bb["physical"]) == (blocks * blocks, blocks)


def test_several_blocking_functions(spark):
    a = random_set(spark, 9, "A")
    from pyspark.sql import functions as F

    first = SPJQuery().scan("X", a).where("X", "v", ">=", 2).project(("x", "X", "obj_id"))
    second = SPJQuery().scan("X", a.but(key=F.substring("name", 1, 1))).where("X", "v", ">=", 2).project(("x", "X", "obj_id"))
    assert rows(run_per_blocking([first, second])) == sorted({*rows(answer(first, "clean_first")), *rows(answer(second, "clean_first"))})


def test_scales_counts(spark, sf_dir):
    c, m = products(spark, sf_dir), makers(spark, sf_dir)
    assert (c.df.count(), c.blocked().select("block_id").distinct().count(), clean(c).count()) == (200, 16, 100)
    assert (m.df.count(), m.blocked().select("block_id").distinct().count(), clean(m).count()) == (10, 4, 4)


def test_assert_equivalent_and_explain(spark, sf_dir):
    q = workloads.q1(spark, sf_dir, "m_region", "EUROPE", 44)
    assert_equivalent(q, ("clean_first", "lazy"))
    with pytest.raises(AssertionError):
        assert_equivalent(q, ("clean_first", "dirty"))
    text = explain_plan(q, "lazy")
    assert "PolyJoin[Cx.m_id = M.m_id]" in text and "Scan[M: M]" in text
    for part in ("CartesianProduct", "BroadcastNestedLoopJoin"):
        assert part not in text  # sets meet in hash joins
    assert "l_extendedprice" not in text.partition("ReadSchema")[2]  # columns are pruned


def test_sampled_adaptive_run_with_aliases_apart(spark, sf_dir):
    q = workloads.pair_query(spark, sf_dir, 32, "U1")
    assert rows(answer(q, "adaptive", share_aliases=False).drop("x_names")) == rows(answer(q, "clean_first").drop("x_names"))


def test_decisions_follow_prices_at_every_place(spark):
    from dirtyspj.plans.strategies import DECIDE_AT, Run, decisions

    q = random_query(spark, 4)
    want = rows(reference_answer(q))
    sizes = {"X": 8, "Y": 8, "Z": 8}
    for at in DECIDE_AT:
        state = Run(q)
        state.sketch_all()
        picked = {}
        for name, prices in (("dear blocks", {"bb": 5.0, "bo": 5.0, "oo": 1e-6}), ("dear resolves", {"bb": 1e-6, "bo": 1e-6, "oo": 1e-6})):
            book = CostBook.fixed(1e-6 if name == "dear blocks" else 5.0, p=0.2, blocks=sizes, objects=sizes, **prices)
            picked[name] = sum(d.where("decision = 'CLEAN' and n > 1").count() for d in decisions(state, book, at).values())
        assert picked["dear resolves"] == 0 and (picked["dear blocks"] > 0 or at == "join")
        assert rows(answer(q, "adaptive", book=book, decide_at=at)) == want


def test_explained_costs(spark, sf_dir):
    q = workloads.pair_query(spark, sf_dir, 32, "BKV")
    text = explain_plan(q, "adaptive", CostBook.fixed(1e-3, bb=1e-4, bo=1e-5, oo=1e-6, blocks={"Cx": 16, "Cy": 16}))
    assert re.search(r"Costs\[C: 16 blocks, clean now 1\.\d+, evaluate ", text)


def test_overlapping_blocks_give_each_answer_once(spark):
    from pyspark.sql import functions as F

    calls = [(1, "p q", "x", 5), (2, "p q", "x", 7), (3, "q", "y", 9)]
    es = small_set(spark, calls, "id int, block string, name string, v int", "id", {"name": AttrSpec("categorical", "UNION"), "v": AttrSpec("numeric", "MAX"), "id": AttrSpec("identifier", "UNION")}, exact_match("name"))
    es = es.but(key=F.split("block", " "), overlapping=True)
    q = SPJQuery().scan("X", es).where("X", "v", ">=", 6).project(("x", "X", "obj_id"), ("v", "X", "v"))
    assert rows(answer(q, "lazy")) == rows(answer(q, "clean_first")) == [(1, 7), (3, 9)]


def test_sampled_unit_costs_are_apart(spark, sf_dir):
    got = run(workloads.pair_query(spark, sf_dir, 0, "U1"), "adaptive")
    assert min(got.book.bb, got.book.bo, got.book.oo) > 0 and len({got.book.bb, got.book.bo, got.book.oo}) > 1
