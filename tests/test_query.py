import pytest

from dirtyspj import workloads
from dirtyspj.plans.query import SPJQuery, parse_spj
from dirtyspj.sources import recipes


@pytest.fixture(scope="module")
def sets(spark):
    return {"C": recipes.phones(spark), "M": recipes.phone_makers(spark)}


def test_parse(spark, sets):
    q = parse_spj(spark, "SELECT x.c_id, m.m_name AS maker FROM C x JOIN M m ON x.m_id = m.m_id WHERE x.c_reviews >= 300 AND 'BB' = x.source AND 4.5 > x.c_ratings", sets)
    assert [a for a, _ in q.aliases] == ["x", "m"]
    assert {(s.attr, s.op, s.const) for s in q.selects} == {("c_reviews", ">=", 300), ("source", "=", "BB"), ("c_ratings", "<", 4.5)}
    assert [(j.left, j.left_attr, j.right, j.right_attr) for j in q.joins] == [("x", "m_id", "m", "m_id")]
    assert q.output == (("c_id", "x", "c_id"), ("maker", "m", "m_name"))
    assert len(parse_spj(spark, "SELECT * FROM C x", sets).output) == 6


@pytest.mark.parametrize("where", ["x.c_reviews > 1 OR x.c_reviews < 0", "x.source > 'BB'", "x.m_id < m.m_id", "NOT x.c_reviews = 1", "c_reviews = 1", "x.c_reviews + 1 = 2", "x.c_reviews = NULL", "x.m_id = m.m_id AND x.c_reviews = m.m_name"])
def test_what_a_flat_query_may_not_hold(spark, sets, where):
    with pytest.raises((ValueError, KeyError)):
        parse_spj(spark, f"SELECT x.c_id FROM C x, M m WHERE x.m_id = m.m_id AND {where}" if "OR" not in where else f"SELECT x.c_id FROM C x WHERE {where}", sets)


@pytest.mark.parametrize("sql", ["SELECT x.c_id FROM C x LEFT JOIN M m ON x.m_id = m.m_id", "SELECT count(*) FROM C x GROUP BY x.source", "SELECT x.c_id FROM C x, M m"])
def test_other_shapes(spark, sets, sql):
    with pytest.raises((ValueError, TypeError)):
        parse_spj(spark, sql, sets)


def test_blocking_key_signature_needs_its_attribute(spark, sets, sf_dir):
    q = SPJQuery().scan("a", sets["C"]).scan("b", sets["C"]).join("a", "c_name", "b", "c_name").signature("C", "c_name", "BKV")
    with pytest.raises(ValueError):
        q.validate()
    workloads.pair_query(spark, sf_dir, 0, "BKV").validate()
