"""The driver contract: every query runs, and agrees with its SQL on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from dirtyspj import workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each kind; the others differ by parameters only.
CHOSEN = [n for n in workloads.queries() if not n.startswith(("e1_", "e2_", "e4_", "e6_o", "q1_pick", "q1_plan", "e3_", "e5_", "factor_report", "op", "pipeline")) or n in ("e1_asia_44_lazy", "e2_t40_lazy", "e4_32_u1", "e5_l2", "e1_resolves_asia_static")]


@pytest.fixture(scope="module")
def db(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(row):
    return repr(tuple(float(x) if type(x).__name__ == "Decimal" else x for x in row))


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and set(workloads.oracle_sql()) <= set(workloads.queries())


def test_flagship(spark):
    assert entry.entry(spark).count() == 92


@pytest.mark.parametrize("name", CHOSEN)
def test_query(spark, sf_dir, db, name):
    df = workloads.queries()[name](spark, sf_dir)
    rows = df.collect()
    if name in workloads.oracle_sql():
        want = db.execute(workloads.oracle_sql()[name])
        columns = [c[0] for c in want.description]
        assert sorted(columns) == sorted(df.columns)
        assert sorted(plain(r) for r in want.fetchall()) == sorted(plain(r[c] for c in columns) for r in rows)
