"""Queries and the pipeline over the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from dirtyspj.llm import queries
from dirtyspj.llm.shared import table


@pytest.mark.parametrize("name", [*queries.queries()])
def test_query(spark, sf_dir, name):
    df = queries.queries()[name](spark, sf_dir)
    rows = df.collect()
    assert rows
    if name in queries.oracle_sql():
        con = duckdb.connect()
        for t in ("documents", "pages", "benchmark"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
        want = con.execute(queries.oracle_sql()[name])
        columns = [c[0] for c in want.description]
        assert sorted(columns) == sorted(df.columns)
        assert sorted(map(repr, want.fetchall())) == sorted(repr(tuple(r[c] for c in columns)) for r in rows)


def test_registered():
    assert set(queries.queries()) <= set(entry.queries())


def test_stages(spark, sf_dir):
    import corpus_pipeline

    docs = table(spark, sf_dir, "documents")
    n = docs.count()
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        if name != "token_output":
            assert out.columns == table(spark, sf_dir, "documents").columns
            assert 0 < out.count() <= n
            n = out.count()
        docs = out
    assert docs.count() == n
