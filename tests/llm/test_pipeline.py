"""The pipeline over odd tables: nulls, repeated ids, copies, clashing columns, and nothing at all."""

import pytest

import corpus_pipeline
from dirtyspj.llm.shared import table

WORDS = " ".join(f"w{k}" for k in range(40))
ROWS = [
    (1, f"{WORDS} alpha", "en", "s0", 1, 9), (2, f"{WORDS} alpha", "en", "s1", 1, 9), (2, "another text " + " ".join(f"v{k}" for k in range(40)), None, "s1", 1, 9), (3, None, "en", None, None, 9),
    (4, "", "de", "s0", 0, 9), (None, "no id here at all " * 9, "en", "s0", 5, 9), (5, " ".join(f"b{k}" for k in range(12)), "en", "s2", 5, 9), (6, "x" * 20_000, "en", "s2", 5, 9),
]


@pytest.fixture(scope="module")
def odd_dir(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("odd"))
    spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long, kept int").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (2, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([(1, " ".join(f"B{k}" for k in range(11))), (2, None), (None, "w1 w2")], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def kept_after(spark, docs, sf_dir, name):
    stage = dict(corpus_pipeline.STAGES)[name]
    return sorted(map(repr, stage(spark, docs, sf_dir).collect()))


def test_stages_on_odd_rows(spark, odd_dir):
    docs = table(spark, odd_dir, "documents")
    rows = {k: repr(r) for k, r in enumerate(spark.createDataFrame(ROWS, docs.schema).collect())}
    assert kept_after(spark, docs, odd_dir, "toxicity") == sorted(rows.values())  # nothing toxic to learn from
    assert kept_after(spark, docs, odd_dir, "near_dedup") == sorted(r for k, r in rows.items() if k != 1)  # the copy under id 2, not its other text
    assert kept_after(spark, docs, odd_dir, "decontamination") == sorted(r for k, r in rows.items() if k != 6)
    tokens = corpus_pipeline.write_tokens(spark, docs, odd_dir).collect()
    assert sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in tokens) == sorted((r[0] is not None, r[0] or 0) for r in ROWS)


def test_whole_run_is_its_stages(spark, odd_dir):
    docs = table(spark, odd_dir, "documents")
    for name, stage in corpus_pipeline.STAGES:
        docs = spark.createDataFrame(stage(spark, docs, odd_dir).collect(), stage(spark, docs.limit(0), odd_dir).schema)
    assert sorted(map(repr, corpus_pipeline.run(spark, odd_dir).collect())) == sorted(map(repr, docs.collect()))


def test_empty_tables(spark, odd_dir, tmp_path):
    for name in ("documents", "labels", "benchmark"):
        table(spark, odd_dir, name).limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
