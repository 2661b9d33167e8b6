"""The operators' queries over the given tables, and SQL for those that SQL can express."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dirtyspj.llm import decontamination, license_scan, line_dedup, lm_scoring, mixing, near_dedup, quality_rules, token_output, toxicity, url_filters
from dirtyspj.llm.shared import held_out, table
from dirtyspj.operators.lineage import scratch_path

TOKENIZER = "word_bpe_49k.json"


def tokenizer_path() -> str:
    from dirtyspj import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER)


def op1_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.judge(table(spark, sf_dir, "pages"))


def op2_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(table(spark, sf_dir, "documents")).drop("spans")


def op3_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_scoring.score(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).withColumn("share", F.round("share", 9)).withColumn("p", F.round("p", 9))


def op5_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.classes(table(spark, sf_dir, "documents"))


def op6_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "tokens")
    token_output.write(table(spark, sf_dir, "documents"), path, tokenizer_path())
    return token_output.read(spark, path)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out_of = held_out(F.col("doc_id"), 0)
    lexicon = toxicity.learn(docs.where(~out_of), table(spark, sf_dir, "labels"))
    score = toxicity.scorer(spark, lexicon)
    return docs.select("doc_id", out_of.alias("held_out"), score(F.col("text")).alias("score")).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def op8_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dedup(table(spark, sf_dir, "documents"), keep_text=False)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_url_filters, op2_license_scans, op3_lm_scoring, op4_source_mixing, op5_minhash_near_dedup, op6_token_output, op7_toxicity, op8_benchmark_decontamination, op9_quality_rules, op10_line_dedup, pipeline)
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _op1_sql() -> str:
    rules = sorted(((r.name, r.verdict) for r in url_filters.RULES), key=lambda r: -len(r[0]))
    fits = [(f"(('.' || host) LIKE '%.{n.partition('/')[0]}' AND starts_with(path, '/{n.partition('/')[2]}'))", n, v) for n, v in rules]
    glob = {"**": ".*", "*": "[^/]*", "?": "[^/]"}
    extra = "regexp_full_match(folded, '" + "|".join(re.sub(r"\*\*|[*?]|[^\w*?]", lambda m: glob.get(m[0], "\\" + m[0]), g) for r in url_filters.EXTRA_RULES for g in r.globs) + "', 's')"
    path = "path"
    for code, char in url_filters.ESCAPES:
        path = f"regexp_replace({path}, '{code}', '{char}', 'gi')"
    folded = f"""regexp_replace(regexp_replace(regexp_replace(host, '^.*@', ''), ':[0-9]*$', ''), '\\.+$', '') || {_LOWER.format(f"regexp_replace(regexp_replace(regexp_replace({path}, '/{{2,}}', '/', 'g'), '(/\\.)+/', '/', 'g'), '/\\.$', '/')")}"""
    rule = " ".join(f"WHEN {f} THEN '{n}'" for f, n, _ in fits)
    verdict = " ".join(f"WHEN {f} THEN '{v}'" for f, _, v in fits)
    by = " ".join(f"WHEN {f} THEN 'rule'" for f, _, _ in fits)
    return f"""
    WITH u AS (SELECT page_id, CASE WHEN url LIKE '%://%' THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
    p AS (SELECT page_id, {_LOWER.format("regexp_extract(rest, '^[^/?#]*')")} AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
    f AS (SELECT *, {folded} AS folded FROM p)
    SELECT page_id, host, path, CASE {rule} END AS rule, CASE {verdict} WHEN {extra} THEN 'block' ELSE 'allow' END AS verdict,
    CASE {by} WHEN {extra} THEN 'glob' ELSE 'default' END AS decided_by FROM f"""


def _op4_sql() -> str:
    chars = "length(coalesce(text, ''))"
    share = lambda drop: f"({chars} - length(translate(coalesce(text, ''), {drop}, '')))"
    parts = [
        f"""d AS (SELECT doc_id, source, lang, CASE WHEN {share("'0123456789'")} * 50 >= greatest({chars}, 1) THEN 'figures' WHEN {share("chr(10)")} * 250 >= greatest({chars}, 1) THEN 'lists'
        WHEN {share("'!?'")} * 500 >= greatest({chars}, 1) THEN 'speech' ELSE 'prose' END AS topic,
        CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS n_tokens FROM documents)""",
        "c0 AS (SELECT source, lang, topic, CAST(sum(n_tokens) AS DOUBLE) AS tokens FROM d GROUP BY ALL)",
        "t0 AS (SELECT *, tokens / sum(tokens) OVER () AS w FROM c0)",
    ]
    at = "t0"
    for m in mixing.MARGINS:
        parts.append(f"a_{m} AS (SELECT {m}, pow(sum(w), {mixing.EXPONENT}) AS aim FROM {at} GROUP BY {m})")
        parts.append(f"t_{m} AS (SELECT x.*, a.aim / (SELECT sum(aim) FROM a_{m}) AS to_{m} FROM {at} x JOIN a_{m} a ON x.{m} IS NOT DISTINCT FROM a.{m})")
        at = f"t_{m}"
    k = 0
    for _ in range(mixing.ROUNDS):
        for m in mixing.MARGINS:
            parts.append(f"r{k} AS MATERIALIZED (SELECT source, lang, topic, tokens, to_source, to_lang, to_topic, w * to_{m} / sum(w) OVER (PARTITION BY {m}) AS w FROM {at})")
            at, k = f"r{k}", k + 1
    order = "need DESC, source, lang, topic"
    parts.append(f"n AS (SELECT *, CASE WHEN tokens > 0 THEN w / tokens ELSE 0.0 END AS need FROM {at})")
    parts.append(f"""s AS (SELECT *, ({mixing.KEEP_SHARE} * sum(tokens) OVER () - coalesce(sum(tokens) OVER (ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
        / nullif(sum(w) OVER (ORDER BY {order} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING), 0) AS scale FROM n)""")
    parts.append(f"""f AS (SELECT source, lang, topic, w, CASE WHEN tokens = 0 THEN {mixing.KEEP_SHARE} WHEN coalesce(scale, 0) * need >= 1 THEN 1.0
        ELSE least(1.0, need * coalesce((SELECT scale FROM s WHERE coalesce(scale, 0) * need < 1 ORDER BY need DESC, scale DESC LIMIT 1), 0)) END AS p FROM s)""")
    return f"""WITH {", ".join(parts)}
    SELECT doc_id, d.source, d.lang, d.topic, n_tokens, round(w, 9) AS share, round(p, 9) AS p,
    CAST(('0x' || substr(md5('{mixing.SEED}:' || doc_id), 1, 13)) AS BIGINT) / 4503599627370496.0 < p AS kept
    FROM d JOIN f ON d.source IS NOT DISTINCT FROM f.source AND d.lang IS NOT DISTINCT FROM f.lang AND d.topic IS NOT DISTINCT FROM f.topic"""


_WORDS = "regexp_extract_all(" + _LOWER.format("coalesce(text, '')") + ", '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

_OP8_SQL = f"""
WITH i AS (SELECT DISTINCT item_id, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
iw AS (SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') AS win
       FROM i, LATERAL (SELECT unnest(range(1, len(w) - least(len(w), 10) + 2)) AS s) WHERE len(w) > 0),
d AS (SELECT doc_id, row_number() OVER () AS r, {_WORDS} AS w FROM documents),
dw AS (SELECT r, k, s, array_to_string(w[s : s + k - 1], ' ') AS win FROM d, (SELECT DISTINCT k FROM iw), LATERAL (SELECT unnest(range(1, len(w) - k + 2)) AS s)),
m AS (SELECT DISTINCT r, s, iw.k, item_id FROM dw JOIN iw ON dw.win = iw.win AND dw.k = iw.k),
h AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(s, s + k)) AS p FROM (SELECT DISTINCT r, s, k FROM m)) GROUP BY r),
t AS (SELECT r, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS names FROM (SELECT DISTINCT r, CAST(item_id AS VARCHAR) AS x FROM m) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated FROM d LEFT JOIN h USING (r) LEFT JOIN t USING (r)"""

_OP10_SQL = """
WITH d AS (SELECT doc_id, row_number() OVER () AS r, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents),
l AS (SELECT doc_id, r, unnest(parts) AS line, unnest(range(len(parts))) AS i FROM d),
k AS (SELECT *, translate(regexp_replace(line, '^[\\x20\\x09-\\x0D]+|[\\x20\\x09-\\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
g AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
x AS (SELECT k.*, g.keeper IS NOT NULL AND doc_id <> g.keeper AS gone FROM k LEFT JOIN g USING (key))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped, sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256 FROM x GROUP BY r, doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filters": _op1_sql(), "op4_source_mixing": _op4_sql(), "op8_benchmark_decontamination": _OP8_SQL, "op10_line_dedup": _OP10_SQL}
