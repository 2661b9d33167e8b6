"""Aggregates, rankings and reports over cleaned answers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.model import EntitySet
from dirtyspj.operators.clean import clean
from dirtyspj.operators.lineage import checkpointed
from dirtyspj.operators.sketch import build_sketches
from dirtyspj.plans.query import SPJQuery
from dirtyspj.plans.strategies import answer


def agg_over_clean(q: SPJQuery, keys: list, aggregates: list[Column], strategy: str = "lazy", **options) -> DataFrame:
    """Groups of the answer; a key may be an expression over the query's output columns."""
    return answer(q, strategy, **options).groupBy(*keys).agg(*aggregates)


def topk_over_clean(es: EntitySet, by: str, k: int, first: int | None = None) -> DataFrame:
    """The k objects with the greatest ``by``, ties broken by object id, cleaning blocks from the highest upper bound down.

    Each wave about doubles the blocks cleaned, between approximate quantiles of the bounds. A block whose
    bound is below the k-th value so far can't hold a better object, so the waves end there; blocks with an
    equal bound are still cleaned for the tie, and blocks without a value last, if objects are still wanted.
    """
    bounds = checkpointed(build_sketches(es, [by]).select("block_id", F.col(f"hi_{by}").alias("hi")))
    total, size, steps = bounds.where("hi is not null").count(), first or max(1, k), []
    while (2 ** len(steps)) * size < total:
        steps.append(1 - (2 ** (len(steps) + 1) - 1) * size / total)
    steps = [x for x in steps if x > 0]
    cuts = bounds.agg(F.percentile_approx("hi", F.array(*map(F.lit, steps)), F.lit(10_000))).first()[0] if steps else []
    steps = sorted(set(cuts), reverse=True)
    waves = [F.col("hi") >= c if not n else (F.col("hi") >= c) & (F.col("hi") < steps[n - 1]) for n, c in enumerate(steps)]
    waves += [F.col("hi") < steps[-1] if steps else F.col("hi").isNotNull(), F.col("hi").isNull()]
    kept, best = None, [*steps, None]
    for n, wave in enumerate(waves):
        if n:
            worst = kept.agg(F.count(by).alias("n"), F.min(by).alias("worst")).first()
            if worst["n"] >= k and worst["worst"] is not None and (n > len(steps) or worst["worst"] >= best[n - 1]):
                break  # what is left lies below the last cut
        found = clean(es, bounds.where(wave))
        kept = checkpointed((found if kept is None else kept.unionByName(found)).orderBy(F.desc_nulls_last(by), "obj_id").limit(k))
    return kept


def rollup_report(rows: DataFrame, dimensions: list[str], measures: list[Column]) -> DataFrame:
    """Totals by all leading parts of the dimensions; ``level`` says how many are summed over."""
    return rows.rollup(*dimensions).agg(*measures, F.grouping_id().alias("level"))


def cube_report(rows: DataFrame, dimensions: list[str], measures: list[Column]) -> DataFrame:
    return rows.cube(*dimensions).agg(*measures, F.grouping_id().alias("level"))


def block_profile(es: EntitySet) -> DataFrame:
    """One row: blocks, entities, the largest block, the median and 99th percentile of block sizes, pairs, duplicate rate."""
    sizes = es.blocked().groupBy("block_id").agg(F.count("*").alias("n"))
    shape = sizes.agg(F.count("*").alias("blocks"), F.sum("n").alias("entities"), F.max("n").alias("largest"), F.percentile("n", 0.5).alias("p50"), F.percentile("n", 0.99).alias("p99"), F.sum(F.col("n") * (F.col("n") - 1) / 2).cast("bigint").alias("pairs"))
    objects = clean(es).agg(F.count("*").alias("objects"))
    return shape.crossJoin(objects).withColumn("duplicate_rate", 1 - F.col("objects") / F.col("entities"))


def pair_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: precision, recall and F1 of pairs (a, b) with a < b."""
    both = found.select("a", "b").distinct().withColumn("f", F.lit(1)).join(truth.select("a", "b").distinct().withColumn("t", F.lit(1)), ["a", "b"], "full")
    n = both.agg(F.count("f").alias("found"), F.count("t").alias("truth"), F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("both"))
    ratio = lambda x, y: F.when(F.col(y) > 0, F.col(x) / F.col(y)).otherwise(1.0)
    return n.withColumn("precision", ratio("both", "found")).withColumn("recall", ratio("both", "truth")).withColumn("f1", F.when(F.col("found") + F.col("truth") > 0, 2 * F.col("both") / (F.col("found") + F.col("truth"))).otherwise(1.0))


def false_positive_rate(composite_blocks: DataFrame, cleaned: DataFrame) -> DataFrame:
    """One row: cleaned blocks, and those which gave no answer."""
    idle = cleaned.join(composite_blocks, "block_id", "left_anti").agg(F.count("*").alias("idle"))
    return cleaned.agg(F.count("*").alias("cleaned")).crossJoin(idle).withColumn("rate", F.when(F.col("cleaned") > 0, F.col("idle") / F.col("cleaned")).otherwise(0.0))
