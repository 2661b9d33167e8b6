"""Pairs of entities whose words are alike, by the rarest words of each instead of all pairs of a block.

Entities of a block with the same words are one *text*. Two texts of at least the wanted similarity share
one of their rarest words: of n words so many that fewer than the needed ones are left. So texts meet by
those words only, and whole texts are compared just for the pairs that come of it. No pair is lost.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.model import EntitySet
from dirtyspj.operators.lineage import checkpointed


def joins_by_words(es: EntitySet) -> bool:
    """Whether the entities' resolve function is a share of words, and every pair of a block would be tested."""
    return es.resolve.words is not None and 0 < es.resolve.share <= 1 and es.dedup == "pairs" and not es.overlapping


def _texts(es: EntitySet, blocked: DataFrame) -> DataFrame:
    """(block_id, id, text, n, hashes) of the entities that are not alone in their block; text stands for the block and the set of words."""
    words = F.array_distinct(es.resolve.words(F.col(es.resolve.columns[0])))
    several = blocked.groupBy("block_id").agg(F.count("*").alias("members")).where("members > 1").select("block_id")
    found = blocked.select("block_id", F.col(es.id_col).alias("id"), words.alias("w")).where("w is not null")
    text = F.unhex(F.sha2(F.concat_ws("\n", F.col("block_id"), F.array_join(F.array_sort("w"), "\n")), 256))
    return found.select("block_id", "id", text.alias("text"), F.size("w").alias("n"), F.transform("w", lambda x: F.xxhash64(x)).alias("hashes")).join(several, "block_id", "left_semi")


def _text_pairs(share: float, texts: DataFrame) -> DataFrame:
    """(l, r) of different texts that are alike, once each; texts: (block_id, text, n, hashes)."""
    words = texts.select("block_id", "text", "n", F.explode("hashes").alias("h"))
    shared = words.groupBy("block_id", "h").agg(F.count("*").alias("f")).where("f > 1")
    # words that no other text has come first in the order, so that it is enough to count them
    known = words.join(shared, ["block_id", "h"]).groupBy("block_id", "text", "n").agg(F.array_sort(F.collect_list(F.struct("f", "h"))).alias("by_f"))
    first = F.col("n") - F.greatest(F.ceil(F.col("n") * share - 1e-9), F.lit(1)) + 1 - (F.col("n") - F.size("by_f"))
    rare = known.where(first > 0).select("block_id", "text", "n", F.explode(F.slice("by_f", 1, first.cast("int"))).alias("x")).select("block_id", "text", "n", F.col("x.h").alias("h"))
    rare = checkpointed(rare)
    left = rare.select("block_id", "h", F.col("text").alias("l"), F.col("n").alias("ln"))
    right = rare.select("block_id", "h", F.col("text").alias("r"), F.col("n").alias("rn"))
    alike = F.least("ln", "rn") >= F.greatest("ln", "rn") * share - 1e-9
    met = left.join(right, ["block_id", "h"]).where((F.col("l") < F.col("r")) & alike).select("l", "r").distinct()
    whole = texts.select("text", "n", "hashes")
    for k in "lr":
        met = met.join(whole.select(F.col("text").alias(k), F.col("n").alias(f"{k}n"), F.col("hashes").alias(f"{k}h")), k)
    both = F.size(F.array_intersect("lh", "rh"))
    return met.withColumn("both", both).where(F.col("both") >= share * (F.col("ln") + F.col("rn") - F.col("both"))).select("l", "r")


def _parts(es: EntitySet, blocked: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(block_id, text, id) of all members, (block_id, text, leader) of the texts, and their pairs."""
    rows = checkpointed(_texts(es, blocked))
    leaders = checkpointed(rows.groupBy("block_id", "text").agg(F.min("id").alias("leader")))
    one = rows.join(leaders.select("text", F.col("leader").alias("id")), ["text", "id"], "left_semi")
    return rows.select("block_id", "text", "id"), leaders, checkpointed(_text_pairs(es.resolve.share, one))


def word_edges(es: EntitySet, blocked: DataFrame) -> DataFrame:
    """(block_id, a, b) of all pairs of alike entities."""
    members, _, pairs = _parts(es, blocked)
    a, b = (members.select("block_id", F.col("text").alias(k), F.col("id").alias(x)) for k, x in (("l", "a"), ("r", "b")))
    same = a.join(b.select(F.col("r").alias("l"), "b"), "l").where("a < b").select("block_id", "a", "b")
    other = pairs.join(a, "l").join(b.select("r", "b"), "r").where("a <> b")
    return same.unionByName(other.select("block_id", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")))


def linking_edges(es: EntitySet, blocked: DataFrame) -> DataFrame:
    """Edges (block_id, a, b) with the closure of ``word_edges``: those between the leaders of texts, and of each leader with its copies."""
    members, leaders, pairs = _parts(es, blocked)
    a, b = (leaders.select("block_id", F.col("text").alias(k), F.col("leader").alias(x)) for k, x in (("l", "a"), ("r", "b")))
    other = pairs.join(a, "l").join(b.select("r", "b"), "r").where("a <> b")
    copies = members.join(leaders.select("text", "leader"), "text").where("id <> leader").select("block_id", F.col("leader").alias("a"), F.col("id").alias("b"))
    return copies.unionByName(other.select("block_id", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")))
