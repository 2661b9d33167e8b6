"""Cleaning: pairs within blocks, resolve, transitive closure and merge."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dirtyspj.functions.combine import combine
from dirtyspj.model import EntitySet
from dirtyspj.operators.components import components
from dirtyspj.operators.lineage import checkpointed
from dirtyspj.operators.wordjoin import joins_by_words, linking_edges, word_edges


def _side(prefix: str):
    return lambda c: F.col(f"{prefix}_{c}")


def _named(df: DataFrame, columns: list[str], prefix: str, *more: str) -> DataFrame:
    return df.select(*more, *(F.col(c).alias(f"{prefix}_{c}") for c in columns))


def _small_pairs(members: DataFrame, id_col: str, need: list[str]) -> DataFrame:
    # dealt out by number: few bytes make many pairs, and partitions coalesced by bytes would leave them to one task
    dealt = members.repartition(int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")), "block_id")
    return _named(dealt, need, "l", "block_id").join(_named(dealt, need, "r", "block_id"), "block_id").where(F.col(f"l_{id_col}") < F.col(f"r_{id_col}"))


def candidate_pairs(blocked: DataFrame, id_col: str, columns: list[str], grid_cap: int = 512, largest: int | None = None) -> DataFrame:
    """(block_id, l_*, r_*): every two entities of each block. largest: members of the largest block, where they are known.

    A block of more than ``grid_cap`` members is cut into groups by a hash of the id. Each group meets
    each other one in a cell of its own, so no task holds all pairs of a large block.
    """
    need = list(dict.fromkeys([id_col, *columns]))
    if largest is not None and largest <= grid_cap:
        return _small_pairs(blocked.select("block_id", *need), id_col, need)
    sizes = blocked.groupBy("block_id").agg(F.count("*").alias("n")).where("n > 1")
    members = blocked.select("block_id", *need).join(sizes, "block_id").withColumn("parts", F.ceil(F.col("n") / grid_cap).cast("int"))
    part = F.pmod(F.xxhash64(id_col), F.col("parts")).cast("int")
    cells = F.when(F.col("parts") == 1, F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j")))).otherwise(
        F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda k: F.struct(F.least(F.col("part"), k).alias("i"), F.greatest(F.col("part"), k).alias("j")))
    )
    width = int(blocked.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # dealt out by number: few bytes make many pairs, and partitions coalesced by bytes would leave them to one task
    dealt = members.withColumn("part", part).withColumn("cell", F.explode(cells)).drop("n", "parts").repartition(width, "block_id", "cell")
    left = _named(dealt, need, "l", "block_id", "cell", F.col("part").alias("lp"))
    right = _named(dealt, need, "r", "block_id", "cell", F.col("part").alias("rp"))
    ordered = (F.col(f"l_{id_col}") < F.col(f"r_{id_col}")) & ((F.col("cell.i") == F.col("cell.j")) | (F.col("lp") != F.col("rp")))
    return left.join(right, ["block_id", "cell"]).where(ordered).drop("cell", "lp", "rp")


def sorted_window_pairs(blocked: DataFrame, id_col: str, columns: list[str], order: Column, width: int) -> DataFrame:
    """The sorted-neighbourhood alternative: pairs within ``width`` places in the order of a key inside a block."""
    need = list(dict.fromkeys([id_col, *columns]))
    ranked = blocked.select("block_id", *need, F.row_number().over(Window.partitionBy("block_id").orderBy(order, id_col)).alias("rank"))
    left = _named(ranked, need, "l", "block_id", F.explode(F.sequence(F.col("rank") + 1, F.col("rank") + width)).alias("rank"))
    return left.join(_named(ranked, need, "r", "block_id", "rank"), ["block_id", "rank"]).drop("rank")


def pairs_of(es: EntitySet, blocked: DataFrame) -> DataFrame:
    if es.dedup == "sorted_window":
        key = F.col(es.key_attr or es.resolve.columns[0])
        return sorted_window_pairs(blocked, es.id_col, list(es.resolve.columns), key, es.window)
    return candidate_pairs(blocked, es.id_col, list(es.resolve.columns), es.grid_cap, es.largest_block())


def match_edges(es: EntitySet, blocked: DataFrame | None = None) -> DataFrame:
    """(block_id, a, b) of the pairs that the resolve function calls duplicates. Of overlapping blocks a pair is resolved once for all."""
    blocked = es.blocked() if blocked is None else blocked
    return word_edges(es, blocked) if joins_by_words(es) else resolved(es, pairs_of(es, blocked))


def closure_edges(es: EntitySet, blocked: DataFrame | None = None) -> DataFrame:
    """Edges with the closure of ``match_edges``, but fewer of them where entities are copies by their words."""
    blocked = es.blocked() if blocked is None else blocked
    return linking_edges(es, blocked) if joins_by_words(es) else match_edges(es, blocked)


def resolved(es: EntitySet, pairs: DataFrame) -> DataFrame:
    a, b = F.col(f"l_{es.id_col}").alias("a"), F.col(f"r_{es.id_col}").alias("b")
    if not es.overlapping:
        return pairs.where(es.resolve.match(_side("l"), _side("r"))).select("block_id", a, b)
    held = [c for c in pairs.columns if c not in ("block_id", f"l_{es.id_col}", f"r_{es.id_col}")]
    once = pairs.groupBy(f"l_{es.id_col}", f"r_{es.id_col}").agg(F.collect_set("block_id").alias("blocks"), *(F.first(c).alias(c) for c in held))
    return once.where(es.resolve.match(_side("l"), _side("r"))).select(F.explode("blocks").alias("block_id"), a, b)


def _roots(pdf: pd.DataFrame) -> pd.DataFrame:
    """Union-find over the edges of one block."""
    parent: dict = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in zip(pdf["a"], pdf["b"], strict=True):
        a, b = find(a), find(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    nodes = list(parent)
    return pd.DataFrame({"block_id": [pdf["block_id"].iloc[0]] * len(nodes), "id": nodes, "cluster_id": [find(x) for x in nodes]})


def transitive_closure(edges: DataFrame, most_edges: int | None = None) -> DataFrame:
    """(block_id, id, cluster_id) for the ends of edges (block_id, a, b); the cluster is its least member.

    Only edges reach Python, a block at a time. With ``most_edges``, blocks that have more are closed by
    distributed rounds instead.
    """
    kind = edges.schema["a"].dataType.simpleString()
    layout = f"block_id string, id {kind}, cluster_id {kind}"
    if most_edges is None:
        return edges.groupBy("block_id").applyInPandas(_roots, layout)
    edges = checkpointed(edges)
    large = checkpointed(edges.groupBy("block_id").agg(F.count("*").alias("n")).where(F.col("n") > most_edges).select("block_id"))
    if large.isEmpty():
        return edges.groupBy("block_id").applyInPandas(_roots, layout)
    small = edges.join(large, "block_id", "left_anti").groupBy("block_id").applyInPandas(_roots, layout)
    giant = edges.join(large, "block_id", "left_semi")
    roots = components(giant.select(F.struct("block_id", F.col("a").alias("v")).alias("a"), F.struct("block_id", F.col("b").alias("v")).alias("b")))
    return small.unionByName(roots.select(F.col("id.block_id").alias("block_id"), F.col("id.v").alias("id"), F.col("root.v").alias("cluster_id")))


def merge_clusters(es: EntitySet, clustered: DataFrame) -> DataFrame:
    """Objects from entities with block_id and cluster_id: one row for each cluster of a block."""
    merged = [combine(spec.combine, F.col(a)).alias(a) for a, spec in es.attrs.items()]
    keep = [F.col(a) for a in es.attrs]
    return clustered.groupBy("block_id", "cluster_id").agg(F.array_sort(F.collect_set(es.id_col)).alias("members"), *merged).select(F.col("cluster_id").alias("obj_id"), "block_id", "members", *keep)


def clean(es: EntitySet, blocks: DataFrame | None = None) -> DataFrame:
    """The objects of these blocks (block_id), or of all."""
    blocked = es.blocked()
    if blocks is not None:
        blocked = blocked.join(blocks.select("block_id").distinct(), "block_id", "left_semi")
    if es.dedup == "iterative_merge":
        return iterative_merge(es, blocked)
    roots = transitive_closure(closure_edges(es, blocked), _edge_limit(es))
    clustered = blocked.join(roots, (blocked["block_id"] == roots["block_id"]) & (blocked[es.id_col] == roots["id"]), "left").select(*(blocked[c] for c in blocked.columns), F.coalesce(roots["cluster_id"], blocked[es.id_col]).alias("cluster_id"))
    return merge_clusters(es, clustered)


def _edge_limit(es: EntitySet) -> int | None:
    """The bound of edges where some block can have more at all."""
    return es.most_edges if es.most_edges is not None and es.largest_block() * (es.largest_block() - 1) // 2 > es.most_edges else None


def unclean(es: EntitySet) -> DataFrame:
    """Each row an object of its own, as if nothing co-referred."""
    return merge_clusters(es, es.blocked().withColumn("cluster_id", F.col(es.id_col)))


def iterative_merge(es: EntitySet, blocked: DataFrame) -> DataFrame:
    """The match-and-merge alternative: merged records, by their exemplars, are matched again until none match.

    Every round merges two records at least, so the rounds end. A record that stands for a cluster has, for each attribute of the resolve function, its longest
    value. Every result is still a merge of a subset of a block, so sketches stay safe.
    """
    columns = list(es.resolve.columns)
    entities = blocked.withColumn("cluster_id", F.col(es.id_col))
    while True:
        stand_in = entities.groupBy("block_id", "cluster_id").agg(*(combine("EXEMPLAR", F.col(c)).alias(c) for c in columns)).withColumnRenamed("cluster_id", es.id_col)
        pairs = candidate_pairs(stand_in, es.id_col, columns, es.grid_cap)
        roots = checkpointed(transitive_closure(resolved(es.but(overlapping=False) if es.overlapping else es, pairs), _edge_limit(es)).withColumnRenamed("cluster_id", "to"))
        if roots.isEmpty():
            break
        joined = entities.join(roots, (entities["block_id"] == roots["block_id"]) & (entities["cluster_id"] == roots["id"]), "left")
        entities = checkpointed(joined.select(*(entities[c] for c in blocked.columns), F.coalesce("to", entities["cluster_id"]).alias("cluster_id")))
    return merge_clusters(es, entities)
