"""Near-duplicate classes by BagMinHash signatures over multisets of word shingles.

A text is the multiset of its runs of five words (a shorter text is one run of all its words); two
texts are linked when the weighted Jaccard similarity of their multisets is at least 0.8, and
classes are the connected components of links.

Signatures: the weight axis of a shingle is cut into the dyadic intervals [0,1), [1,2), [2,4), ...,
each with its own Poisson process seeded by shingle and interval, whose rate is the interval's
length. A shingle of weight w owns the points below w: whole intervals as they are, the last one by
the position of each point. Every point falls into one of the registers, which keep the earliest
arrival, so two registers agree with a probability of just the weighted Jaccard similarity. Arrivals
are drawn in order, for all shingles of a chunk of texts at once, and a process stops once it is
later than all registers of its text.

Copies: texts with the same words in the same order are one representative. Bands of registers give
buckets. In each bucket a few leaders (the least representatives of salted parts, found by plain
partial aggregation) are paired with all members, so pairs grow with the members, not their square.
Pairs are verified on the exact multisets: first each representative with its least leader, then all
other pairs whose ends are not yet in one class.

Pairs without a leader: where the other members of a bucket are still of several classes, these
members go through an exact join. Each multiset is put in order from its rarest shingle to its most
frequent one; two of them can only be similar enough if their first common shingle comes so early in
both that the rest can make up the threshold (in the first ninth at 0.8 and equal sizes). Sharing a
passage or template seldom makes a pair, as its shingles are frequent; only members of different
classes are paired.

Classes are of texts, so rows that repeat an id with another text have each the class of their own text.
Null, empty and wordless texts have no shingles and are classes of their own, as are rows with a
null id (their class id is null). Of each class the row with the least id is kept, of several such rows
the one with the least hash of its text, and of identical ones any single one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.shared import all_of, checkpointed, fresh, id_filter, maybe_in
from dirtyspj.operators.components import components, more_components

_U = np.uint64
SHINGLE, THRESHOLD = 5, 0.8
#: 26 bands of 5 registers: a pair at 0.8 shares a bucket with a probability above 0.9999.
BANDS, ROWS = 26, 5
#: Bound of the filter of candidate ids, as a power of 2; a fuller one lets through texts that are not needed.
MOST_FILTER_BITS = 30
#: Leaders of a bucket, and how many ways there are to cut it into so many parts.
LEADERS, CUTS = 4, 2


def shingles(data: np.ndarray, off: np.ndarray, size: int = SHINGLE):
    """(texts, shingles, multiplicities, two hashes of each text's words, whether it has words), by text and shingle."""
    starts, ends, first = tk.runs(data, off, tk.ALNUM)
    words = tk.span_hashes(tk.prefix_sums(data), starts, ends)
    at, hashes = tk.window_hashes(words, first, size)
    text = np.searchsorted(first, at, "right") - 1
    n = np.diff(first)
    short = np.flatnonzero((n > 0) & (n < size))
    place = np.arange(len(words), dtype=_U)
    sums = [np.concatenate([np.zeros(1, _U), np.cumsum(tk.mix(words + _U(seed)) * tk._powers(len(words) + 1)[0][: len(place)], dtype=_U)]) for seed in (3, 5)]
    down = tk._powers(len(words) + 1)[1][first[:-1]]
    whole = [tk.mix((s[first[1:]] - s[first[:-1]]) * down + n.astype(_U)) for s in sums]
    text, hashes = np.concatenate([text, short]), np.concatenate([hashes, whole[0][short]])
    order = np.lexsort((hashes, text))
    text, hashes = text[order], hashes[order]
    fresh = np.ones(len(text), bool)
    fresh[1:] = (text[1:] != text[:-1]) | (hashes[1:] != hashes[:-1])
    begin = np.flatnonzero(fresh)
    return text[begin], hashes[begin], np.diff(np.append(begin, len(text))), whole, n > 0


def _uniform(seed: np.ndarray, step: int, stream: int) -> np.ndarray:
    """In (0, 1], for the step-th point of each process."""
    salt = (0x9E3779B97F4A7C15 * (4 * step + stream + 1)) & (1 << 64) - 1
    return ((tk.mix(seed + _U(salt)) >> _U(11)).astype(np.float64) + 1.0) * 2.0**-53


def signatures(text: np.ndarray, hashes: np.ndarray, weights: np.ndarray, n_texts: int, registers: int = BANDS * ROWS) -> np.ndarray:
    """Registers of each text: the arrival time of the earliest point, inf for texts without shingles."""
    owner, seed, rate, cover = [text], [tk.mix(hashes + _U(0x5851F42D4C957F2D))], [np.ones(len(text))], [np.full(len(text), np.inf)]
    level, low = 1, 1
    while True:
        some = weights > low
        if not some.any():
            break
        owner.append(text[some])
        seed.append(tk.mix(hashes[some] + _U((0x5851F42D4C957F2D * (level + 1)) & (1 << 64) - 1)))
        rate.append(np.full(int(some.sum()), float(low)))
        cover.append(np.where(weights[some] >= 2 * low, np.inf, weights[some] / low - 1.0))  # the part of the interval that is owned
        level, low = level + 1, 2 * low
    owner, seed, rate, cover = (np.concatenate(x) for x in (owner, seed, rate, cover))
    best = np.full(n_texts * registers, np.inf)
    latest = np.full(n_texts, np.inf)
    time, step = np.zeros(len(owner)), 0
    while len(owner):
        time = time - np.log(_uniform(seed, step, 0)) / rate
        live = time < latest[owner]
        owner, seed, rate, cover, time = owner[live], seed[live], rate[live], cover[live], time[live]
        if not len(owner):
            break
        register = np.minimum((_uniform(seed, step, 1) * registers).astype(np.int64), registers - 1)
        part = cover < 1.0
        mine = np.ones(len(owner), bool)
        mine[part] = _uniform(seed[part], step, 2) <= cover[part]
        np.minimum.at(best, owner[mine] * registers + register[mine], time[mine])
        latest = best.reshape(n_texts, registers).max(axis=1)
        step += 1
    return best.reshape(n_texts, registers)


def _register_bits(best: np.ndarray) -> np.ndarray:
    """32 bits of each register's point: the same arrival time means the same point."""
    return (tk.mix(best.view(_U)) >> _U(32)).astype(np.uint32)


SKETCH = "id bigint, t bigint, h1 bigint, h2 bigint, signature binary"


def sketches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, registers: int = BANDS * ROWS) -> DataFrame:
    """(id, t, h1, h2, signature): hashes of the text, of its words in order, and the registers; nulls for wordless texts."""

    def run(batches):
        for batch in batches:
            for lo, hi, data, off in tk.chunks(batch.column(2)):
                text, hashes, weights, whole, some = shingles(data, off, size)
                bits = _register_bits(signatures(text, hashes, weights, hi - lo, registers))
                gone = pa.array(~some)
                columns = [*(pa.array(h.view(np.int64)) for h in whole), tk.packed(list(bits))]
                null = pa.scalar(None)
                yield pa.RecordBatch.from_arrays([*(batch.column(k)[lo:hi] for k in (0, 1)), *(pc.if_else(gone, null, c) for c in columns)], ["id", "t", "h1", "h2", "signature"])

    return docs.select(F.col(id_col).cast("bigint").alias("id"), F.xxhash64(F.col(text_col)).alias("t"), F.col(text_col)).mapInArrow(run, SKETCH)


def _buckets(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """(bucket, cut, id) for every band of every representative."""

    def run(batches):
        for batch in batches:
            ids = batch.column(0).to_numpy()
            if not len(ids):
                continue
            registers = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(len(ids), -1)
            for band in range(bands):
                h = np.full(len(ids), band + 1, _U)
                for r in range(rows):
                    h = tk.mix(h * _U(0x9E3779B97F4A7C15) + registers[:, band * rows + r])
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(np.full(len(ids), band % CUTS, np.int32)), batch.column(0)], ["bucket", "cut", "id"])

    return reps.select("id", "signature").mapInArrow(run, "bucket bigint, cut int, id bigint")


def _led(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """(bucket, id, leaders) of the members of all buckets with more than one."""
    buckets = _buckets(reps, bands, rows)
    salt = F.pmod(F.xxhash64("id", "cut"), F.lit(LEADERS))
    least = [F.min(F.when(salt == k, F.col("id"))).alias(f"l{k}") for k in range(LEADERS)]
    leaders = buckets.groupBy("bucket").agg(F.count("*").alias("n"), *least).where("n > 1").drop("n")
    return buckets.select("bucket", "id").join(leaders, "bucket").select("bucket", "id", F.array_compact(F.array(*(f"l{k}" for k in range(LEADERS)))).alias("leaders"))


def _with_leaders(led: DataFrame) -> DataFrame:
    pairs = led.select("id", F.explode("leaders").alias("leader")).where("id <> leader")
    return pairs.groupBy(F.least("id", "leader").alias("a"), F.greatest("id", "leader").alias("b")).agg(F.lit(1).alias("one")).select("a", "b")


def candidates(reps: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(a, b) with a < b: members of buckets with the leaders of those buckets."""
    return _with_leaders(_led(reps, bands, rows))


def _open(led: DataFrame, roots: DataFrame) -> DataFrame:
    """(id, class) of members that share a bucket with a member of another class, where neither of the two leads it."""
    named = led.where("not array_contains(leaders, id)").select("bucket", "id").join(roots, "id", "left").select("bucket", "id", F.coalesce("root", "id").alias("class"))
    mixed = named.groupBy("bucket").agg(F.min("class").alias("low"), F.max("class").alias("high")).where("low <> high").select("bucket")
    return named.join(mixed, "bucket").select("id", "class").distinct()


def _shingle_rows(batches):
    for batch in batches:
        bags = [_unbag(b) for b in batch.column(2).to_pylist()]
        n = [len(h) for h, _ in bags]
        hashes, weights = (np.concatenate([np.zeros(0, t), *(b[k] for b in bags)]) for k, t in ((0, _U), (1, np.int64)))
        size = np.repeat([int(w.sum()) for _, w in bags], n).astype(np.int64)
        ids, owners = (np.repeat(batch.column(k).to_numpy(), n) for k in (0, 1))
        yield pa.RecordBatch.from_arrays([*map(pa.array, (ids, owners, size, hashes.view(np.int64), weights))], ["id", "class", "size", "shingle", "w"])


def hidden_pairs(members: DataFrame, bags: DataFrame, threshold: float) -> DataFrame:
    """(a, b) with a < b, of different classes: all pairs of members (id, class) that can be similar enough, whatever buckets they share."""
    rows = members.join(bags, "id").select("id", "class", "bag").mapInArrow(_shingle_rows, "id bigint, class bigint, size bigint, shingle bigint, w bigint")
    rows = checkpointed(rows)
    often = rows.groupBy("shingle").agg(F.count("*").alias("often"), F.min("class").alias("low"), F.max("class").alias("high"))
    before = F.coalesce(F.sum("w").over(Window.partitionBy("id").orderBy("often", "shingle").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    first = rows.join(often, "shingle").withColumn("before", before).where(F.col("before") <= F.col("size") - F.ceil(threshold * F.col("size") - 1e-9)).where("low <> high")  # a shingle of one class gives no pair
    first = checkpointed(first.select("shingle", "id", "class", "size", "before"))
    main = first.groupBy("shingle", "class").agg(F.count("*").alias("n")).groupBy("shingle").agg(F.max_by("class", F.struct("n", "class")).alias("main"))
    # one end of each pair is not in the main class, so that a large class isn't joined with itself
    other = first.join(main, "shingle").where("class <> main").select("shingle", "main", F.col("id").alias("x"), F.col("class").alias("x_class"), F.col("size").alias("x_size"), F.col("before").alias("x_before"))
    once = (F.col("class") == F.col("main")) | (F.col("x") < F.col("id"))
    # from their first common shingle on, both must hold as much as the two have to share
    enough = F.least(F.col("x_size") - F.col("x_before"), F.col("size") - F.col("before")) >= threshold / (1 + threshold) * (F.col("x_size") + F.col("size")) - 1e-9
    pairs = other.join(first, "shingle").where((F.col("x_class") != F.col("class")) & once & enough)
    return pairs.groupBy(F.least("x", "id").alias("a"), F.greatest("x", "id").alias("b")).agg(F.lit(1).alias("one")).select("a", "b")


def _bags(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, size: int) -> DataFrame:
    """(id, bag) of the wanted texts (id, doc, h1, h2); a bag is sorted shingles, then their multiplicities.

    Only texts whose own id passes a filter of the wanted documents are cut into shingles.
    """
    bits = min(MOST_FILTER_BITS, max(20, (16 * max(1, wanted.count()) - 1).bit_length()))
    shared = docs.sparkSession.sparkContext.broadcast(id_filter(wanted, "doc", 1 << bits))

    def run(batches):
        for batch in batches:
            want = np.flatnonzero(maybe_in(shared.value, batch.column(0).to_numpy()))
            batch = batch.take(pa.array(want))
            for lo, hi, data, off in tk.chunks(batch.column(1)):
                text, hashes, weights, whole, _ = shingles(data, off, size)
                cut = np.searchsorted(text, np.arange(1, hi - lo))
                bags = [h.tobytes() + w.astype(np.uint32).tobytes() for h, w in zip(np.split(hashes, cut), np.split(weights, cut), strict=True)]
                yield pa.RecordBatch.from_arrays([*(pa.array(h.view(np.int64)) for h in whole), pa.array(bags, pa.binary())], ["h1", "h2", "bag"])

    made = docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col)).where("id is not null").mapInArrow(run, "h1 bigint, h2 bigint, bag binary")
    once = made.groupBy("h1", "h2").agg(F.first("bag").alias("bag"))  # copies have the same bag; dealt out as the join wants it
    return once.join(wanted.select("id", "h1", "h2"), ["h1", "h2"]).select("id", "bag")


def _unbag(bag: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(bag) // 12
    return np.frombuffer(bag, _U, n), np.frombuffer(bag, np.uint32, n, 8 * n).astype(np.int64)


def similarity(one: bytes, other: bytes) -> float:
    """Weighted Jaccard similarity of two bags."""
    (h, w), (g, v) = _unbag(one), _unbag(other)
    at, there = tk.find(g, h)
    both = int(np.minimum(w[there], v[at[there]]).sum())
    union = int(w.sum() + v.sum()) - both
    return both / union if union else 0.0


def _similarities(one: pa.Array, other: pa.Array) -> pa.Array:
    return pa.array([similarity(a, b) for a, b in zip(one.to_pylist(), other.to_pylist(), strict=True)], pa.float64())


def verified(pairs: DataFrame, bags: DataFrame, threshold: float) -> DataFrame:
    """The pairs whose bags are similar enough, with their similarity."""
    left, right = (bags.select(F.col("id").alias(c), F.col("bag").alias(f"bag_{c}")) for c in "ab")
    return pairs.join(left, "a").join(right, "b").select("a", "b", F.arrow_udf(_similarities, "double")("bag_a", "bag_b").alias("similarity")).where(F.col("similarity") >= threshold)


def _numbered(exact: DataFrame) -> DataFrame:
    """Texts with a number of their own as ``id``: that of their least document, in whose order leaders are picked, but new numbers where an id is the least of several texts."""
    several = checkpointed(exact.groupBy(F.col("best.id").alias("doc")).agg(F.count("*").alias("n")).where("n > 1"))
    if several.isEmpty():
        return exact.withColumn("id", F.col("best.id"))
    low = exact.agg(F.min("best.id")).first()[0]
    joined = exact.join(several, exact["best"]["id"] == several["doc"], "left")
    return checkpointed(joined.withColumn("id", F.when(F.col("n").isNull(), F.col("best.id")).otherwise(F.lit(low) - 1 - F.monotonically_increasing_id())).drop("doc", "n"))


def _classes(docs: DataFrame, threshold: float, size: int, bands: int, rows: int, id_col: str, text_col: str) -> DataFrame:
    """(id, t, best) for each document: the least (id, t) of its class, null for a null id."""
    made = checkpointed(sketches(docs, id_col, text_col, size, bands * rows))
    exact = made.where("h1 is not null and id is not null").groupBy("h1", "h2").agg(F.min(F.struct("id", "t")).alias("best"), F.first("signature").alias("signature"))
    exact = _numbered(checkpointed(exact))
    led = checkpointed(_led(exact.select("id", "signature"), bands, rows))
    pairs = checkpointed(_with_leaders(led))
    ends = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    wanted = checkpointed(exact.join(ends, "id").select("id", F.col("best.id").alias("doc"), "h1", "h2"))
    bags = checkpointed(_bags(docs, wanted, id_col, text_col, size))
    nearest = pairs.groupBy("b").agg(F.min("a").alias("a"))
    roots = checkpointed(components(verified(nearest, bags, threshold).select("a", "b")))
    for c in "ab":  # pairs within a class need no look
        pairs = pairs.join(roots.select(F.col("id").alias(c), F.col("root").alias(f"root_{c}")), c, "left")
    rest = pairs.where("coalesce(root_a, a) <> coalesce(root_b, b)").select("a", "b")
    more = checkpointed(verified(rest, bags, threshold).select("a", "b"))
    if not more.isEmpty():
        roots = more_components(roots, more)
    members = checkpointed(_open(led, roots))
    if not members.isEmpty():
        hidden = checkpointed(verified(checkpointed(hidden_pairs(members, bags, threshold)), bags, threshold).select("a", "b"))
        if not hidden.isEmpty():
            roots = more_components(roots, hidden)
    joined = checkpointed(exact.select("id", "best").join(roots, "id"))
    least = joined.groupBy("root").agg(F.min("best").alias("class"))
    named = exact.join(joined.select("id", "root").join(least, "root"), "id", "left").select("h1", "h2", F.coalesce("class", "best").alias("best"))
    own = F.when(F.col("id").isNotNull(), F.struct("id", "t"))
    return made.join(named, ["h1", "h2"], "left").select("id", "t", F.when(F.col("id").isNotNull(), F.coalesce("best", own)).alias("best"))


def classes(docs: DataFrame, threshold: float = THRESHOLD, size: int = SHINGLE, bands: int = BANDS, rows: int = ROWS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, class_id, kept) for each document: the least id of its class, and whether it is the one that stays."""
    kept = F.coalesce((F.col("id") == F.col("best.id")) & (F.col("t") == F.col("best.t")), F.lit(True))
    return _classes(docs, threshold, size, bands, rows, id_col, text_col).select(F.col("id").alias(id_col), F.col("best.id").alias("class_id"), kept.alias("kept"))


def keep_one(docs: DataFrame, threshold: float = THRESHOLD, size: int = SHINGLE, bands: int = BANDS, rows: int = ROWS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The document of each class that stays, with all its columns, and all documents without an id."""
    found = checkpointed(_classes(docs, threshold, size, bands, rows, id_col, text_col).where("id is not null"))
    gone = found.where("id <> best.id or t <> best.t").select("id", "t").distinct()
    again = checkpointed(found.where("id = best.id and t = best.t").groupBy("id", "t").agg(F.count("*").alias("n")).where("n > 1").select("id", "t"))
    name, text = fresh(docs, "near_id"), fresh(docs, "near_text")
    marked = docs.withColumn(name, F.col(id_col).cast("bigint")).withColumn(text, F.xxhash64(F.col(text_col)))
    keys = lambda rows: rows.select(F.col("id").alias(name), F.col("t").alias(text))
    if again.isEmpty():
        return marked.join(keys(gone), [name, text], "left_anti").select(*all_of(docs))
    rest = marked.join(keys(gone.unionByName(again)), [name, text], "left_anti")
    once = marked.join(keys(again), [name, text], "left_semi").dropDuplicates([name, text])
    return rest.unionByName(once).select(*all_of(docs))
