"""Entity-sets with duplicates, derived from the given tables, and small ones held in memory."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dirtyspj.functions.blocking import prefix_key
from dirtyspj.functions.resolve import edit_match, jaro_winkler_match, never, token_jaccard_match
from dirtyspj.model import AttrSpec, EntitySet
from dirtyspj.operators.joins import broadcast_join
from dirtyspj.sources.tables import load

_KEYS: dict[int, object] = {}
_PARTS: dict[str, int] = {}


def _prefix(n: int):
    """One function for each length, so that two aliases have the very same."""
    return _KEYS.setdefault(n, prefix_key(n))


def scale_prefix(n_parts: int) -> int:
    """Characters of the products' blocking key: one more for ten times the parts, so that blocks stay small at any scale."""
    return max(1, math.ceil(math.log10(max(1, n_parts))) - 2)


def _n_parts(spark: SparkSession, sf_dir: str) -> int:
    """Rows of part, read off the files' footers once for each folder."""
    if sf_dir not in _PARTS:
        _PARTS[sf_dir] = load(spark, sf_dir, "part").count()
    return _PARTS[sf_dir]


def _half(c, by: int):
    return F.floor(F.col(c) / by).cast("bigint")


def products(spark: SparkSession, sf_dir: str, maximum: str = "MAX") -> EntitySet:
    """Two listings of each product: even keys from BB, odd ones from WM under another name."""
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity")
    part = load(spark, sf_dir, "part")
    first = F.min(F.struct("l_orderkey", "l_linenumber", "l_suppkey"))["l_suppkey"]
    stats = line.groupBy("l_partkey").agg(
        F.count("*").alias("c_reviews"),
        (1 + (F.sum("l_linenumber") % 41).cast("double") / 10).alias("c_ratings"),
        F.sum(F.col("l_quantity").cast("bigint")).alias("c_qty"),
        first.alias("m_id"),
    )
    group = part.select(F.col("p_partkey").alias("g_key"), F.col("p_name").alias("g_name"))
    odd = F.col("p_partkey") % 2 == 1
    name = F.concat(F.substring(F.md5(_half("p_partkey", 2).cast("string").cast("binary")), 1, 8), F.lit(" "), "g_name", F.when(odd, " v").otherwise(""))
    df = (
        part.join(group, F.col("g_key") == 2 * _half("p_partkey", 2))
        .join(stats, F.col("p_partkey") == F.col("l_partkey"))
        .select(F.col("p_partkey").alias("c_id"), F.when(odd, "WM").otherwise("BB").alias("source"), name.alias("c_name"), "m_id", "c_reviews", "c_ratings", "c_qty", F.col("p_type").alias("c_type"))
    )
    attrs = {
        "c_id": AttrSpec("identifier", "UNION"), "source": AttrSpec("categorical", "UNION"), "c_name": AttrSpec("categorical", "UNION"), "m_id": AttrSpec("reference", "UNION"),
        "c_reviews": AttrSpec("numeric", maximum), "c_ratings": AttrSpec("numeric", maximum), "c_qty": AttrSpec("numeric", "ADD"), "c_type": AttrSpec("categorical", "EXEMPLAR"),
    }
    return EntitySet("C", df, "c_id", attrs, edit_match("c_name", 12), _prefix(scale_prefix(_n_parts(spark, sf_dir))), "c_name", keep=True)


def makers(spark: SparkSession, sf_dir: str) -> EntitySet:
    """Three spellings of each maker."""
    supplier, nation, region = (load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    ending = F.element_at(F.array(F.lit(""), F.lit(" Inc"), F.lit(" Inc.")), (F.col("s_suppkey") % 3 + 1).cast("int"))
    name = F.concat(F.substring(F.md5(F.concat(F.lit("m"), _half("s_suppkey", 3).cast("string")).cast("binary")), 1, 8), ending)
    places = broadcast_join(nation, region, F.col("n_regionkey") == F.col("r_regionkey"))
    df = broadcast_join(supplier, places, F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("m_id"), name.alias("m_name"), F.col("n_name").alias("m_country"), F.col("r_name").alias("m_region"), F.col("s_acctbal").cast("decimal(15,2)").alias("m_bal"))
    attrs = {"m_id": AttrSpec("identifier", "UNION"), "m_name": AttrSpec("categorical", "UNION"), "m_country": AttrSpec("categorical", "UNION"), "m_region": AttrSpec("categorical", "UNION"), "m_bal": AttrSpec("numeric", "ADD")}
    return EntitySet("M", df, "m_id", attrs, jaro_winkler_match("m_name", 0.92), _prefix(2), "m_name")


def listings(spark: SparkSession, sf_dir: str) -> EntitySet:
    """All documents under their whole text, alike if their words are: natural duplicates, and one large block."""
    df = load(spark, sf_dir, "documents").select("doc_id", F.col("text").alias("d_name"), "source", "lang", "n_chars")
    attrs = {"doc_id": AttrSpec("identifier", "UNION"), "d_name": AttrSpec("categorical", "UNION"), "source": AttrSpec("categorical", "UNION"), "lang": AttrSpec("categorical", "UNION"), "n_chars": AttrSpec("numeric", "MAX")}
    return EntitySet("DOC", df, "doc_id", attrs, token_jaccard_match("d_name", 0.8, fold=False), _prefix(12), "d_name", grid_cap=256)


def labels(spark: SparkSession, sf_dir: str) -> EntitySet:
    """A clean operand."""
    df = load(spark, sf_dir, "labels").select(F.col("doc_id"), "quality", "toxic")
    return EntitySet("LABELS", df, "doc_id", {"doc_id": AttrSpec("identifier", "UNION"), "quality": AttrSpec("numeric", "MAX"), "toxic": AttrSpec("numeric", "MAX")}, never(), key=F.col("doc_id").cast("string"))


def synthetic(spark: SparkSession, sf_dir: str, name: str, r: int | None, level: int = 0, size: int | None = None, sb: float = 1.0, so: float = 1.0, unit_cost: float = 0.0, passes: str = "aj") -> EntitySet:
    """r ids of orders (None: all) in blocks of ``size`` (r / 10**level), none of which co-refer; each joins the same id of the other set.

    ``passes`` is 1 where the block is among the first 10 sb of every ten and the id among the first 10 so.
    """
    size = size or r // 10**level
    block = F.floor(F.col("o_orderkey") / size).cast("bigint")
    ok = (block % 10 < 10 * sb) & (F.col("o_orderkey") % 10 < 10 * so)
    orders = load(spark, sf_dir, "orders")
    df = (orders if r is None else orders.where(F.col("o_orderkey") < r)).select(F.col("o_orderkey").alias("id"), block.alias("blk"), F.col("o_orderkey").alias("ai"), ok.cast("int").alias(passes))
    attrs = {"id": AttrSpec("identifier", "UNION"), "ai": AttrSpec("reference", "UNION"), passes: AttrSpec("numeric", "MAX")}
    return EntitySet(name, df, "id", attrs, never(unit_cost), key=F.col("blk").cast("string"))


# -- in memory --

#: The running example's rows (block, source, id, name, maker, reviews, ratings).
PHONES = (
    ("C1", "BB", "c1", "iPhone 6", "m1", 415, 4.6),
    ("C1", "BB", "c2", "iPhone 5", "m2", 220, 3.9),
    ("C1", "WM", "c4", "iPhone-VI", "m4", 550, 4.8),
    ("C2", "BB", "c3", "Galaxy S5", "m3", 275, 4.3),
    ("C2", "WM", "c5", "Galaxy S-V", "m5", 180, 4.5),
    ("C2", "WM", "c6", "Galaxy S-III", "m6", 95, 3.7),
)
#: Its makers (block, source, id, name, url, country).
PHONE_MAKERS = (
    ("M1", "BB", "m1", "Apple", "apple.com", "USA"),
    ("M1", "BB", "m2", "Apple", "apple.com", "US"),
    ("M1", "WM", "m4", "Apple Inc.", None, "USA"),
    ("M2", "BB", "m3", "Samsung", "samsung.com", "S. Korea"),
    ("M2", "WM", "m5", "Samsung", None, "South Korea"),
    ("M2", "WM", "m6", "Samsung", None, "S. Korea"),
)
#: Which of these rows are the same thing.
SAME_PHONES = (("c1", "c4"), ("c3", "c5"))
SAME_MAKERS = (("m1", "m2", "m4"), ("m3", "m5", "m6"))


def _known(groups):
    """A resolve function that knows the truth: group numbers are looked up by literal."""
    from dirtyspj.model import ResolveFn

    number = F.create_map(*(F.lit(x) for k, g in enumerate(groups) for m in g for x in (m, k)))

    def make(column):
        return ResolveFn(lambda a, b: F.coalesce(F.try_element_at(number, a(column)) == F.try_element_at(number, b(column)), F.lit(False)), (column,))

    return make


def phones(spark: SparkSession) -> EntitySet:
    df = spark.createDataFrame(list(PHONES), "block string, source string, c_id string, c_name string, m_id string, c_reviews int, c_ratings double")
    attrs = {"source": AttrSpec("categorical", "UNION"), "c_id": AttrSpec("identifier", "UNION"), "c_name": AttrSpec("categorical", "UNION"), "m_id": AttrSpec("reference", "UNION"), "c_reviews": AttrSpec("numeric", "MIN"), "c_ratings": AttrSpec("numeric", "MAX")}
    return EntitySet("C", df, "c_id", attrs, _known(SAME_PHONES)("c_id"), key=F.when(F.substring("c_name", 1, 1) == "i", "C1").otherwise("C2"))


def phone_makers(spark: SparkSession) -> EntitySet:
    df = spark.createDataFrame(list(PHONE_MAKERS), "block string, source string, m_id string, m_name string, m_url string, m_country string")
    attrs = {"source": AttrSpec("categorical", "UNION"), "m_id": AttrSpec("identifier", "UNION"), "m_name": AttrSpec("categorical", "EXEMPLAR"), "m_url": AttrSpec("categorical", "EXEMPLAR"), "m_country": AttrSpec("categorical", "EXEMPLAR")}
    return EntitySet("M", df, "m_id", attrs, _known(SAME_MAKERS)("m_id"), key=F.when(F.substring("m_name", 1, 1) == "A", "M1").otherwise("M2"))


def small_set(spark: SparkSession, rows: list[tuple], schema: str, id_col: str, attrs: dict[str, AttrSpec], resolve=None, key="block", **options) -> EntitySet:
    """Any in-memory entity-set whose block is a column."""
    df = spark.createDataFrame(rows, T._parse_datatype_string(schema))
    return EntitySet(options.pop("name", "S"), df, id_col, attrs, resolve or never(), key=F.col(key), **options)
