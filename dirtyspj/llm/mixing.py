"""Mixing by iterative proportional fitting: token weights raked to source, language and topic shares.

All of it is DataFrame expressions. Documents are counted into cells (source, language, topic) with
map-side sums; rounds scale the cells' weights to one marginal after the other, ``ROUNDS`` at a time until
no marginal is further than ``TOLERANCE`` from its target or a lot of rounds brings it no closer (targets
that no weights can meet together leave a gap, which ``gap`` tells); then the fitted shares become keep-probabilities whose expected tokens meet a budget, where a
cell that would need more than all of its tokens keeps all and the others share the rest. A document
stays if a hash of its id is below its cell's probability, so the choice doesn't depend on how
rows are laid out, and copies of a row are treated alike.

Targets are shares by value, or an exponent: observed shares raised to it and scaled to 1 (below 1,
small groups gain). Null values are a group of their own, as a null. A target value that no document
has is left out and values without a target keep their observed share. Null and empty texts have no
tokens; they are kept with their cell's probability. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dirtyspj.llm.shared import all_of, checkpointed, fresh

ROUNDS, KEEP_SHARE, SEED, EXPONENT = 12, 0.5, 17, 0.5
TOLERANCE, MOST_LOTS = 1e-5, 20
MARGINS = ("source", "lang", "topic")
#: Cells which one task fits; beyond these they are dealt out by each marginal in turn.
ONE_TASK_CELLS = 200_000


def n_tokens(text: Column) -> Column:
    """Words between white space."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("bigint")


def topic(text: Column) -> Column:
    """A coarse kind of text from its whole length: figures, lists, speech or prose."""
    whole = F.coalesce(text, F.lit(""))
    chars = F.length(whole)
    share = lambda drop: chars - F.length(F.translate(whole, drop, ""))
    return F.when(share("0123456789") * 50 >= F.greatest(chars, F.lit(1)), "figures").when(share("\n") * 250 >= F.greatest(chars, F.lit(1)), "lists").when(share("!?") * 500 >= F.greatest(chars, F.lit(1)), "speech").otherwise("prose")


def uniform(id_col: Column, seed: int = SEED) -> Column:
    """In [0, 1), from the md5 of seed and id."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), id_col.cast("string"))), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def _ratio(x: Column, y: Column) -> Column:
    """x / y, 0 where there is nothing to divide by, as in groups without a token."""
    return F.when(y > 0, x / y).otherwise(F.lit(0.0))


def _aimed(cells: DataFrame, margin: str, target) -> DataFrame:
    """cells with the share that each value of a marginal shall have."""
    over = Window.partitionBy(margin)
    cells = cells.withColumn("have", F.sum("w").over(over) / F.lit(1.0))
    if isinstance(target, dict):
        pairs = [x for k, v in target.items() for x in (F.lit(k), F.lit(float(v)))]
        aim = F.coalesce(F.try_element_at(F.create_map(*pairs), F.col(margin)), F.col("have")) if pairs else F.col("have")
    else:
        aim = F.pow("have", F.lit(float(target)))
    cells = cells.withColumn("aim", aim).withColumn("first", F.row_number().over(over.orderBy(*(F.col(m) for m in MARGINS))) == 1)
    total = F.sum(F.when(F.col("first"), F.col("aim"))).over(Window.partitionBy())
    return cells.withColumn(f"to_{margin}", _ratio(F.col("aim"), total)).drop("have", "aim", "first")


def aimed(cells: DataFrame, targets: dict) -> DataFrame:
    """cells (source, lang, topic, tokens) with ``w``, their shares of all tokens, and the share that each value shall have."""
    fitted = cells.withColumn("w", _ratio(F.col("tokens"), F.sum("tokens").over(Window.partitionBy())))
    for margin in MARGINS:
        fitted = _aimed(fitted, margin, targets.get(margin, EXPONENT))
    return fitted


def gap(fitted: DataFrame) -> float:
    """How far the shares of any value of a marginal are from what they shall be."""
    over = [F.max(f"gap_{m}") for m in MARGINS]
    apart = fitted.select(*(F.abs(F.sum("w").over(Window.partitionBy(m)) - F.col(f"to_{m}")).alias(f"gap_{m}") for m in MARGINS))
    return max((x for x in apart.agg(*over).first() if x is not None), default=0.0)


def rake(fitted: DataFrame, rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> DataFrame:
    """``aimed`` cells whose ``w`` meet the marginals."""
    before = float("inf")
    for _ in range(MOST_LOTS):
        for _ in range(rounds):
            for margin in MARGINS:
                fitted = fitted.withColumn("w", _ratio(F.col("w") * F.col(f"to_{margin}"), F.sum("w").over(Window.partitionBy(margin))))
        fitted = checkpointed(fitted)
        now = gap(fitted)
        if now <= tolerance or now > 0.9 * before:
            break
        before = now
    return fitted


def calibrate(fitted: DataFrame, keep_share: float = KEEP_SHARE) -> DataFrame:
    """fitted cells with ``p``: the probabilities whose expected tokens are this part of all tokens."""
    everything = Window.partitionBy()
    by_need = everything.orderBy(F.desc("need"), *(F.col(m) for m in MARGINS))
    budget = keep_share * F.sum("tokens").over(everything)
    before = by_need.rowsBetween(Window.unboundedPreceding, -1)
    ranked = (
        fitted.withColumn("need", F.when(F.col("tokens") > 0, F.col("share") / F.col("tokens")).otherwise(0.0))
        .withColumn("budget", budget)
        .withColumn("left", F.col("budget") - F.coalesce(F.sum("tokens").over(before), F.lit(0)))
        .withColumn("open", F.sum("share").over(by_need.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        # with all cells of greater need kept whole, the scale that spends what is left
        .withColumn("scale", F.when(F.col("open") > 0, F.col("left") / F.col("open")).otherwise(0.0))
        .withColumn("whole", F.col("scale") * F.col("need") >= 1.0)
    )
    scale = F.max(F.when(~F.col("whole"), F.struct(F.col("need"), F.col("scale")))).over(everything)["scale"]
    return ranked.select(*MARGINS, "docs", "tokens", "share", F.when(F.col("tokens") == 0, F.lit(keep_share)).when(F.col("whole"), 1.0).otherwise(F.least(F.lit(1.0), F.col("need") * F.coalesce(scale, F.lit(0.0)))).alias("p"))


def cells_of(marked: DataFrame) -> DataFrame:
    return marked.groupBy(*MARGINS).agg(F.count("*").alias("docs"), F.sum("n_tokens").alias("tokens"))


def fit(marked: DataFrame, targets: dict | None = None, keep_share: float = KEEP_SHARE, rounds: int = ROUNDS) -> DataFrame:
    """Cells with shares and probabilities, from documents with source, lang, topic and n_tokens.

    Up to ``ONE_TASK_CELLS`` cells are fitted in one task, where every window finds its rows in place,
    and marked as small enough to broadcast; more are dealt out by each marginal in turn.
    """
    cells = checkpointed(cells_of(marked))
    few = cells.count() <= ONE_TASK_CELLS
    shares = rake(aimed(cells.coalesce(1) if few else cells, targets or {}), rounds).select(*MARGINS, "docs", "tokens", F.col("w").alias("share"))
    fitted = checkpointed(calibrate(shares.coalesce(1) if few else shares, keep_share).select(*(F.col(m).alias(f"__{m}") for m in MARGINS), F.col("share").alias("__share"), F.col("p").alias("__p")))
    return F.broadcast(fitted) if few else fitted


def mark(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, source, lang, topic, n_tokens)."""
    return docs.select(F.col(id_col), F.col("source"), F.col("lang"), topic(F.col(text_col)).alias("topic"), n_tokens(F.col(text_col)).alias("n_tokens"))


def mix(docs: DataFrame, targets: dict | None = None, keep_share: float = KEEP_SHARE, rounds: int = ROUNDS, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, source, lang, topic, n_tokens, share, p, kept) for each document."""
    marked = checkpointed(mark(docs, id_col, text_col))
    chosen = F.coalesce(uniform(F.col(id_col), seed) < F.col("__p"), F.lit(False))
    joined = marked.join(fit(marked, targets, keep_share, rounds), _same_cell("source", "lang", "topic"))
    return joined.select(id_col, *MARGINS, "n_tokens", F.col("__share").alias("share"), F.col("__p").alias("p"), chosen.alias("kept"))


def _same_cell(source: str, lang: str, kind: str) -> Column:
    return F.col(source).eqNullSafe(F.col("__source")) & F.col(lang).eqNullSafe(F.col("__lang")) & F.col(kind).eqNullSafe(F.col("__topic"))


def sample(docs: DataFrame, targets: dict | None = None, keep_share: float = KEEP_SHARE, rounds: int = ROUNDS, seed: int = SEED) -> DataFrame:
    """The documents that the mix keeps, with all their columns."""
    kind, cell = fresh(docs, "kind"), fresh(docs, "cell")
    fitted = fit(mark(docs), targets, keep_share, rounds)
    few = fitted.select(F.struct(*fitted.columns).alias(cell))
    same = [F.col(c).eqNullSafe(F.col(f"{cell}.__{m}")) for c, m in (("source", "source"), ("lang", "lang"), (kind, "topic"))]
    joined = docs.withColumn(kind, topic(F.col("text"))).join(few, same[0] & same[1] & same[2])
    return joined.where(uniform(F.col("doc_id"), seed) < F.col(f"{cell}.__p")).select(*all_of(docs))
