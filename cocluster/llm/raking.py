"""Mixing sources to target weights by iterative proportional fitting; DataFrame functions only.

Documents are summed to cells (source, language, topic). The cells' token
weights are scaled to each target marginal in turn until all agree, and each
document is kept with a probability proportional to its cell's factor, such that
a given share of the tokens is expected to stay. A cell can't give more tokens
than it has: that bound is part of the fit, not a cut after it, so what a full
cell lacks is made up by others of the same marginals and what is kept has the
target marginals in expectation. A value that has too few tokens for its target
keeps all of them, and the rest of its marginal keeps its proportions.

The fit is window sums over the cells, one plan without joins for several
rounds. Cells lie in as few partitions as their number asks for: up to
``CELLS_PER_TASK`` of them in one, where window sums need no exchange.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written

DIMS = ("source", "lang", "topic")
CELLS_PER_TASK = 100_000
ROUNDS_PER_JOB = 8


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def uniform(doc_id: Column) -> Column:
    """A number in [0, 1) that depends on the id alone; a null id has that of the empty text."""
    digits = F.substring(F.md5(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), 1, 13)
    return F.conv(digits, 16, 10).cast("double") / F.lit(float(1 << 52))


def text_form(text: Column) -> Column:
    """A topic for corpora that bring none: the form that the text has."""
    t = F.coalesce(text, F.lit(""))
    return F.when(F.contains(t, F.lit(" | ")), "table").when(F.contains(t, F.lit("!!")), "shout").when(t.rlike("[0-9]{4}"), "figures").when(F.length(t) >= 6000, "long").otherwise("prose")


def tempered(cells: DataFrame, dim: str, power: float) -> DataFrame:
    """Target shares of one marginal: the observed token shares to a power, normalised. Power 1 keeps them, 0 makes them equal."""
    share = cells.groupBy(dim).agg(F.pow(F.sum("tokens"), F.lit(power)).alias("_p"))
    return share.crossJoin(F.broadcast(share.agg(F.sum("_p").alias("_all")))).select(dim, (F.col("_p") / F.col("_all")).alias("target"))


def _gathered(cells: DataFrame) -> DataFrame:
    """The cells, written, in partitions of ``CELLS_PER_TASK`` or so."""
    kept = written(cells, "cells")
    return kept.coalesce(max(1, -(-kept.count() // CELLS_PER_TASK)))


def reachable(values: DataFrame, share: float | None) -> DataFrame:
    """``values`` (tokens, target) with ``aim``: the targets scaled to one, or where ``share`` of all tokens asks for more of a value than there is, all of it, the others in proportion."""
    rows = written(values.where("tokens > 0"), "targets")
    total = rows.agg(F.sum("tokens")).head()[0] or 1
    most = F.lit(float("inf")) if share is None else F.col("tokens") / F.lit(share * total)
    scale = None
    while True:
        full = F.lit(False) if scale is None else F.lit(scale) * F.col("target") >= most
        taken, open_ = rows.agg(F.sum(F.when(full, most).otherwise(0.0)), F.sum(F.when(full, 0.0).otherwise(F.col("target")))).head()
        if not open_:
            return rows.withColumn("aim", F.coalesce(F.least(most, F.lit(scale or 0.0) * F.col("target")), F.lit(0.0)))
        now = max(0.0, 1.0 - taken) / open_
        if scale is not None and now <= scale * (1 + 1e-12):
            return rows.withColumn("aim", F.least(most, F.lit(now) * F.col("target")))
        scale = now


def _scaled(weight: Column, aim: Column, same, most: Column | None) -> Column:
    """The weight with its group scaled to the aim. What is to be added goes to cells that are not full."""
    factor = F.coalesce(F.try_divide(aim, F.sum(weight).over(same)), F.lit(0.0))
    if most is None:
        return weight * factor
    open_ = F.when(weight < most, weight).otherwise(0.0)
    more = F.try_divide(aim - F.sum(weight - open_).over(same), F.sum(open_).over(same))
    return F.when((factor < 1) | more.isNull(), F.least(weight * factor, most)).otherwise(F.least(F.when(weight < most, weight * more).otherwise(weight), most))


def rake(cells: DataFrame, targets: dict[str, DataFrame], share: float | None = None, tolerance: float = 1e-4) -> DataFrame:
    """``cells`` with ``weight``: shares whose marginals are the targets, and ``gap``: by how much the worst marginal share misses its target.

    With ``share``, no cell's weight is more than its tokens in that share of
    all tokens. Rounds go on until every marginal is within ``tolerance`` of what
    can be reached or until eight more rounds bring them less than a hundredth
    nearer, which is so when empty or full cells make the targets impossible
    together; ``gap`` says how far the worst one is from the target as given.
    A target that names no value of some cell gives that cell no weight; a
    value without tokens takes no part, and the rest of its marginal is scaled
    to one. No cells, or cells without tokens, have no weights.
    """
    dims, fitted = list(targets), cells
    total = cells.agg(F.sum("tokens")).head()[0] or 0
    for dim, target in targets.items():
        sums = cells.groupBy(dim).agg(F.sum("tokens").alias("tokens"))
        aims = reachable(sums.join(target.select(dim, F.col("target").cast("double")), dim), share)
        asked = aims.agg(F.sum("target")).head()[0] or 1.0
        aims = aims.select(dim, F.col("aim").alias(f"_t_{dim}"), (F.col("target") / F.lit(asked)).alias(f"_g_{dim}"))
        fitted = fitted.join(aims, dim, "left").fillna(0.0, [f"_t_{dim}", f"_g_{dim}"])
    part = F.coalesce(F.col("tokens") / F.lit(float(total or 1)), F.lit(0.0))
    fitted = _gathered(fitted.withColumn("weight", part))
    before = None
    while True:
        for _ in range(ROUNDS_PER_JOB):
            for dim in dims:
                fitted = fitted.withColumn("weight", _scaled(F.col("weight"), F.col(f"_t_{dim}"), Window.partitionBy(dim), None if share is None else part / F.lit(share)))
        got = {d: F.sum("weight").over(Window.partitionBy(d)) for d in dims}
        off, gap = ([F.when(F.col("tokens") > 0, F.abs(got[d] - F.col(f"_{x}_{d}"))).otherwise(0.0) for d in dims] for x in "tg")
        fitted = _gathered(fitted.withColumns({"_off": F.array_max(F.array(*off)), "gap": F.array_max(F.array(*gap))}))
        worst, missed = fitted.agg(F.max("_off"), F.max("gap")).head()
        if worst is None or worst <= tolerance or (before is not None and worst > 0.99 * before):
            return fitted.select(*cells.columns, "weight", F.lit(missed).cast("double").alias("gap"))
        before, fitted = worst, fitted.drop("_off", "gap")


def sampling_rates(fitted: DataFrame, share: float) -> DataFrame:
    """``fitted`` with ``rate``, the cell's keeping probability: share of all tokens * weight / tokens.

    Weights that were fitted for this share give no rate above one. Cells
    without tokens are kept.
    """
    total = fitted.agg(F.sum("tokens")).head()[0] or 0
    rate = F.coalesce(F.try_divide(F.lit(float(share * total)) * F.col("weight"), F.col("tokens")), F.lit(0.0))
    return fitted.withColumn("rate", F.when(F.col("tokens") > 0, F.least(F.lit(1.0), rate)).otherwise(1.0))


def mix(docs: DataFrame, powers: dict[str, float] | None = None, share: float = 0.5, targets: dict[str, DataFrame] | None = None, topic: Column | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, source, lang, topic, n_tokens, weight (of a token of its cell), probability, kept.

    ``targets`` gives shares for marginals (value, target); without them the
    observed shares are tempered by ``powers``. The topic is ``topic``, or the
    column ``topic`` of ``docs`` if there is one, or else the form of the text.
    Null source, language or topic is the value ``unknown``, as is the column
    if ``docs`` lacks it. ``share`` of the tokens is expected to stay, and these
    have the targets as marginals as far as there are tokens. Texts without words weigh nothing and are kept; an
    empty table gives no rows. Whether a row is kept depends on its id and its
    cell's rate alone, so repeated rows stay or go together, as do null ids of
    one cell. Other columns of ``docs`` are not read.
    """
    powers = powers or {"source": 0.5, "lang": 0.7, "topic": 0.7}
    if topic is None:
        topic = F.col("topic") if "topic" in docs.columns else text_form(F.col(text))

    def value(column: Column | None) -> Column:
        return F.lit("unknown") if column is None else F.coalesce(column.cast("string"), F.lit("unknown"))

    of = {d: F.col(d) if d in docs.columns else None for d in ("source", "lang")}
    named = docs.select(
        F.col(doc_id).alias("doc_id"),
        value(of["source"]).alias("source"),
        value(of["lang"]).alias("lang"),
        value(topic).alias("topic"),
        word_count(F.col(text)).alias("n_tokens"),
    )
    named = written(named, "documents-in-cells")
    cells = written(named.groupBy(*DIMS).agg(F.sum("n_tokens").alias("tokens"), F.count(F.lit(1)).alias("n_docs")), "cells")
    wanted = targets or {d: tempered(cells, d, p) for d, p in powers.items()}
    rates = written(sampling_rates(rake(cells, wanted, share), share), "rates").withColumn("weight", F.coalesce(F.try_divide(F.col("weight"), F.col("tokens")), F.lit(0.0)))
    drawn = named.join(rates.select(*DIMS, "weight", F.col("rate").alias("probability")), list(DIMS))
    return drawn.select("doc_id", *DIMS, "n_tokens", "weight", "probability", (uniform(F.col("doc_id")) < F.col("probability")).alias("kept"))
