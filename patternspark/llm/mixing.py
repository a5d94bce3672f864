"""Mixing sources to target weights by iterative proportional fitting, in DataFrame operations only.

Token weights are summed into cells of source x language x topic (one shuffle of
cell sums). The cell table is raked to the three target marginals: each round
scales all cells of one source, language, then topic to its target. A document is
then sampled with the probability its cell was given: the cell's raked weight over
its own tokens, times one factor set so that ``keep`` of the raked cells' tokens
stay, whatever their number. Cells that would need more than all they have are
drawn whole, and the factor makes up for what they lack. The draw is a hash of the
document id, so it repeats and needs no state.

Rounds go on until every marginal is within ``TOLERANCE`` of its target, for ``ROUNDS``
rounds at most; where targets contradict the empty cells, the largest gap left is logged.

A document's topic is its column ``topic``, where the table has one, else its surface form
(``topic_of``). Totals over all cells are single numbers on the driver; no window covers all cells.

The cell table has at most (values of source) x (values of language) x (topics)
rows, whatever the number of documents; it is joined back through a plain join.

Targets default to tempered shares: marginal share ** ``temper``, normalised, so
a hot source is cut back and the rest is raised. Targets of values with no tokens
are ignored and the others normalised.

Defined results: nulls of source, language are a value of their own; null and
blank texts weigh 0 tokens and have the rate 0 (their surface form is "empty"), so they are never
drawn and the sample holds none; repeated rows are drawn alike; a null id is drawn as one document; an empty table gives an empty result.
"""

from __future__ import annotations

import logging

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, shielded, written

ROUNDS = 60
TOLERANCE = 1e-4
TEMPER = 0.7
KEEP = 0.3
SEED = 17
DIMENSIONS = ("_source", "_lang", "_topic")


def token_weight(text: Column) -> Column:
    """Blank-separated words of the whole text: the places where a word starts."""
    return F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0)).cast("double")


def topic_of(text: Column) -> Column:
    """A coarse topic by surface form: the first rule that holds."""
    return (
        F.when(text.isNull() | (F.trim(text) == ""), "empty")
        .when(F.contains(text, F.lit(" | ")), "table")
        .when(F.contains(F.lower(text), F.lit("license")), "licensed")
        .when(text.rlike(r"[\w.]+@[\w.]+|\d{3}[- )]\d{3}|\d+\.\d+\.\d+\.\d+"), "contact")
        .when(F.length(text) >= 4000, "long")
        .otherwise("prose")
    )


def cells_of(docs: DataFrame) -> DataFrame:
    """Token sums of the cells; Spark adds up within each task before it shuffles."""
    return docs.groupBy(*DIMENSIONS).agg(F.sum("_tokens").alias("tokens"))


def _total(df: DataFrame, column: str) -> float:
    return float(df.agg(F.sum(column)).first()[0] or 0.0)


def default_targets(cells: DataFrame, dimension: str, temper: float = TEMPER) -> DataFrame:
    """(value, target share) of one dimension."""
    sums = cells.groupBy(dimension).agg(F.sum("tokens").alias("t")).where("t > 0").withColumn("p", F.pow("t", F.lit(temper)))
    return sums.select(dimension, (F.col("p") / F.lit(_total(sums, "p") or 1.0)).alias("share"))


def largest_gap(cells: DataFrame) -> float:
    """The largest difference of a marginal share of ``weight`` from its target (columns ``<dimension>_t``)."""
    out = 0.0
    for d in DIMENSIONS:
        sums = cells.groupBy(d).agg(F.sum("weight").alias("w"), F.first(f"{d}_t").alias("t"))
        weight, target = sums.agg(F.sum("w"), F.sum("t")).first()
        if weight and target:
            out = max(out, sums.agg(F.max(F.abs(F.col("w") / weight - F.col("t") / target))).first()[0])
    return out


def rake(cells: DataFrame, targets: dict[str, DataFrame] | None = None, rounds: int = ROUNDS, temper: float = TEMPER, per_write: int = 4, tolerance: float = TOLERANCE) -> DataFrame:
    """Cells with ``tokens`` and raked ``weight`` (weights sum to 1); the small table is written, and its gap measured, every few rounds."""
    now = cells.where("tokens > 0")
    for d in DIMENSIONS:
        own = (targets or {}).get(d)
        share = own.select(F.col(d).alias("_value"), F.col("share").alias(f"{d}_t")) if own is not None else default_targets(cells, d, temper).select(F.col(d).alias("_value"), F.col("share").alias(f"{d}_t"))
        now = now.join(share, now[d].eqNullSafe(share["_value"]), "inner").drop("_value")
    now = written(now, "cells")
    now = now.withColumn("weight", F.col("tokens") / F.lit(_total(now, "tokens") or 1.0))
    gap = 0.0
    for k in range(rounds):
        for d in DIMENSIONS:
            now = now.withColumn("weight", F.col("weight") * F.col(f"{d}_t") / F.sum("weight").over(Window.partitionBy(d)))
        if (k + 1) % per_write == 0 or k + 1 == rounds:
            now, old = written(now, "cells"), now
            drop_written(old)
            gap = largest_gap(now)
            if gap <= tolerance:
                break
    if gap > tolerance:
        logging.getLogger(__name__).warning("mixing: after %d rounds a marginal share is still %.6f off its target", rounds, gap)
    return now.select(*DIMENSIONS, "tokens", (F.col("weight") / F.lit(_total(now, "weight") or 1.0)).alias("weight"))


def rates(raked: DataFrame, keep: float = KEEP) -> DataFrame:
    """The sampling probability of each cell: weight over tokens times one factor, at most 1, so that ``keep`` of the tokens is expected.

    Cells whose product would pass 1 are drawn whole, the others share the rest of the volume by weight. The kept tokens rise
    with the factor along a concave line of pieces, so Newton steps from below meet it after finitely many.
    """
    if not 0 <= keep <= 1:
        raise ValueError("keep is a share of the tokens, from 0 to 1")
    volume, factor, before = keep * _total(raked, "tokens"), 0.0, -1
    while True:
        full = F.col("tokens") <= F.col("weight") * factor
        whole, tokens, weight = raked.agg(F.count_if(full), F.sum(F.when(full, F.col("tokens"))), F.sum(F.when(~full, F.col("weight")))).first()
        if whole == before or not weight:
            break
        before, factor = whole, (volume - (tokens or 0.0)) / weight
    return raked.select(*DIMENSIONS, F.least(F.lit(1.0), F.col("weight") / F.col("tokens") * factor).alias("rate"))


def described(docs: DataFrame) -> DataFrame:
    topic = F.col("topic").cast("string") if "topic" in docs.columns else topic_of(F.col("text"))
    return docs.withColumns({"_source": F.col("source"), "_lang": F.col("lang"), "_topic": topic, "_tokens": token_weight(F.col("text"))})


def draw(doc_id: Column) -> Column:
    """A uniform number in (0, 1) from the id."""
    return (F.shiftrightunsigned(F.xxhash64(F.lit(SEED), F.coalesce(doc_id.cast("long"), F.lit(-1))), 11).cast("double") + 0.5) / float(1 << 53)


def plan(described_docs: DataFrame, targets: dict[str, DataFrame] | None = None, keep: float = KEEP, rounds: int = ROUNDS) -> tuple[DataFrame, DataFrame]:
    """The raked cells and their rates, both written, of documents with ``DIMENSIONS`` and ``_tokens``."""
    cells = written(cells_of(described_docs.select(*DIMENSIONS, "_tokens")), "cells")
    raked = written(rake(cells, targets, rounds), "raked")
    return raked, written(rates(raked, keep), "rates")


def _with_rate(described_docs: DataFrame, found: DataFrame) -> DataFrame:
    # The table of rates is bounded by the products of the dimensions' values; Spark broadcasts it only below its own threshold.
    r = found.select(*(F.col(d).alias(f"r{d}") for d in DIMENSIONS), "rate")
    same = [described_docs[d].eqNullSafe(r[f"r{d}"]) for d in DIMENSIONS]
    return described_docs.join(r, same[0] & same[1] & same[2], "left").drop(*(f"r{d}" for d in DIMENSIONS)).withColumn("_rate", F.coalesce("rate", F.lit(0.0))).drop("rate")


def sampled(docs: DataFrame, targets: dict[str, DataFrame] | None = None, keep: float = KEEP) -> DataFrame:
    """The documents drawn, with all their columns."""

    def drawn(d: DataFrame) -> DataFrame:
        own = described(d)
        _, found = plan(own, targets, keep)
        return _with_rate(own, found).where(draw(F.col("doc_id")) < F.col("_rate")).drop(*DIMENSIONS, "_tokens", "_rate")

    return shielded(docs, drawn, ("doc_id", "text", "lang", "source", "topic"))


def report(docs: DataFrame) -> DataFrame:
    """doc_id, tokens, topic, rate, kept for every row; the texts are read once."""
    wanted = [c for c in ("doc_id", "source", "lang", "text", "topic") if c in docs.columns]
    own = written(described(docs.select(*wanted)).select("doc_id", *DIMENSIONS, "_tokens"), "described")
    _, found = plan(own)
    return _with_rate(own, found).select("doc_id", F.col("_tokens").cast("long").alias("tokens"), F.col("_topic").alias("topic"), F.round("_rate", 6).alias("rate"), (draw(F.col("doc_id")) < F.col("_rate")).alias("kept"))
