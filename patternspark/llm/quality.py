"""Quality by importance resampling over hashed n-gram models.

Two generative models share one hashed feature space: a *raw* one counted over
all documents and a *target* one counted over labelled good rows. Features are
hashed word unigrams and bigrams, and 1- to 3-grams of word shapes (first and
second character class, closing characters, repetition of the word before).
A document's log importance weight is the sum of log(target / raw) over its
features. Its key is that weight plus standard Gumbel noise, and the sample is
the k largest keys: k documents drawn without replacement in proportion to
exp(weight).

k is a share of the documents, given (``share``) or estimated: a logistic curve
fitted to the labelled rows' log weights gives each document a probability of
being good, and k is the sum of these over all documents, rounded. The curve sets
k alone; keys never see it.

All counts cover all documents; only the labelled rows used are bounded
(``fit_rows``). The noise of a document comes from its id, so a run can be
repeated. The k-th key is found by narrowing histograms, not by a global sort.

Defined results: null, empty and blank texts have no features and weight 0;
repeated rows share weight and noise, and are kept or go together (ties with the
k-th key all stay); a doc_id labelled both good and poor counts as unlabelled; with
no labels of both kinds nothing is rejected; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, mix64, range_hashes, shielded, word_spans, written

BUCKETS = 1 << 14  # half for words, half for shapes
FIT_ROWS = 20_000
SMOOTH = 1000.0
SLICE = 1_000_000

_CLASS = np.full(256, 4, np.uint64)
_CLASS[[*range(97, 123)]] = 1
_CLASS[[*range(65, 91)]] = 2
_CLASS[[*range(48, 58)]] = 3
_CLASS[[*range(128, 256)]] = 5


def features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of every feature and the index of its text, over a list of texts."""
    buf = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    start, end = word_spans(buf)
    if not len(start):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    limits = np.cumsum([len(t) + 1 for t in texts])
    doc = np.searchsorted(limits, start, side="right")
    word = range_hashes(buf, start, end)
    last, size = buf[end - 1], end - start
    before = np.where(size > 1, buf[np.maximum(end - 2, 0)], 0)
    second = np.where(size > 1, _CLASS[buf[np.minimum(start + 1, len(buf) - 1)]], 0)
    mark = lambda b: np.where((_CLASS[b] == 4), b, 0).astype(np.uint64)  # noqa: E731  punctuation as itself, the rest as 0
    same = np.zeros(len(word), np.uint64)
    same[1:] = (word[1:] == word[:-1]) & (doc[1:] == doc[:-1])
    shape = ((_CLASS[buf[start]] * np.uint64(8) + second.astype(np.uint64)) * np.uint64(256) + mark(last)) * np.uint64(256) + mark(before)
    shape = mix64(shape * np.uint64(2) + same + np.uint64(1))
    half = np.uint64(BUCKETS // 2)
    out, docs = [], []

    def add(h: np.ndarray, d: np.ndarray, upper: bool) -> None:
        out.append((mix64(h) % half).astype(np.int64) + (BUCKETS // 2 if upper else 0))
        docs.append(d)

    pair = doc[1:] == doc[:-1]
    triple = doc[2:] == doc[:-2]
    k1, k2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
    add(word, doc, False)
    add((word[:-1] * k1 + word[1:])[pair], doc[1:][pair], False)
    add(shape, doc, True)
    add((shape[:-1] * k1 + shape[1:])[pair], doc[1:][pair], True)
    add((shape[:-2] * k2 + shape[1:-1] * k1 + shape[2:])[triple], doc[2:][triple], True)
    return np.concatenate(out), np.concatenate(docs)


def _parts(texts: pd.Series) -> Iterator[tuple[slice, list[bytes]]]:
    own = [t or b"" for t in texts]
    at, size = 0, 0
    for k, t in enumerate(own):
        size += len(t) + 1
        if size >= SLICE:
            yield slice(at, k + 1), own[at : k + 1]
            at, size = k + 1, 0
    if at < len(own):
        yield slice(at, len(own)), own[at:]


def _counts(docs: DataFrame) -> DataFrame:
    """(kind, bucket, n): kind 0 all rows, 1 labelled good. Each task adds up before the shuffle."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros((2, BUCKETS), np.int64)
        for batch in batches:
            for where, texts in _parts(batch["text"]):
                bucket, doc = features(texts)
                total[0] += np.bincount(bucket, minlength=BUCKETS)
                label = batch["label"].iloc[where].to_numpy()[doc] if len(doc) else np.empty(0)
                total[1] += np.bincount(bucket[label == 1], minlength=BUCKETS)
        kind, bucket = np.nonzero(total)
        yield pd.DataFrame({"kind": kind.astype(np.int32), "bucket": bucket.astype(np.int32), "n": total[kind, bucket]})

    return docs.mapInPandas(run, "kind int, bucket int, n long").groupBy("kind", "bucket").agg(F.sum("n").alias("n"))


def log_ratios(raw: np.ndarray, target: np.ndarray) -> np.ndarray:
    """log(target / raw) by bucket, words and shapes apart; the target is smoothed by ``SMOOTH`` features in the raw shares."""
    half, out = BUCKETS // 2, np.zeros(BUCKETS)
    for part in (slice(0, half), slice(half, BUCKETS)):
        seen = raw[part] > 0
        share = raw[part] / max(1.0, raw[part].sum())
        wanted = (target[part] + SMOOTH * share) / (target[part].sum() + SMOOTH)
        out[part][seen] = np.log(wanted[seen] / share[seen])
    return out


def logistic(weight: np.ndarray, good: np.ndarray, ridge: float = 1e-6, rounds: int = 60) -> tuple[float, float]:
    """Slope and intercept of P(good) on the weight in units of its mean size; a small ridge bounds the slope of separable rows."""
    x = np.stack([weight, np.ones_like(weight)], axis=1)
    beta, hold = np.zeros(2), np.diag([ridge * len(weight), 1e-6])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p) + 1e-9)[:, None]) + hold, x.T @ (good - p) - hold @ beta)
        beta = beta + step
        if np.abs(step).max() < 1e-8:
            break
    return float(beta[0]), float(beta[1])


class Model:
    """Log ratios by bucket, and the curve from log weights to the probability of being good."""

    def __init__(self, ratio: np.ndarray, unit: float = 1.0, slope: float = 0.0, bias: float = 0.0):
        self.ratio, self.unit, self.slope, self.bias = ratio, unit, slope, bias

    def weigh(self, texts: list[bytes]) -> np.ndarray:
        """Log weight of each text."""
        bucket, doc = features(texts)
        return np.bincount(doc, self.ratio[bucket], len(texts))


def _sample(labels: DataFrame, fit_rows: int) -> DataFrame:
    rows = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").alias("_id")).agg(F.min("quality").cast("int").alias("label"), F.max("quality").cast("int").alias("_most"))
    return rows.where("label = _most").drop("_most").orderBy(F.xxhash64("_id"), "_id").limit(fit_rows)


def _weigher(ratio: np.ndarray):
    @F.pandas_udf("double")
    def weigh(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = Model(ratio)
        for texts in batches:
            done = [own.weigh(part) for _, part in _parts(texts)]
            yield pd.Series(np.concatenate(done) if done else np.empty(0), dtype=float)

    return weigh


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Model | None:
    """Count both models over all documents in one pass, then the curve on the labelled rows; None without both labels."""
    marked = docs.select("doc_id", F.col("text").cast("binary").alias("text")).join(F.broadcast(_sample(labels, fit_rows)), F.col("doc_id") == F.col("_id"), "left").select("_id", "text", "label")
    counts = np.zeros((2, BUCKETS))
    for r in _counts(marked.select("text", "label")).collect():
        counts[r["kind"], r["bucket"]] = r["n"]
    ratio = log_ratios(counts[0], counts[1])
    # One row for a labelled id, whatever the number of its rows.
    seen = marked.where("label IS NOT NULL").select("_id", "label", _weigher(ratio)("text").alias("w")).groupBy("_id", "label").agg(F.min("w").alias("w")).collect()
    good = np.array([r["label"] for r in seen], float)
    if not counts[1].any() or not good.any() or good.all():
        return None
    weight = np.array([r["w"] for r in seen])
    unit = max(float(np.abs(weight).mean()), 1e-9)
    return Model(ratio, unit, *logistic(weight / unit, good))


def gumbel(doc_id: Column, seed: Column | None = None) -> Column:
    """Standard Gumbel noise from the id: -log(-log(u)) of a hashed u in (0, 1)."""
    hashed = F.xxhash64(F.lit("gumbel"), doc_id, *([] if seed is None else [seed]))
    return -F.log(-F.log((F.shiftrightunsigned(hashed, 11).cast("double") + 0.5) / float(1 << 53)))


def weighted(docs: DataFrame, model: Model | None) -> DataFrame:
    """All columns of ``docs`` with _weight (log importance), _good (probability by the curve) and _key (weight plus Gumbel noise)."""
    if model is None:
        return docs.withColumns({"_weight": F.lit(0.0), "_good": F.lit(1.0), "_key": F.lit(0.0)})
    out = docs.withColumn("_weight", _weigher(model.ratio)(F.col("text").cast("binary")))
    line = F.col("_weight") * (model.slope / model.unit) + model.bias
    return out.withColumns({"_good": 1 / (1 + F.exp(-line)), "_key": F.col("_weight") + gumbel(F.col("doc_id"))})


def sample_size(keys: DataFrame, share: float | None = None) -> int:
    """k: ``share`` of the rows, or the expected number of good ones."""
    n, good = keys.agg(F.count(F.lit(1)), F.sum("_good")).first()
    return round(n * share) if share is not None else round(good or 0)


def kth_largest(keys: DataFrame, k: int, column: str = "_key", bins: int = 4096, few: int = 10_000) -> float:
    """The k-th largest value by narrowing histograms: each pass keeps the one bin that holds it."""
    low, high, inside = keys.agg(F.min(column), F.max(column), F.count(column)).first()
    if k >= inside:
        return -math.inf
    if k <= 0:
        return math.inf
    above = 0
    while inside > few and low < high:
        spot = F.least(F.floor((F.col(column) - low) / ((high - low) / bins)), F.lit(bins - 1))
        held = keys.where(F.col(column).between(low, high)).groupBy(spot.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min(column).alias("low"), F.max(column).alias("high"))
        for r in sorted(held.collect(), key=lambda r: -r["b"]):
            if above + r["n"] >= k:
                low, high, inside = r["low"], r["high"], r["n"]
                break
            above += r["n"]
    if low == high:
        return float(low)
    return float(keys.where(F.col(column).between(low, high)).orderBy(F.desc(column)).limit(k - above).agg(F.min(column)).first()[0])


def resample(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, share: float | None = None) -> DataFrame:
    """doc_id, log_weight, sample_key, kept for every row: the Gumbel top-k sample of all documents."""
    keys = written(weighted(docs.select("doc_id", "text"), fit(docs, labels, fit_rows)).drop("text"), "weights")
    cut = kth_largest(keys, sample_size(keys, share))
    return keys.select("doc_id", F.col("_weight").alias("log_weight"), F.col("_key").alias("sample_key"), (F.col("_key") >= F.lit(cut)).alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, share: float | None = None) -> DataFrame:
    """The documents drawn, all columns. Keys are computed again rather than joined: no text is shuffled."""
    model = fit(docs, labels, fit_rows)
    keys = written(weighted(docs.select("doc_id", "text"), model).select("_key", "_good"), "keys")
    cut = kth_largest(keys, sample_size(keys, share))
    drop_written(keys)
    return shielded(docs, lambda d: weighted(d, model).where(F.col("_key") >= F.lit(cut)).drop("_weight", "_good", "_key"))
