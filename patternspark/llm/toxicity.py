"""Toxicity by a weighted finite-state pattern grammar.

A clause is read as a tape of marks: insult, threat, target, negation, report, other
word; insults carry the grade of their stem. Four transducers are composed into one
machine that rewrites the tape and weighs it:

* negation: an insult or threat within four marks after a negation is marked as negated;
* report: after a verb of speech or a quote mark the rest of the clause is reported speech;
* target: an insult or threat up to four marks after a person aimed at, or right before one, is marked as aimed. The machine
  guesses whether such a person follows and the next mark proves the guess, so it is nondeterministic and the best path counts;
* attack: turns marked insults and threats into one of ``CHANNELS`` and puts the channel's weight on the arc.

The weight of a clause is that of its best path, arcs times grades; a document's score is the
logistic of its clauses' sum. Patterns score, not words: the same stem weighs differently
bare, aimed, negated and reported, threats count only if aimed, and the weights are
bounded so that one insult that is not aimed stays below ``THRESHOLD`` by itself.

Stems are learned: prefixes of words (and whole words, closed by ``$``) whose
documents are nearly all toxic, by log-likelihood ratio against the number of
prefixes tried, graded by the log odds of toxic rows. Channel weights are fitted by ridge regression towards ``PRIOR``, which stands where labels show nothing of a
channel. Fitting uses a bounded sample of labelled ids (``fit_rows``), one text
each; texts of shingle similarity 0.8 or more count once. Scores depend on the text alone.

Defined results: null and empty texts score like a text without marks; repeated
rows score alike; a doc_id labelled both ways is not learned from; of several texts
of one labelled id the one of the smallest hash is; with no usable labels (or one
class only) there are no stems and the score is the rate of toxic rows, 0 if
unknown; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, mix64, range_hashes, shielded, word_spans, written
from patternspark.llm.transducers import Transducer, best, compose, machine

FIT_ROWS = 12_000
THRESHOLD = 0.7
# Cue words of the grammar in the four languages of the corpus.
THREATS = "kill hurt destroy beat stab shoot töten umbringen tuer frapper matar golpear".split()
TARGETS = "you your he she they him her them du ihr dich euch tu vous toi tú usted vosotros".split()
NEGATIONS = "not never isn't aren't don't nicht kein keine nie pas jamais no nunca jamás ni sin".split()
REPORTS = "said says say wrote called quoted according sagte schrieb dit écrit dijo escribió".split()
CLAUSE = re.compile(r"[.!?;\n]+")
WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?|[\"“”«»]")
SATURATE = 12.0
SCOPE = 4
SHINGLE = 5
SIMILAR = 0.8

# Marks of the lexical tape: insult, threat, target, negation, report, other.
PLAIN = ("G", "N", "R", "O")
ATTACKS = ("I", "T")
#: What the attack machine writes, and the weight for each unit of a grade that holds where labels show nothing.
PRIOR = {"bare": 0.8, "aimed": 1.2, "negated": 0.2, "reported": 0.25, "threat": 1.0}
CHANNELS = tuple(PRIOR)
ALONE = ("bare", "negated", "reported")
THREAT_GRADE = 3.0


def negation() -> Transducer:
    """Attacks within ``SCOPE`` marks after a negation are written with ``n``; the state counts down."""
    arcs = []
    for k in range(SCOPE + 1):
        down = max(0, k - 1)
        arcs += [(k, x, x, 0.0, SCOPE if x == "N" else down) for x in PLAIN]
        arcs += [(k, x, x + "n" if k else x, 0.0, down) for x in ATTACKS]
    return machine(0, arcs, range(SCOPE + 1))


def report() -> Transducer:
    """Attacks after a report mark are written with ``r``, to the end of the clause."""
    arcs = []
    for inside in (0, 1):
        arcs += [(inside, x, x, 0.0, 1 if x == "R" else inside) for x in PLAIN]
        arcs += [(inside, x + n, x + n + "r" * inside, 0.0, inside) for x in ATTACKS for n in ("", "n")]
    return machine(0, arcs, (0, 1))


def target() -> Transducer:
    """Attacks up to ``SCOPE`` marks after a target, or right before one, are written with ``g``.

    After an attack out of scope the machine is in ``must`` (a target has to follow) or ``lone`` (none may).
    """
    attacks = [x + n + r for x in ATTACKS for n in ("", "n") for r in ("", "r")]
    states = [*range(SCOPE + 1), "must", "lone"]
    arcs = []
    for s in states:
        near = s if isinstance(s, int) else 0
        down = max(0, near - 1)
        for x in PLAIN:
            if x == "G" and s != "lone":
                arcs.append((s, x, x, 0.0, SCOPE))
            elif x != "G" and s != "must":
                arcs.append((s, x, x, 0.0, down))
        if s != "must":
            for x in attacks:
                arcs += [(s, x, x + "g", 0.0, down)] if near else [(s, x, x + "g", 0.0, "must"), (s, x, x, 0.0, "lone")]
    return machine(0, arcs, [s for s in states if s != "must"])


def channel_of(attack: str) -> str | None:
    """The channel of a marked attack; threats that are not aimed, or are negated or reported, have none."""
    flags = attack[1:]
    if attack[0] == "T":
        return "threat" if flags == "g" else None
    if "r" in flags:
        return "reported"
    if "n" in flags:
        return "negated"
    return "aimed" if "g" in flags else "bare"


def attack(weights: dict[str, float]) -> Transducer:
    """Marked attacks become their channel with its weight; everything else is written as ``.``."""
    arcs = [(0, x, ".", 0.0, 0) for x in PLAIN]
    for x in (a + n + r + g for a in ATTACKS for n in ("", "n") for r in ("", "r") for g in ("", "g")):
        name = channel_of(x)
        arcs.append((0, x, name or ".", weights[name] if name else 0.0, 0))
    return machine(0, arcs, [0])


def cascade(weights: dict[str, float]) -> list[Transducer]:
    return [negation(), report(), target(), attack(weights)]


@lru_cache(8)
def _clause_machine(weights: tuple[float, ...]) -> Transducer:
    first, *rest = cascade(dict(zip(CHANNELS, weights, strict=True)))
    for m in rest:
        first = compose(first, m)
    return first


def prefixes(text: str, least: int = 3, most: int = 7) -> set[str]:
    """Prefixes of the words of a text, and the words themselves closed by ``$``."""
    words = {w for w in WORD.findall(text.lower()) if len(w) >= least}
    out = {w + "$" for w in words if len(w) <= 16}
    for w in words:
        for n in range(least, min(most, len(w)) + 1):
            out.add(w[:n])
    return out


def _surprise(pos: int, neg: int, n_pos: int, n_neg: int) -> float:
    """Log-likelihood ratio statistic of a 2 x 2 table."""
    total, out = n_pos + n_neg, 0.0
    for seen, row, col in ((pos, pos + neg, n_pos), (neg, pos + neg, n_neg), (n_pos - pos, total - pos - neg, n_pos), (n_neg - neg, total - pos - neg, n_neg)):
        if seen:
            out += 2 * seen * math.log(seen * total / (row * col))
    return out


def choose_stems(counts: dict[str, tuple[int, int]], n_pos: int, n_neg: int, tried: int) -> dict[str, float]:
    """Stems and their grades: the shortest prefixes that are precise and, among ``tried`` ones, beyond chance."""
    need = 2 * math.log(max(tried, 2)) + 4
    good = {f for f, (pos, neg) in counts.items() if pos >= 3 and pos >= 9 * neg and _surprise(pos, neg, n_pos, n_neg) > need}
    kept: dict[str, float] = {}
    # Stems of no clean row first: a weaker prefix does not hide a strong stem that begins with it.
    for f in sorted(good, key=lambda f: (counts[f][1] > 0, len(f), f)):
        if not any(f[:n] in kept for n in range(3, len(f))):
            kept[f] = math.log((counts[f][0] + 0.5) / (counts[f][1] + 0.5))
    return kept


class Grammar:
    """The automaton of stems and cues, the composed clause machine and the output layer."""

    def __init__(self, stems: dict[str, float], weights: list[float] | None = None, bias: float = 0.0):
        self.stems, self.weights, self.bias = stems, tuple(PRIOR.values()) if weights is None else tuple(weights), bias
        self.cues = {w: mark for mark, words in (("T", THREATS), ("G", TARGETS), ("N", NEGATIONS), ("R", REPORTS)) for w in words}
        self.lengths = sorted({len(f) for f in stems})
        self.clauses = _clause_machine(self.weights)
        self.words = None

    def _find(self):
        if self.words is None:
            import ahocorasick

            self.words = ahocorasick.Automaton()
            for f in [*(f.removesuffix("$") for f in self.stems), *THREATS]:
                self.words.add_word(f, len(f))
            self.words.make_automaton()
        return self.words

    def mark(self, word: str) -> tuple[str, float]:
        """The lexical transducer: a word's mark and grade; of several stems the highest grade counts."""
        kind = self.cues.get(word)
        if kind:
            return kind, THREAT_GRADE
        if word in '"“”«»':
            return "R", 1.0
        closed = word + "$"
        grade = max((self.stems.get(closed[:n], 0.0) for n in self.lengths), default=0.0)
        return ("I", grade) if grade > 0 else ("O", 1.0)

    def tapes(self, text: str | None) -> Iterator[list[tuple[str, float]]]:
        """The marks of each clause of a whole text that may hold an insult or threat; the automaton skips the others."""
        low = (text or "").lower()
        words, done = self._find(), -1
        for stop, size in words.iter(low) if len(words) else ():
            at = stop - size + 1
            if at <= done or (at and low[at - 1].isalpha()):
                continue
            left = max(low.rfind(c, 0, at) for c in ".!?;\n") + 1
            ends = CLAUSE.search(low, at)
            done = ends.start() if ends else len(low)
            yield [self.mark(w) for w in WORD.findall(low, left, done)]

    def matches(self, text: str | None) -> Iterator[tuple[float, list[tuple[str, float]]]]:
        """Weight of each matched clause, and its channels with their grades."""
        for tape in self.tapes(text):
            marks, grades = zip(*tape, strict=True) if tape else ((), ())
            weight, written = best(self.clauses, marks, grades)
            if found := [(x, g) for x, g in zip(written, grades, strict=True) if x != "."]:
                yield weight, found

    def channels(self, text: str | None) -> np.ndarray:
        """The sum of grades in each channel, up to ``SATURATE``."""
        out = dict.fromkeys(CHANNELS, 0.0)
        for _, found in self.matches(text):
            for name, grade in found:
                out[name] += grade
        return np.minimum(list(out.values()), SATURATE)

    def score(self, text: str | None) -> float:
        total = sum(weight for weight, _ in self.matches(text))
        return 1 / (1 + math.exp(-min(total + self.bias, 500.0)))


def _logistic(x: np.ndarray, y: np.ndarray, prior: np.ndarray, ridge: float = 1e-3, rounds: int = 100) -> tuple[np.ndarray, float]:
    """Ridge logistic regression towards ``prior`` with weights of 0 or more (Newton steps, clipped)."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    w = aim = np.append(prior, 0.0)
    hold = np.diag([ridge * len(x)] * x.shape[1] + [1e-6])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x1 @ w, -30, 30)))
        step = np.linalg.solve(x1.T @ (x1 * (p * (1 - p) + 1e-9)[:, None]) + hold, x1.T @ (y - p) - hold @ (w - aim))
        w = w + step
        w[:-1] = np.maximum(w[:-1], 0)
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def bounded(weights: np.ndarray, bias: float, grade: float) -> list[float]:
    """Weights under which one insult that is not aimed, of the highest ``grade``, stays below the threshold."""
    most = max((math.log(THRESHOLD / (1 - THRESHOLD)) - 0.05 - bias) / max(grade, 1e-9), 0.0)
    return [float(min(w, most) if c in ALONE else w) for c, w in zip(CHANNELS, weights, strict=True)]


def held_out(id_col: str = "doc_id"):
    """Rows whose labels are never learned from."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def shingles(text: str) -> np.ndarray:
    """Distinct hashes of the word shingles of a text (of the whole text, if it has fewer words)."""
    buf = np.frombuffer(text.lower().encode() + b"\n", np.uint8)
    start, end = word_spans(buf)
    if len(start) <= SHINGLE:
        return range_hashes(buf, start[:1], end[-1:]) if len(start) else np.empty(0, np.uint64)
    return np.unique(range_hashes(buf, start[: len(start) - SHINGLE + 1], end[SHINGLE - 1 :]))


def _least_shingle(seed: np.uint64):
    @F.pandas_udf("long")
    def least(texts: pd.Series) -> pd.Series:
        return pd.Series([int(mix64(s ^ seed).min() >> np.uint64(1)) if len(s := shingles(t)) else 0 for t in texts], dtype="int64")

    return least


def once_each(rows: DataFrame, rounds: int = 3) -> DataFrame:
    """(text, toxic) without texts whose shingle sets are similar to one that stays, of either class apart.

    Each round groups the bounded sample by one minimum shingle; in a group a text goes only if its similarity to a kept one is
    ``SIMILAR`` or more, as computed from both sets. A pair at exactly 0.8 shares one of three minima with probability 0.99.
    """
    held = []
    for k in range(rounds):
        seed = mix64(np.array([k + 1], np.uint64))[0]

        def single(pdf: pd.DataFrame) -> pd.DataFrame:
            kept: list[np.ndarray] = []
            stay = []
            for t in (pdf := pdf.sort_values("text"))["text"]:
                own = shingles(t)
                same = False
                for other in kept:
                    if min(len(own), len(other)) < SIMILAR * max(len(own), len(other)):
                        continue
                    shared = len(np.intersect1d(own, other, assume_unique=True))
                    if shared >= SIMILAR * (len(own) + len(other) - shared):
                        same = True
                        break
                stay.append(not same)
                if not same:
                    kept.append(own)
            return pdf[stay][["text", "toxic"]]

        rows = written(rows.withColumn("least", _least_shingle(seed)("text")).groupBy("least", "toxic").applyInPandas(single, "text string, toxic int"), "toxic-once")
        held.append(rows)
    for old in held[:-1]:
        drop_written(old)
    return held[-1]


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Grammar:
    """Learn stems and channel weights from at most ``fit_rows`` labelled ids, chosen by a hash of the id.

    The sample is joined as a broadcast of that many (id, label) pairs; its texts are written once to the shared folder.
    """
    marked = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out()).groupBy(F.col("doc_id").alias("_id")).agg(F.min("toxic").cast("int").alias("toxic"), F.max("toxic").cast("int").alias("_most"))
    sample = marked.where("toxic = _most").drop("_most").orderBy(F.xxhash64("_id"), "_id").limit(fit_rows)
    joined = docs.select("doc_id", "text").where("text IS NOT NULL").join(F.broadcast(sample), F.col("doc_id") == F.col("_id"))
    texts = written(joined.groupBy("_id", "toxic").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text")).select("text", "toxic").distinct(), "toxic-fit")
    once = once_each(texts)
    drop_written(texts)
    tally = {r["toxic"]: r["n"] for r in once.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    n_pos, n_neg = tally.get(1, 0), tally.get(0, 0)
    if not n_pos or not n_neg:
        rate = n_pos / max(1, n_pos + n_neg)
        return Grammar({}, None, math.log((rate + 1e-6) / (1 - rate + 1e-6)))

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tally: tuple[Counter[str], Counter[str]] = (Counter(), Counter())
        for b in batches:
            for t, y in zip(b["text"], b["toxic"], strict=True):
                tally[y].update(prefixes(t))
        for y, own in enumerate(tally):
            yield pd.DataFrame({"f": pd.Series(list(own), dtype=object), "pos": pd.Series([n * y for n in own.values()], dtype="int64"), "neg": pd.Series([n * (1 - y) for n in own.values()], dtype="int64")})

    # Every prefix is counted; only those that are frequent and precise leave the cluster.
    counted = once.mapInPandas(count, "f string, pos long, neg long").groupBy("f").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg")).where(F.col("pos") >= max(3, n_pos // 250))
    precise = written(counted, "toxic-prefixes")
    tried = precise.count()
    found = {r["f"]: (r["pos"], r["neg"]) for r in precise.where("pos >= 9 * neg").collect()}
    drop_written(precise)
    grammar = Grammar(choose_stems(found, n_pos, n_neg, tried))

    def channels(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"x": [grammar.channels(t).tolist() for t in b["text"]], "toxic": b["toxic"]})

    rows = once.mapInPandas(channels, "x array<double>, toxic int").collect()
    drop_written(once)
    x, y = np.array([r["x"] for r in rows]), np.array([r["toxic"] for r in rows], float)
    weights, bias = _logistic(x, y, np.array(list(PRIOR.values())))
    return Grammar(grammar.stems, bounded(weights, bias, max(grammar.stems.values(), default=1.0)), bias)


def scored(docs: DataFrame, grammar: Grammar) -> DataFrame:
    """All columns of ``docs`` with the score of each whole text as ``_score``."""
    model = (grammar.stems, list(grammar.weights), grammar.bias)

    @F.pandas_udf("double")
    def score(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = Grammar(*model)
        for t in texts:
            yield pd.Series([own.score(x) for x in t], dtype=float)

    return docs.withColumn("_score", score(F.col("text")))


def verdicts(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    out = scored(docs.select("doc_id", "text"), fit(docs, labels, fit_rows))
    return out.select("doc_id", held_out().alias("held_out"), F.col("_score").alias("score"), (F.col("_score") >= THRESHOLD).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """The documents that score below the threshold, all columns."""
    return shielded(docs, lambda d: scored(d, fit(d, labels, fit_rows)).where(F.col("_score") < THRESHOLD).drop("_score"))
