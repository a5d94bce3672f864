"""Embedding near copies by collision-counting projections.

Equal vectors of one label are one class, whatever their number. The classes of a
label of n classes are dealt, in a number of rounds, to cells by the signs of log2(n /
``CELL``) random projections; labels of at most ``CELL`` classes are one cell and one
round. In a cell every one-dimensional projection of a second set is sorted, and for
each vector the window of width w around its own value is laid over the order: a pair
collides on a projection if one lies in the other's window. Pairs that collide on at
least ``least`` of the projections are verified by their cosine in double precision.

Recall is set, not hoped for: two unit vectors at the least cosine c differ by a
normal of variance 2 (1 - c) on a projection, which gives the chance to share a
window and, by the binomial law, the chance to reach ``least``; a sign is shared with
chance 1 - arccos(c) / pi. ``least`` and the number of rounds are the values that leave
at most half of ``MISS`` each of the pairs at exactly c; closer pairs are missed less.

A pair counts in the first round whose cell it shares, which both vectors know from
the cells they were dealt to, so no link is found twice. A cell therefore returns
sums, not pairs: for each class the number of vectors linked to it, and for each group
of linked classes a star to one of them. Its rows grow with its members.

A cell of more than ``TILE`` classes is cut into tiles: its classes are salted by a
hash and every pair of salts is a task of its own, so a hot cell spreads over many
tasks and each holds at most about two tiles of vectors.

Defined results: vectors that are null, empty, zero or hold null or non-finite
components, and rows with a null label, link with nothing; vectors of different
lengths do not link; rows repeating an id are vectors each on their own, found by
their vector, so each has the links of its own; a null id keeps a null component; an
empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, usable_vector, written
from patternspark.llm.components import components

COSINE = 0.93
CELL = 512
TILE = 2048
PROJECTIONS = 12
WINDOW = 2.0  # in standard deviations of the difference of a pair at the least cosine
MISS = 1e-5
SEED = 20


def _normal(x: float) -> float:
    return 0.5 * (1 + math.erf(x / math.sqrt(2)))


def calibrate(cosine: float, signs: int) -> tuple[float, int, int]:
    """Window half-width on unit projections, least count of collisions, number of rounds."""
    width = WINDOW * math.sqrt(2 * (1 - cosine))
    hit = 2 * _normal(WINDOW) - 1
    least = PROJECTIONS
    reach = lambda t: sum(math.comb(PROJECTIONS, k) * hit**k * (1 - hit) ** (PROJECTIONS - k) for k in range(t, PROJECTIONS + 1))
    while reach(least) < 1 - MISS / 2:
        least -= 1
    share = (1 - math.acos(cosine) / math.pi) ** signs
    return width, least, 1 if signs == 0 else math.ceil(math.log(MISS / 2) / math.log(1 - share))


def directions(seed: int, dim: int, n: int) -> np.ndarray:
    return np.random.default_rng([SEED, seed, dim]).standard_normal((dim, n))


def colliding_pairs(left: np.ndarray, right: np.ndarray, seed: int, width: float, least: int, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (left, right) that share at least ``least`` query-centred windows."""
    d = directions(seed, left.shape[1], PROJECTIONS)
    a, b = left @ d, right @ d
    bounds = []
    for j in range(PROJECTIONS):
        order = np.argsort(b[:, j], kind="stable")
        place = np.empty(len(b), np.int32)
        place[order] = np.arange(len(b), dtype=np.int32)
        line = b[order, j]
        bounds.append((place, np.searchsorted(line, a[:, j] - width).astype(np.int32), np.searchsorted(line, a[:, j] + width, side="right").astype(np.int32)))
    step = max(1, min(2_000_000 // max(1, len(b)), 64 if same else 4096))
    for at in range(0, len(a), step):
        # Within one set a pair is met once: columns start where the rows do.
        skip = at if same else 0
        count = np.zeros((min(step, len(a) - at), len(b) - skip), np.int8)
        for place, lo, hi in bounds:
            own = place[skip:]
            count += (own >= lo[at : at + step, None]) & (own < hi[at : at + step, None])
        i, j = np.nonzero(count >= least)
        i, j = i + at, j + skip
        if same:
            i, j = i[i < j], j[i < j]
        yield i, j


def local_roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest index reachable from each of ``n`` nodes over the links (a, b)."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    while (root[root] != root).any():
        root = root[root]
    return root


def _verified(pdf: pd.DataFrame, cosine: float) -> pd.DataFrame:
    """Of one tile: (a, b) stars of linked classes, and (a, near) vectors linked to a class for the first time."""
    table, side = int(pdf["t"].iloc[0]), pdf["side"].to_numpy()
    width, least, _ = calibrate(cosine, int(pdf["signs"].iloc[0]))
    m = np.stack(pdf["v"].to_numpy()).astype(np.float64)
    norm = np.linalg.norm(m, axis=1)
    unit = m / norm[:, None]
    ids, size = pdf["rep"].to_numpy(np.int64), pdf["size"].to_numpy(np.int64)
    before = np.stack(pdf["before"].to_numpy()) if table else np.empty((len(m), 0), np.int64)
    mixed = (side == 1).any()
    left, right = (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if mixed else (np.arange(len(m)), np.arange(len(m)))
    near, a, b = np.zeros(len(m), np.int64), [], []
    for i, j in colliding_pairs(unit[left], unit[right], table, width, least, not mixed):
        x, y = left[i], right[j]
        for s in range(0, len(x), 200_000):
            u, w = x[s : s + 200_000], y[s : s + 200_000]
            ok = ~(before[u] == before[w]).any(1)
            u, w = u[ok], w[ok]
            ok = np.einsum("ij,ij->i", m[u], m[w]) / (norm[u] * norm[w]) >= cosine
            u, w = u[ok], w[ok]
            np.add.at(near, u, size[w])
            np.add.at(near, w, size[u])
            a.append(u)
            b.append(w)
    a, b = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (a, b))
    root, some = local_roots(len(m), a, b), np.flatnonzero(near)
    tied = np.flatnonzero(root != np.arange(len(m)))
    return pd.DataFrame({"a": np.concatenate([ids[some], ids[tied]]), "b": np.concatenate([np.zeros(len(some), np.int64), ids[root[tied]]]), "near": np.concatenate([near[some], np.zeros(len(tied), np.int64)])})


def class_links(classes: DataFrame, cosine: float = COSINE) -> DataFrame:
    """(a, b, near) over classes (rep, label, v, size): near > 0 are vectors linked to class a, near = 0 is a star link (a, b)."""
    kind = classes.schema["v"].dataType.simpleString()
    sized = classes.withColumn("dim", F.size("v"))
    many = written(sized.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("label").alias("_label"), F.col("dim").alias("_dim"), F.greatest(F.lit(0), F.ceil(F.log2(F.col("n") / CELL))).cast("int").alias("signs")), "label-sizes")
    compared = sized.join(many, (F.col("label") == F.col("_label")) & (F.col("dim") == F.col("_dim"))).drop("_label", "_dim")

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 2000):
                for (dim, signs), own in batch.iloc[at : at + 2000].groupby(["dim", "signs"]):
                    m = np.stack(own["v"].to_numpy()).astype(np.float64)
                    rounds = calibrate(cosine, signs)[2]
                    powers = 1 << np.arange(signs, dtype=np.int64)
                    cells = np.stack([(m @ directions(10_000 + t, dim, signs) > 0).astype(np.int64) @ powers for t in range(rounds)], axis=1)
                    for t in range(rounds):
                        yield own.assign(t=t, cell=cells[:, t], before=list(cells[:, :t]))

    dealt = compared.select("rep", "label", "v", "size", "dim", "signs").mapInPandas(deal, f"rep long, label string, v {kind}, size long, dim int, signs int, t int, cell long, before array<long>")
    place = ["label", "dim", "t", "cell"]
    # Cells beyond a tile are few; the rest have one tile and are not joined with anything but this short list.
    hot = written(dealt.groupBy(*place).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > TILE).select(*place, F.ceil(F.col("n") / TILE).cast("int").alias("salts")), "hot-cells")
    joined = dealt.join(hot, place, "left").withColumn("salts", F.coalesce("salts", F.lit(1)))
    salted = joined.withColumn("s", F.pmod(F.xxhash64("rep"), F.col("salts")).cast("int"))
    # A class of salt s meets salt r in tile (min, max); in tile (s, s) it is compared within the tile.
    tiled = salted.withColumn("r", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).select(*place, "signs", "rep", "size", "v", "before", F.least("s", "r").alias("x"), F.greatest("s", "r").alias("y"), (F.col("s") > F.col("r")).cast("int").alias("side"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > 1 and (pdf["x"].iloc[0] == pdf["y"].iloc[0] or pdf["side"].nunique() == 2):
            return _verified(pdf, cosine)
        return pd.DataFrame({c: pd.Series(dtype="int64") for c in ("a", "b", "near")})

    return tiled.groupBy(*place, "x", "y").applyInPandas(run, "a long, b long, near long")


def near_copies(rows: DataFrame, cosine: float = COSINE) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row."""
    kind = rows.schema["embedding"].dataType.simpleString()
    kind = kind if kind == "array<float>" else "array<double>"
    numbered = rows.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(kind).alias("embedding"), F.col("label").cast("string").alias("label"))
    good = numbered.where("label IS NOT NULL AND vec_id IS NOT NULL").where(usable_vector("embedding")).withColumn("_row", F.monotonically_increasing_id())
    # The smallest row number names a class: ids may repeat over classes, row numbers cannot.
    classes = written(good.groupBy("label", F.col("embedding").alias("v")).agg(F.min("_row").alias("rep"), F.min("vec_id").alias("low"), F.count(F.lit(1)).alias("size")), "classes")
    links = written(class_links(classes.select("rep", "label", "v", "size"), cosine), "links")
    near = links.where("near > 0").groupBy(F.col("a").alias("rep")).agg(F.sum("near").alias("near"))
    roots = components(links.where("near = 0").select("a", "b"))
    found = written(classes.join(near, "rep", "left").join(roots, F.col("rep") == F.col("node"), "left").select(F.col("label").alias("own"), "v", "low", (F.col("size") - 1 + F.coalesce("near", F.lit(0))).alias("n_links"), F.coalesce("root", "rep").alias("root")), "found")
    lows = written(found.groupBy("root").agg(F.min("low").alias("component_id")), "lows")
    totals = written(found.join(lows, "root").select("own", "v", "n_links", "component_id"), "totals")
    for old in (links, found, lows):
        drop_written(old)
    out = numbered.join(totals, (F.col("embedding") == F.col("v")) & (F.col("label") == F.col("own")) & F.col("vec_id").isNotNull(), "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")).withColumn("kept", F.col("vec_id") == F.col("component_id"))
