"""Exact nearest neighbours by a block matrix join of int8 products.

Vectors of one length are dealt to blocks by a hash of their id and packed, block by
block, into one row of int8 codes, with a scale, a norm and the norm of the rounding
error each; a second int8 code holds the rounding error itself. The doubles stay where
they are. Every query block meets every candidate block, ``span`` blocks a task. The int8
product of a tile gives every inner product up to a bound that follows from the
rounding of both vectors:

    |q.x - q'.x'| <= |q| |x - x'| + |q - q'| |x'|

Pairs whose upper bound lies below the k-th best lower bound of the query cannot be
among its k best. Those that pass are bounded again with the second codes, some
hundred times closer, and a task keeps only what passes then, block after block. The survivors
of all tasks are pruned once more by the k best lower bounds of the query, a heap for
each query; only for what is left the doubles are fetched, the inner products computed
and the k best taken by a heap. The bounds are rigorous, so the result is exact, ties included.

Of equal vectors only the k + 1 smallest ids can be among the k best of any query
(ties go to the smaller id, and one may be the query itself), so no more are packed:
a vector that very many rows share costs no more than k + 1 rows.

Queries are a stated set, blocks and spans have a bounded number of vectors, and
nothing is broadcast but the table of vector lengths.

Defined results: vectors that are null, empty, zero, or hold null or non-finite
components take no part, as query or candidate; null ids take no part; vectors of
another length than the query's are no candidates of it; rows that repeat an id and
its vector count once; rows that repeat an id with another vector are candidates each
on their own, but not for queries of that id, and queries each with a list of its own;
an empty table gives an empty result.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from patternspark.llm.common import partitions, usable_vector, written

K = 20
BLOCK = 4096
ASKED = 256  # queries of the smallest query block
SPAN_BYTES = 32 << 20
PACKED = "dim int, block int, rows binary, ids binary, norms binary, codes binary, scales binary, slack binary, fine binary, fine_scales binary, fine_slack binary"
TINY = 1e-290  # keeps scales of denormal vectors away from zero


def usable(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, v: the vectors that take part, as doubles."""
    return rows.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v")).where("vec_id IS NOT NULL").where(usable_vector("v"))


def quantise(m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Codes, scale and norm of the rounding error of each row."""
    scale = np.maximum(np.abs(m).max(1) / 127, TINY)
    codes = np.rint(m / scale[:, None]).astype(np.int8)
    return codes, scale, np.linalg.norm(m - codes * scale[:, None], axis=1) * (1 + 1e-9) + 1e-290


def packed(vectors: DataFrame, count: str) -> DataFrame:
    """One row a block; the hash of the row deals the vectors of a length evenly over its ``count`` blocks."""

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        m = np.stack(pdf["v"].to_numpy())
        codes, scale, slack = quantise(m)
        fine, fine_scale, fine_slack = quantise(m - codes * scale[:, None])
        parts = {"rows": pdf["row"].to_numpy(np.int64), "ids": pdf["vec_id"].to_numpy(np.int64), "norms": np.linalg.norm(m, axis=1), "codes": codes, "scales": scale, "slack": slack, "fine": fine, "fine_scales": fine_scale, "fine_slack": fine_slack}
        return pd.DataFrame({"dim": [m.shape[1]], "block": [int(pdf["block"].iloc[0])], **{k: [x.tobytes()] for k, x in parts.items()}})

    return vectors.withColumn("block", F.pmod(F.xxhash64("row"), F.col(count)).cast("int")).groupBy("dim", "block").applyInPandas(pack, PACKED)


class Block:
    """Codes and bounds of the vectors of a packed row."""

    def __init__(self, row: pd.Series):
        self.rows, self.ids = np.frombuffer(row["rows"], np.int64), np.frombuffer(row["ids"], np.int64)
        dim = int(row["dim"])
        self.coarse, self.fine = (np.frombuffer(row[c], np.int8).reshape(-1, dim) for c in ("codes", "fine"))
        # float32 products of codes are exact: 127 * 127 * dim stays below 2**24 for up to 1,040 dimensions; more go in float64.
        self.codes = self.coarse.astype(np.float32 if dim <= 1000 else np.float64)
        self.norm, self.scale, self.slack, self.fine_scale, self.fine_slack = (np.frombuffer(row[c]) for c in ("norms", "scales", "slack", "fine_scales", "fine_slack"))

    def close(self, at: np.ndarray) -> np.ndarray:
        """The vectors as both codes give them."""
        return self.coarse[at] * self.scale[at, None] + self.fine[at] * self.fine_scale[at, None]


def bounds(q: Block, x: Block, to: slice) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper bounds of the inner products of some queries with all candidates; -inf for the query's own id."""
    rough = (q.codes[to] @ x.codes.T).astype(np.float64) * q.scale[to, None] * x.scale
    slack = q.norm[to, None] * x.slack + q.slack[to, None] * (x.norm + x.slack) + 1e-12 * q.norm[to, None] * x.norm
    own = q.ids[to, None] == x.ids
    return np.where(own, -np.inf, rough - slack), np.where(own, -np.inf, rough + slack)


def close_bounds(q: Block, x: Block, at: np.ndarray, col: np.ndarray, step: int = 50_000) -> tuple[np.ndarray, np.ndarray]:
    """The bounds of single pairs by both codes."""
    near = np.concatenate([np.einsum("ij,ij->i", q.close(at[k : k + step]), x.close(col[k : k + step])) for k in range(0, len(at), step)]) if len(at) else np.empty(0)
    slack = q.norm[at] * x.fine_slack[col] + q.fine_slack[at] * (x.norm[col] + x.fine_slack[col]) + 1e-12 * q.norm[at] * x.norm[col]
    return near - slack, near + slack


def survivors(q: Block, blocks: list[Block], k: int) -> pd.DataFrame:
    """q, x, low, high: pairs of row numbers that may be among the k best of their query in these blocks."""
    out = []
    for at in range(0, len(q.ids), 256):
        to = slice(at, min(at + 256, len(q.ids)))
        n = to.stop - at
        best = np.full((n, k), -np.inf)
        held = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0))
        for x in blocks:
            low, high = bounds(q, x, to)
            # The k best lower bounds so far and of this block say which pairs are worth the second codes.
            top = np.partition(low, -k, axis=1)[:, -k:] if low.shape[1] > k else low
            floor = np.partition(np.concatenate([best, top], axis=1), -k, axis=1)[:, -k]
            row, col = np.nonzero((high >= floor[:, None]) & (high > -np.inf))
            low, high = close_bounds(q, x, row + at, col)
            held = tuple(np.concatenate(c) for c in zip(held, (row, x.rows[col], low, high), strict=True))
            rows, lows = np.concatenate([np.repeat(np.arange(n), k), row]), np.concatenate([best.ravel(), low])
            order = np.lexsort((-lows, rows))
            best = lows[order][np.searchsorted(rows[order], np.arange(n))[:, None] + np.arange(k)]
            stay = held[3] >= best[:, -1][held[0]]
            held = tuple(c[stay] for c in held)
        out.append(pd.DataFrame({"q": q.rows[to][held[0]], "x": held[1], "low": held[2], "high": held[3]}))
    return pd.concat(out, ignore_index=True)


def nearest(rows: DataFrame, is_query: str = "vec_id % 20 = 0", k: int = K, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k nearest by inner product."""
    spark = rows.sparkSession
    vectors = written(usable(rows).distinct().withColumns({"row": F.monotonically_increasing_id(), "dim": F.size("v")}), "vectors")
    queries = vectors.where(is_query)
    # Blocks of candidates a task takes, tasks that gives, and blocks of queries so that all cores have some.
    span = F.greatest(F.lit(1), F.floor(F.lit(SPAN_BYTES) / (F.lit(block) * (2 * F.col("dim") + 56)))).cast("int")
    asks = F.greatest(F.ceil(F.col("asked") / block), F.least(F.ceil(F.col("asked") / ASKED), F.ceil(F.lit(2 * partitions(spark)) / F.col("spans")))).cast("int")
    sizes = vectors.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.expr(is_query)).alias("asked")).where("asked > 0").withColumn("blocks", F.ceil(F.col("n") / block).cast("int"))
    sizes = written(sizes.withColumn("span_size", span).withColumn("spans", F.ceil(F.col("blocks") / F.col("span_size")).cast("int")).withColumn("asks", asks).select("dim", "blocks", "span_size", "spans", "asks"), "lengths")
    # One row for each length of vector that occurs.
    lengths = F.broadcast(sizes)
    few = vectors.withColumn("place", F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))).where(F.col("place") <= k + 1).drop("place")
    cand = packed(few.join(lengths, "dim"), "blocks").join(lengths, "dim").select(*(F.col(c.split()[0]) for c in PACKED.split(", ")), F.floor(F.col("block") / F.col("span_size")).cast("int").alias("span"), F.explode(F.sequence(F.lit(0), F.col("asks") - 1)).alias("ask"))
    ask = packed(queries.join(lengths, "dim"), "asks").join(lengths, "dim").select(*(F.col(c.split()[0]) for c in PACKED.split(", ")), F.col("block").alias("ask"), F.explode(F.sequence(F.lit(0), F.col("spans") - 1)).alias("span"))

    def meet(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if len(left) and len(right):
            return survivors(Block(left.iloc[0]), [Block(r) for _, r in right.iterrows()], k)
        return pd.DataFrame({"q": np.empty(0, np.int64), "x": np.empty(0, np.int64), "low": np.empty(0), "high": np.empty(0)})

    keys = ("dim", "ask", "span")
    found = ask.groupBy(*keys).cogroup(cand.groupBy(*keys)).applyInPandas(meet, "q long, x long, low double, high double")

    def prune(pdf: pd.DataFrame) -> pd.DataFrame:
        least = heapq.nlargest(k, pdf["low"].tolist())
        return pdf[pdf["high"] >= least[-1]][["q", "x"]] if len(least) == k else pdf[["q", "x"]]

    pairs = written(found.groupBy("q").applyInPandas(prune, "q long, x long"), "pairs")
    asked = queries.select(F.col("row").alias("q"), F.col("vec_id").alias("query_id"), F.col("v").alias("qv"))
    others = vectors.select(F.col("row").alias("x"), "vec_id", "v")
    score = F.aggregate(F.zip_with("qv", "v", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    scored = pairs.join(asked, "q").join(others, "x").select("q", "query_id", "vec_id", score.alias("score"))

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        best = heapq.nsmallest(k, zip((-pdf["score"]).tolist(), pdf["vec_id"].tolist(), strict=True))
        return pd.DataFrame({"query_id": pdf["query_id"].iloc[0], "rank": np.arange(1, len(best) + 1, dtype=np.int32), "vec_id": [i for _, i in best], "score": [-s for s, _ in best]})

    return scored.groupBy("q").applyInPandas(merge, "query_id long, rank int, vec_id long, score double")
