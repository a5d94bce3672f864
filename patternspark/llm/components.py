"""Connected components of a large edge table.

Alternates two star contractions until nothing moves: every node hands its larger
neighbours to the smallest node around it, then its smaller neighbours. Each
round is two aggregates and two joins; its edges are written to the shared
folder, so lineage stays short and a lost executor costs one round. Per-node
minima are written before the join that uses them: both join inputs are then
plain exchanges, which Spark may split where one node has very many edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import drop_written, written


def _mark(df: DataFrame) -> tuple:
    row = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a long, b long); the root is the smallest node reachable.

    Loops, repeated edges and both directions are allowed; null ends are dropped; no edges give an empty result.
    """
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    mark = _mark(now)
    while mark[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = written(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "low")
        large = written(both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "large")
        low2 = written(large.groupBy("u").agg(F.min("v").alias("m")), "low")
        small = large.join(low2, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        new = written(small.unionByName(low2.select("u", F.col("m").alias("v"))).distinct(), "edges")
        for old in (low, large, low2, now):
            drop_written(old)
        now, before = new, mark
        mark = _mark(now)
        if mark == before:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
