"""Relational helpers of lowered plans: factorised counts, neighbours by rank, windows, path steps, set operations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from patternspark.model import Store


def star_count(store: Store, centre: str, arms: Sequence[tuple[Sequence[str], str]]) -> DataFrame:
    """Matches of a star without building them: counts of each arm by centre, multiplied and summed.

    ``arms`` are (edge labels, end at the centre: sid or tid). Valid under HOMO for vertices and when no two arms can
    take one edge.
    """
    counts = None
    for k, (labels, end) in enumerate(arms):
        own = store.edges(labels, ()).groupBy(F.col(end).alias(centre)).agg(F.count(F.lit(1)).alias(f"n{k}"))
        counts = own if counts is None else counts.join(own, centre)
    product = F.col("n0")
    for k in range(1, len(arms)):
        product = product * F.col(f"n{k}")
    return counts.agg(F.coalesce(F.sum(product), F.lit(0)).cast("bigint").alias("matches"))


def top_neighbours(edges: DataFrame, k: int, by: Column) -> DataFrame:
    """The first k edges of each source; Spark limits each task's share before the exchange."""
    return edges.withColumn("rank", F.row_number().over(Window.partitionBy("sid").orderBy(by, "id"))).where(F.col("rank") <= k)


def windowed(df: DataFrame, keys: Sequence[str], order: Sequence[Column | str], funcs: dict[str, Column], frame: tuple[int, int] | None = None) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*order)
    w = w.rowsBetween(*frame) if frame else w
    return df.withColumns({name: f.over(w) for name, f in funcs.items()})


def path_steps(df: DataFrame, path: str) -> DataFrame:
    """One row a hop: position, edge, vertex reached."""
    p = F.col(f"`{path}`")
    edges = F.filter(p["via"], lambda x, i: i % 2 == 0)
    reached = F.concat(F.filter(p["via"], lambda x, i: i % 2 == 1), F.array(p["tid"]))
    return df.select("*", F.posexplode(F.arrays_zip(edges.alias("edge"), reached.alias("vertex"))).alias("position", "_step")).select("*", F.col("_step.edge").alias("edge"), F.col("_step.vertex").alias("vertex")).drop("_step")


def union_all(dfs: Sequence[DataFrame]) -> DataFrame:
    out = dfs[0]
    for d in dfs[1:]:
        out = out.unionByName(d, allowMissingColumns=True)
    return out


def set_op(left: DataFrame, right: DataFrame, kind: str) -> DataFrame:
    return {"union": lambda: left.union(right).distinct(), "intersect": lambda: left.intersect(right), "except": lambda: left.subtract(right)}[kind]()


def hop_histogram(paths: DataFrame, path: str) -> DataFrame:
    """(hops, n) of an expansion."""
    via = F.col(f"`{path}`.via")
    hops = F.when(F.size(via) == 0, 0).otherwise(((F.size(via) + 1) / 2).cast("int"))
    return paths.groupBy(hops.alias("hops")).agg(F.count(F.lit(1)).alias("n"))
