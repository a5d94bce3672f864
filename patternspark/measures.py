"""Cost and accuracy measures: time, speed-up, growth, selectivity, node rows, q-error, row bytes, skew."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.match import MatchResult


def timed(work: Callable[[], object], reps: int = 5, spark: SparkSession | None = None) -> tuple[float, object]:
    """Mean wall time of ``reps`` runs (load, match, count) and the last result."""
    took, out = [], None
    for _ in range(reps):
        if spark is not None:
            spark.catalog.clearCache()
        began = time.perf_counter()
        out = work()
        took.append(time.perf_counter() - began)
    return statistics.mean(took), out


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Relative to the smallest number of workers."""
    base = seconds[min(seconds)]
    return {w: base / s for w, s in seconds.items()}


def volume_growth(small_s: float, large_s: float) -> float:
    return large_s / small_s


def q_error(estimate: float, actual: float) -> float:
    e, a = max(estimate, 1.0), max(float(actual), 1.0)
    return max(e / a, a / e)


def node_rows(result: MatchResult) -> DataFrame:
    """node, estimate, actual, q_error of each plan node."""
    rows = result.node_rows()
    data = [(k, n.title(), float(n.est.rows), rows[id(n)], q_error(n.est.rows, rows[id(n)])) for k, n in enumerate(result.plan.walk())]
    return result.graph.store.spark.createDataFrame(data, "position int, node string, estimate double, actual bigint, q_error double")


def packed_bytes(packed: DataFrame) -> DataFrame:
    """Mean bytes of a packed binding row."""
    return packed.agg(F.avg(F.length("id_data") + F.length("path_data") + F.length("prop_data")).alias("bytes"))


def native_bytes(df: DataFrame) -> int:
    """Bytes of a row in Spark's own form without its variable tail: a null bitset and 8 bytes a field."""
    n = len(df.columns)
    return 8 * ((n + 63) // 64) + 8 * n


def skew(df: DataFrame) -> DataFrame:
    """Rows by partition: the largest, the median and their ratio."""
    per = df.groupBy(F.spark_partition_id().alias("p")).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.max("n").alias("largest"), F.median("n").alias("median")).withColumn("ratio", F.col("largest") / F.col("median"))


def graph_size(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    return vertices.agg(F.count(F.lit(1)).alias("vertices")).join(edges.agg(F.count(F.lit(1)).alias("edges")))
