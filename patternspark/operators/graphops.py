"""Operators on graphs around matching: sub-graph, transformation, grouping, set operations, aggregation, selection."""

from __future__ import annotations

from collections.abc import Callable, Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternspark.model import GraphSet


def _no_dangling(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    ids = vertices.select(F.col("id").alias("_v"))
    return edges.join(ids, edges["sid"] == ids["_v"], "left_semi").join(ids, F.col("tid") == ids["_v"], "left_semi")


def subgraph(vertices: DataFrame, edges: DataFrame, v_pred: Column | str = "true", e_pred: Column | str = "true") -> tuple[DataFrame, DataFrame]:
    """Vertices and edges that pass; an edge also needs both ends."""
    kept = vertices.where(v_pred)
    return kept, _no_dangling(kept, edges.where(e_pred))


def transform(table: DataFrame, changes: Mapping[str, Column]) -> DataFrame:
    return table.withColumns(dict(changes))


def group_by(vertices: DataFrame, edges: DataFrame, v_keys: Sequence[str], e_keys: Sequence[str] = (), v_aggs: Sequence[Column] = (), e_aggs: Sequence[Column] = ()) -> tuple[DataFrame, DataFrame]:
    """Summary graph: a super-vertex for each key, a super-edge for each pair of super-vertices and edge key, with counts.

    Super-vertex ids are the least member id, so they need no numbering.
    """
    supers = vertices.groupBy(*v_keys).agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("n"), *v_aggs)
    if v_keys:
        right = supers.select(*(F.col(k).alias(f"_{k}") for k in v_keys), F.col("id").alias("super"))
        on = [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in v_keys]
        cond = on[0]
        for c in on[1:]:
            cond = cond & c
        member = vertices.select("id", *v_keys).join(right, cond).select("id", "super")
    else:
        member = vertices.select("id").join(supers.select(F.col("id").alias("super")))
    s, t = member.select(F.col("id").alias("sid"), F.col("super").alias("s")), member.select(F.col("id").alias("tid"), F.col("super").alias("t"))
    keyed = edges.join(s, "sid").join(t, "tid")
    e = keyed.groupBy("s", "t", *e_keys).agg(F.count(F.lit(1)).alias("n"), *e_aggs)
    return supers, e.withColumnsRenamed({"s": "sid", "t": "tid"})


def combine(a: tuple[DataFrame, DataFrame], b: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
    return tuple(x.unionByName(y, allowMissingColumns=True).dropDuplicates(["id"]) for x, y in zip(a, b, strict=True))


def overlap(a: tuple[DataFrame, DataFrame], b: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
    return tuple(x.join(y.select("id"), "id", "left_semi") for x, y in zip(a, b, strict=True))


def exclude(a: tuple[DataFrame, DataFrame], b: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
    vertices = a[0].join(b[0].select("id"), "id", "left_anti")
    return vertices, _no_dangling(vertices, a[1].join(b[1].select("id"), "id", "left_anti"))


def _members(table: DataFrame, heads: DataFrame) -> DataFrame:
    """Elements with the memberships in ``heads`` only; elements of none go."""
    own = table.withColumn("_g", F.explode("graph_ids")).join(heads.select(F.col("id").alias("_h")), F.col("_g") == F.col("_h"), "left_semi")
    return own.groupBy("id").agg(F.sort_array(F.collect_set("_g")).alias("_ids")).join(table.drop("graph_ids"), "id").withColumnRenamed("_ids", "graph_ids")


def _with_heads(gs: GraphSet, heads: DataFrame) -> GraphSet:
    return GraphSet(heads, _members(gs.vertices, heads), _members(gs.edges, heads))


def set_union(a: GraphSet, b: GraphSet) -> GraphSet:
    def both(x: DataFrame, y: DataFrame) -> DataFrame:
        every = x.unionByName(y, allowMissingColumns=True)
        ids = every.groupBy("id").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("graph_ids")))).alias("graph_ids"))
        return every.drop("graph_ids").dropDuplicates(["id"]).join(ids, "id")

    return GraphSet(a.heads.unionByName(b.heads).dropDuplicates(["id"]), both(a.vertices, b.vertices), both(a.edges, b.edges))


def set_intersect(a: GraphSet, b: GraphSet) -> GraphSet:
    return _with_heads(a, a.heads.join(b.heads.select("id"), "id", "left_semi"))


def set_difference(a: GraphSet, b: GraphSet) -> GraphSet:
    return _with_heads(a, a.heads.join(b.heads.select("id"), "id", "left_anti"))


def aggregate_head(heads: DataFrame, name: str, table: DataFrame, value: Column) -> DataFrame:
    """A property of the head computed over the elements of each graph (one row when all are of one graph)."""
    if "graph_ids" in table.columns:
        own = table.withColumn("_g", F.explode("graph_ids")).groupBy("_g").agg(value.alias(name))
        return heads.join(own, heads["id"] == own["_g"], "left").drop("_g")
    return heads.join(table.agg(value.alias(name)))


def select_graphs(gs: GraphSet, pred: Column | str) -> GraphSet:
    return _with_heads(gs, gs.heads.where(pred))


def limit_graphs(gs: GraphSet, n: int) -> GraphSet:
    return _with_heads(gs, gs.heads.orderBy("id").limit(n))


def sort_heads(gs: GraphSet, *by: Column | str) -> DataFrame:
    return gs.heads.orderBy(*by)


def distinct_by_elements(gs: GraphSet) -> GraphSet:
    """Of graphs with the same members the one of the least id stays."""
    sets = gs.bridge().groupBy("graph_id").agg(F.sort_array(F.collect_set(F.struct("kind", "id"))).alias("m"))
    kept = sets.groupBy("m").agg(F.min("graph_id").alias("id")).select("id")
    return _with_heads(gs, gs.heads.join(kept, "id", "left_semi"))


def apply_to_graphs(gs: GraphSet, work: Callable[[GraphSet], GraphSet]) -> GraphSet:
    return work(gs)
