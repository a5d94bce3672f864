"""Leaves of a plan: filter an element's table by its own predicates, keep what is read later, bind the variable.

All three are one lazy chain that Spark fuses into a single stage over the
Parquet scan, with the filter pushed down and only the kept columns read.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.functions import Scope, compile_expr
from patternspark.lang.ast import Expr, properties
from patternspark.model import ISO, BindingSchema, Morphism, Store
from patternspark.query import QEdge, QVertex


def column(var: str, key: str) -> str:
    return f"{var}__{key}"


def element_scope(df: DataFrame, var: str) -> Scope:
    """Names of a raw element table: its columns are the element's properties."""
    return Scope({var}, set(), {(var, c): c for c in df.columns}, {f.name: f.dataType for f in df.schema.fields})


def _filtered(df: DataFrame, var: str, preds: list[Expr]) -> DataFrame:
    scope = element_scope(df, var)
    for p in preds:
        df = df.where(compile_expr(p, scope))
    return df


def _reads(preds: list[Expr], keep: Iterable[str]) -> set[str]:
    return {k for p in preds for _, k in properties(p)} | set(keep)


def _kept(df: DataFrame, var: str, keep: Iterable[str]) -> list:
    return [(F.col(f"`{k}`") if k in df.columns else F.lit(None).cast("string")).alias(column(var, k)) for k in sorted(keep)]


def vertex_scan(store: Store, qv: QVertex, keep: Iterable[str] = ()) -> tuple[DataFrame, BindingSchema]:
    df = _filtered(store.vertices(qv.labels, _reads(qv.preds, keep)), qv.var, qv.preds)
    schema = BindingSchema({qv.var: qv.labels}, properties={(qv.var, k): column(qv.var, k) for k in keep})
    return df.select(F.col("id").alias(qv.var), *_kept(df, qv.var, keep)), schema


def oriented(df: DataFrame, either: bool) -> DataFrame:
    """Both directions of an edge table when the pattern gives none; a loop stays one row."""
    if not either:
        return df
    return df.unionByName(df.where("sid <> tid").withColumns({"sid": F.col("tid"), "tid": F.col("sid")}))


def edge_scan(store: Store, qe: QEdge, keep: Iterable[str] = (), morphism: Morphism = Morphism()) -> tuple[DataFrame, BindingSchema]:
    """Binds source, edge and target; a pattern loop keeps loops only, vertex ISO between two variables drops them."""
    df = oriented(_filtered(store.edges(qe.labels, _reads(qe.preds, keep)), qe.var, qe.preds), qe.either)
    sources, targets = store.edge_ends(qe.labels)
    if qe.either:
        sources = targets = sources | targets if sources and targets else frozenset()
    if qe.src == qe.dst:
        df, ends = df.where("sid = tid"), [F.col("sid").alias(qe.src)]
    else:
        df = df.where("sid <> tid") if morphism.vertices == ISO and (not sources or sources & targets) else df
        ends = [F.col("sid").alias(qe.src), F.col("tid").alias(qe.dst)]
    schema = BindingSchema({qe.src: sources, qe.dst: targets}, {qe.var: qe.labels}, properties={(qe.var, k): column(qe.var, k) for k in keep})
    return df.select(*ends, F.col("id").alias(qe.var), *_kept(df, qe.var, keep)), schema


def hop_table(store: Store, qe: QEdge, reverse: bool = False) -> DataFrame:
    """(sid, eid, tid) of one hop of a variable-length edge; every hop meets the edge's own predicates."""
    df = oriented(_filtered(store.edges(qe.labels, _reads(qe.preds, ())), qe.var, qe.preds), qe.either)
    a, b = ("tid", "sid") if reverse else ("sid", "tid")
    return df.select(F.col(a).alias("_sid"), F.col("id").alias("_eid"), F.col(b).alias("_tid"))


def staged_vertex_scan(store: Store, qv: QVertex, keep: Iterable[str] = ()) -> DataFrame:
    """The same leaf as three separate passes through Python batches: kept only to be measured against the fused one."""
    df = _filtered(store.vertices(qv.labels, _reads(qv.preds, keep)), qv.var, qv.preds)
    same = lambda batches: batches
    staged = df.mapInArrow(same, df.schema)
    projected = staged.select("id", *[k for k in sorted(keep) if k in df.columns])
    projected = projected.mapInArrow(same, projected.schema)
    bound = projected.select(F.col("id").alias(qv.var), *_kept(projected, qv.var, keep))
    return bound.mapInArrow(same, bound.schema)
