"""Variable-length edges: bounded repetition of a one-hop join.

A frontier row carries the bound columns, the vertex reached and the ids passed.
Strategies give the same rows:

* unroll - all hops in one lazy plan, a union over lengths;
* chain - all hops in one lazy plan without a union: a row is copied into one that is done and one that walks on, and outer
  joins carry both, so no hop is computed twice and no job runs;
* loop - the frontier is written after some hops and the loop ends when it is empty; properties of the bound elements stay
  behind and are joined to the finished paths;
* recursive - a recursive query in SQL (no rule on vertices, end not bound);
* doubling - paths joined with paths, log2(hi) joins (HOMO/HOMO only);
* reach - distinct end pairs per length (HOMO/HOMO, path unused, DISTINCT asked).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternspark.model import ISO, BindingSchema, Morphism
from patternspark.operators.join import bind_project, inner_vertices, may_coincide, path_edges
from patternspark.storage import written

LOOP_FROM = 4


@dataclass(frozen=True)
class Step:
    """One expansion: from a bound vertex over ``var`` to a vertex that is new, bound, or the start itself."""

    var: str
    start: str
    end: str
    labels: frozenset[str]
    inner: frozenset[str]
    low: int
    high: int
    reverse: bool = False
    #: No upper bound: under ISO paths are finite and the walk goes on to its end; otherwise ``high`` is a bound that raises.
    open: bool = False


class TooManyRows(RuntimeError):
    """A hop passed ``max_rows_per_hop``; nothing is cut silently."""


class EndlessPaths(RuntimeError):
    """A range without an upper bound still had paths at ``max_hops``, and no rule makes them finite."""


def _edge_rule(schema: BindingSchema, step: Step, rule: Morphism) -> list[Column]:
    """The next edge is not on the path nor bound elsewhere."""
    if rule.edges != ISO:
        return []
    out = [~F.array_contains(F.col("_pe"), F.col("_eid"))]
    out += [F.col("_eid") != F.col(f"`{e}`") for e, labels in schema.edges.items() if may_coincide(labels, step.labels)]
    return out + [~F.array_contains(path_edges(F.col(f"`{p}`")), F.col("_eid")) for p, s in schema.paths.items() if may_coincide(s[0], step.labels)]


def _free_vertex(schema: BindingSchema, step: Step, but: str | None) -> list[Column]:
    """``_tid`` is no bound vertex (but for ``but``) and no inner vertex of a bound path."""
    out = [F.col("_tid") != F.col(f"`{v}`") for v, labels in schema.vertices.items() if v != but and may_coincide(labels, step.inner)]
    return out + [~F.array_contains(inner_vertices(F.col(f"`{p}`")), F.col("_tid")) for p, s in schema.paths.items() if may_coincide(s[1], step.inner)]


def _all(conds: list[Column]) -> Column:
    out = F.lit(True)
    for c in conds:
        out = out & c
    return out


def _finish(level: DataFrame, schema: BindingSchema, step: Step) -> tuple[DataFrame, BindingSchema]:
    via = F.reverse("_via") if step.reverse else F.col("_via")
    ends = (F.col("_cur"), F.col(f"`{step.start}`")) if step.reverse else (F.col(f"`{step.start}`"), F.col("_cur"))
    path = F.struct(ends[0].alias("sid"), ends[1].alias("tid"), via.alias("via")).alias(step.var)
    new_end = [] if step.end in schema.vertices else [F.col("_cur").alias(step.end)]
    first, last = (step.end, step.start) if step.reverse else (step.start, step.end)
    out = BindingSchema({**schema.vertices, **({step.end: step.inner if step.low else frozenset()} if new_end else {})}, dict(schema.edges), {**schema.paths, step.var: (step.labels, step.inner, first, last)}, dict(schema.properties))
    keep = [F.col(f"`{c}`") for c in schema.columns()]
    return level.select(*keep, *new_end, path), out


def expand(df: DataFrame, schema: BindingSchema, hops: DataFrame, step: Step, rule: Morphism, strategy: str = "auto", max_rows_per_hop: int | None = None, path_used: bool = True, distinct: bool = False, hint: str | None = None, stride: int = 1) -> tuple[DataFrame, BindingSchema]:
    """Every path of ``step.low`` to ``step.high`` hops; ``hops`` has _sid, _eid, _tid in the direction walked."""
    if strategy == "auto":
        strategy = "loop" if step.high >= LOOP_FROM else "unroll"
    free = rule.vertices != ISO and rule.edges != ISO
    if step.open:
        if strategy not in ("unroll", "chain", "loop"):
            raise ValueError(f"{strategy} expansion needs an upper bound")
        strategy = "loop"
    if strategy == "loop" and schema.properties:
        return _late_properties(df, schema, hops, step, rule, max_rows_per_hop, hint, stride)
    if strategy in ("doubling", "reach") and not free:
        raise ValueError(f"{strategy} expansion needs HOMO for vertices and edges")
    if strategy == "reach" and (path_used or not distinct):
        raise ValueError("reach expansion needs an unused path and a distinct result")
    if strategy == "doubling":
        return _doubling(df, schema, hops, step)
    if strategy == "recursive":
        return _recursive(df, schema, hops, step, rule)
    closing = step.end in schema.vertices or step.end == step.start
    end_is_start = step.end == step.start
    start, end = F.col(f"`{step.start}`"), F.col(f"`{step.end}`")
    iso_v = rule.vertices == ISO
    ids = F.array().cast("array<bigint>")
    level = df.select("*", start.alias("_cur"), ids.alias("_via"), ids.alias("_pe"), ids.alias("_pv"))
    out: list[DataFrame] = []
    if step.low == 0:
        # No hop: both ends are one vertex, which vertex ISO forbids for two variables.
        here = level if end_is_start else level.where(start == end) if closing else level
        if not (iso_v and not end_is_start):
            out.append(here)
    edge_rule = _edge_rule(schema, step, rule)
    keep = [F.col(f"`{c}`") for c in schema.columns()]
    side = hops.hint(hint) if hint else hops

    def hop(level: DataFrame, k: int) -> DataFrame:
        """One more edge: the vertex reached and what the path holds then, before any rule on that vertex."""
        conds = [F.col("_cur") == F.col("_sid"), *edge_rule]
        if iso_v:
            conds.append(~F.array_contains(F.col("_pv"), F.col("_tid")))
        moved = level.join(side, _all(conds[1:]) & conds[0], "inner")
        via = ids if strategy == "reach" else F.concat("_via", F.array("_eid")) if k == 1 else F.concat("_via", F.array("_cur", "_eid"))
        edges = F.concat("_pe", F.array("_eid")) if rule.edges == ISO else F.col("_pe")
        return moved.select(*keep, "_tid", via.alias("_nv"), edges.alias("_ne"), (F.concat("_pv", F.array("_tid")) if iso_v else F.col("_pv")).alias("_np"))

    def shape(d: DataFrame) -> DataFrame:
        return d.select(*keep, F.col("_tid").alias("_cur"), F.col("_nv").alias("_via"), F.col("_ne").alias("_pe"), F.col("_np").alias("_pv"))

    def emitted(moved: DataFrame) -> DataFrame:
        d = moved.where(_all(_free_vertex(schema, step, step.end if closing else None))) if iso_v else moved
        return shape(d.where(F.col("_tid") == (start if end_is_start else end)) if closing else d)

    def onward(moved: DataFrame) -> DataFrame:
        # The vertex reached is an inner one for every longer path.
        return shape(moved.where(_all(_free_vertex(schema, step, None))) if iso_v else moved)

    if strategy == "chain":
        return _finish(_chain(level, side, step, conditions=(edge_rule, iso_v, rule.edges == ISO), keep=keep, first=(not (iso_v and not end_is_start), None if end_is_start else start == end if closing else None), emit=(_free_vertex(schema, step, step.end if closing else None) if iso_v else [], F.col("_tid") == (start if end_is_start else end) if closing else None), onward=_free_vertex(schema, step, None) if iso_v else []), schema, step)
    if strategy == "loop":
        # The hop table is filtered and projected once; each write holds the levels of ``stride`` hops.
        side = written(side, "hops")
        k = 0
        while k < step.high or (step.open and not free):
            levels = []
            last = k + stride if step.open and not free else min(step.high, k + stride)
            for j in range(k + 1, last + 1):
                levels.append(hop(level, j).withColumn("_k", F.lit(j)))
                level = onward(levels[-1].drop("_k"))
            union = levels[0]
            for d in levels[1:]:
                union = union.unionByName(d)
            held = written(union, f"hops{k + 1}")
            sizes = {r["_k"]: r["count"] for r in held.groupBy("_k").count().collect()}
            for j, n in sorted(sizes.items()):
                if max_rows_per_hop is not None and n > max_rows_per_hop:
                    raise TooManyRows(f"hop {j} of {step.var} has {n} rows, more than max_rows_per_hop={max_rows_per_hop}")
            k += len(levels)
            if k >= step.low:
                out.append(emitted(held.where(F.col("_k") >= step.low)))
            if not sizes.get(k):
                break
            level = onward(held.where(F.col("_k") == k))
        else:
            if step.open:
                raise EndlessPaths(f"{step.var} has paths of more than max_hops={step.high} hops; give an upper bound, a larger max_hops or an ISO rule")
    else:
        for k in range(1, step.high + 1):
            moved = hop(level, k)
            if k >= step.low:
                out.append(emitted(moved))
            level = onward(moved)
            if strategy == "reach":
                level = level.dropDuplicates([*schema.columns(), "_cur"])
    if not out:
        out.append(level.where("false"))
    union = out[0]
    for d in out[1:]:
        union = union.unionByName(d)
    if strategy == "reach":
        union = union.dropDuplicates([*schema.columns(), "_cur"])
    return _finish(union, schema, step)


def _late_properties(df: DataFrame, schema: BindingSchema, hops: DataFrame, step: Step, rule: Morphism, max_rows_per_hop: int | None, hint: str | None, stride: int) -> tuple[DataFrame, BindingSchema]:
    """The loop over ids alone; what the bound elements hold besides waits in the shared folder under a row number."""
    wide = written(df.withColumn("_row", F.monotonically_increasing_id()), "bound")
    narrow, ids = bind_project(wide, schema, set(), ("_row",))
    ids = BindingSchema({**ids.vertices, "_row": frozenset({"-"})}, ids.edges, ids.paths, {})
    paths, _ = expand(narrow, ids, hops, step, rule, "loop", max_rows_per_hop, hint=hint, stride=stride)
    values = wide.select("_row", *(F.col(f"`{c}`") for c in schema.properties.values()))
    _, out = _finish(df.select("*", F.lit(0).alias("_cur"), F.array().cast("array<bigint>").alias("_via")), schema, step)
    return paths.join(values, "_row").select(*(F.col(f"`{c}`") for c in out.columns())), out


def _chain(level: DataFrame, hops: DataFrame, step: Step, conditions: tuple, keep: list[Column], first: tuple, emit: tuple, onward: list[Column]) -> DataFrame:
    """All lengths in one plan: a row becomes a copy that is done (if it may end where it is) and one that walks on."""
    edge_rule, iso_v, iso_e = conditions
    done, none = F.col("_done"), F.array().cast("array<boolean>")

    def copies(ends: Column, walks: Column) -> Column:
        return F.concat(F.when(ends, F.array(F.lit(True))).otherwise(none), F.when(walks, F.array(F.lit(False))).otherwise(none))

    here = F.lit(step.low == 0 and first[0])
    rows = level.select(*keep, "_cur", "_via", "_pe", "_pv", F.explode(copies(here if first[1] is None else here & first[1], F.lit(True))).alias("_done"))
    on = _all([F.when(~done, F.col("_cur")) == F.col("_sid"), *edge_rule, *([~F.array_contains(F.col("_pv"), F.col("_tid"))] if iso_v else [])])
    for k in range(1, step.high + 1):
        ends = _all([*emit[0], *([emit[1]] if emit[1] is not None else [])]) if k >= step.low else F.lit(False)
        new = {
            "_cur": F.col("_tid"),
            "_via": F.concat("_via", F.array("_eid")) if k == 1 else F.concat("_via", F.array("_cur", "_eid")),
            "_pe": F.concat("_pe", F.array("_eid")) if iso_e else F.col("_pe"),
            "_pv": F.concat("_pv", F.array("_tid")) if iso_v else F.col("_pv"),
        }
        stay = F.when(done, F.array(F.lit(True))).when(F.col("_eid").isNull(), none).otherwise(copies(ends, _all(onward) if k < step.high else F.lit(False)))
        rows = rows.join(hops, on, "left").select(*keep, *(F.when(done, F.col(c)).otherwise(v).alias(c) for c, v in new.items()), F.explode(stay).alias("_done"))
    return rows.where("_done")


def _recursive(df: DataFrame, schema: BindingSchema, hops: DataFrame, step: Step, rule: Morphism) -> tuple[DataFrame, BindingSchema]:
    """The same walk as a recursive common table expression, without the session's limit on its rows.

    The recursion keeps every level it makes, so it ends a hop early: nothing walks on from the last hop, which is a plain join.
    """
    if rule.vertices == ISO or step.end in schema.vertices:
        raise ValueError("recursive expansion walks to a new vertex under HOMO for vertices")
    spark = df.sparkSession
    bound = ", ".join(f"`{c}`" for c in schema.columns())
    rule_sql = " AND NOT array_contains(filter(w._via, (x, i) -> i % 2 = 0), h._eid)" if rule.edges == ISO else ""
    hop = f"""SELECT {", ".join(f"w.`{c}`" for c in schema.columns())}, h._tid, CASE WHEN w._k = 0 THEN array(h._eid) ELSE concat(w._via, array(w._cur, h._eid)) END, w._k + 1
            FROM walk w JOIN {{hops}} h ON w._cur = h._sid{rule_sql}"""
    walk = spark.sql(
        f"""WITH RECURSIVE walk MAX RECURSION LEVEL {step.high + 1} AS (
            SELECT {bound}, `{step.start}` AS _cur, CAST(array() AS ARRAY<BIGINT>) AS _via, 0 AS _k FROM {{rows}}
            UNION ALL
            {hop} WHERE w._k < {step.high - 1})
        SELECT * FROM walk WHERE _k >= {step.low} UNION ALL {hop} WHERE w._k = {step.high - 1} LIMIT ALL""",
        rows=df,
        hops=hops,
    )
    others = [e for e, labels in schema.edges.items() if may_coincide(labels, step.labels)] if rule.edges == ISO else []
    for e in others:
        walk = walk.where(~F.array_contains(F.filter("_via", lambda x, i: i % 2 == 0), F.col(f"`{e}`")))
    return _finish(walk, schema, step)


def _doubling(df: DataFrame, schema: BindingSchema, hops: DataFrame, step: Step) -> tuple[DataFrame, BindingSchema]:
    """Paths of every length by joining shorter ones: length k is (k // 2) + (k - k // 2)."""
    paths = {1: hops.select("_sid", "_tid", F.array("_eid").alias("_via"))}

    def of(k: int) -> DataFrame:
        if k not in paths:
            a, b = of(k // 2), of(k - k // 2)
            right = b.select(F.col("_sid").alias("_mid"), F.col("_tid").alias("_last"), F.col("_via").alias("_rest"))
            paths[k] = a.join(right, a["_tid"] == right["_mid"]).select("_sid", F.col("_last").alias("_tid"), F.concat("_via", F.array("_mid"), "_rest").alias("_via"))
        return paths[k]

    start = F.col(f"`{step.start}`")
    closing = step.end in schema.vertices
    out = []
    for k in range(step.low, step.high + 1):
        level = df.select("*", start.alias("_cur"), F.array().cast("array<bigint>").alias("_via")) if k == 0 else df.join(of(k), start == F.col("_sid")).withColumnRenamed("_tid", "_cur").drop("_sid")
        out.append(level.where(F.col("_cur") == F.col(f"`{step.end}`")) if closing else level)
    union = out[0]
    for d in out[1:]:
        union = union.unionByName(d)
    return _finish(union, schema, step)
