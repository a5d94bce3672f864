"""Joins of binding tables, with the injectivity rules as part of the join condition."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternspark.functions import Scope, compile_expr
from patternspark.lang.ast import Expr
from patternspark.model import ISO, BindingSchema, Morphism


def inner_vertices(path: Column) -> Column:
    return F.filter(path["via"], lambda x, i: i % 2 == 1)


def path_edges(path: Column) -> Column:
    return F.filter(path["via"], lambda x, i: i % 2 == 0)


def may_coincide(a: frozenset[str], b: frozenset[str]) -> bool:
    """Elements of disjoint label sets cannot be one; an empty set stands for any label."""
    return not a or not b or bool(a & b)


def injectivity(left: BindingSchema, right: BindingSchema, rule: Morphism, name_l=F.col, name_r=F.col) -> list[Column]:
    """Conditions between elements bound only on the left and only on the right; pairs within a side were checked there."""
    lv, rv = {k: s for k, s in left.vertices.items() if k not in right.vertices}, {k: s for k, s in right.vertices.items() if k not in left.vertices}
    le, re_ = {k: s for k, s in left.edges.items() if k not in right.edges}, {k: s for k, s in right.edges.items() if k not in left.edges}
    lp, rp = {k: s for k, s in left.paths.items() if k not in right.paths}, {k: s for k, s in right.paths.items() if k not in left.paths}
    out: list[Column] = []
    if rule.vertices == ISO:
        out += [name_l(a) != name_r(b) for (a, x), (b, y) in product(lv.items(), rv.items()) if may_coincide(x, y)]
        out += [~F.array_contains(inner_vertices(name_l(p)), name_r(w)) for (p, s), (w, y) in product(lp.items(), rv.items()) if may_coincide(s[1], y)]
        out += [~F.array_contains(inner_vertices(name_r(p)), name_l(w)) for (p, s), (w, y) in product(rp.items(), lv.items()) if may_coincide(s[1], y)]
        out += [~F.arrays_overlap(inner_vertices(name_l(p)), inner_vertices(name_r(q))) for (p, s), (q, t) in product(lp.items(), rp.items()) if may_coincide(s[1], t[1])]
    if rule.edges == ISO:
        out += [name_l(a) != name_r(b) for (a, x), (b, y) in product(le.items(), re_.items()) if may_coincide(x, y)]
        out += [~F.array_contains(path_edges(name_l(p)), name_r(e)) for (p, s), (e, y) in product(lp.items(), re_.items()) if may_coincide(s[0], y)]
        out += [~F.array_contains(path_edges(name_r(p)), name_l(e)) for (p, s), (e, y) in product(rp.items(), le.items()) if may_coincide(s[0], y)]
        out += [~F.arrays_overlap(path_edges(name_l(p)), path_edges(name_r(q))) for (p, s), (q, t) in product(lp.items(), rp.items()) if may_coincide(s[0], t[0])]
    return out


def all_injectivity(schema: BindingSchema, rule: Morphism) -> list[Column]:
    """The checks of a whole binding, for placing them after the last join instead of in each."""
    parts = [BindingSchema({k: s}) for k, s in schema.vertices.items()] + [BindingSchema({}, {k: s}) for k, s in schema.edges.items()] + [BindingSchema({}, {}, {k: s}) for k, s in schema.paths.items()]
    out = []
    for k, a in enumerate(parts):
        for b in parts[k + 1 :]:
            if a.paths or b.paths:
                ends = {x for s in (*a.paths.values(), *b.paths.values()) for x in s[2:]}
                if rule.vertices == ISO and (set(a.vertices) | set(b.vertices)) & ends:
                    continue
            out += injectivity(a, b, rule)
    return out


def scope_of(df: DataFrame, schema: BindingSchema) -> Scope:
    return Scope({*schema.vertices, *schema.edges}, set(schema.paths), dict(schema.properties), {f.name: f.dataType for f in df.schema.fields})


def bind_join(l: DataFrame, ls: BindingSchema, r: DataFrame, rs: BindingSchema, rule: Morphism, how: str = "inner", hint: str | None = None, residual: list[Expr] = (), extra: list[Column] = (), eager: bool = True) -> tuple[DataFrame, BindingSchema]:  # noqa: E741
    """Join on all shared variables; morphism and residual predicates run inside the join."""
    shared = [v for v in (*ls.vertices, *ls.edges, *ls.paths) if v in rs.variables]
    clash = [c for c in r.columns if c in l.columns]
    right = r.select(*(F.col(f"`{c}`").alias(f"_r_{c}" if c in clash else c) for c in r.columns))
    if hint:
        right = right.hint(hint)
    conds = [F.col(f"`{v}`") == F.col(f"`_r_{v}`") for v in shared]
    if eager:
        conds += injectivity(ls, rs, rule, name_r=lambda n: F.col(f"`_r_{n}`" if n in clash else f"`{n}`"), name_l=lambda n: F.col(f"`{n}`"))
    both = ls.merged(rs)
    if residual:
        types = {f.name: f.dataType for f in (*l.schema.fields, *r.schema.fields)}
        scope = Scope({*both.vertices, *both.edges}, set(both.paths), dict(both.properties), types)
        conds += [compile_expr(e, scope) for e in residual]
    conds += list(extra)
    if not conds:
        return l.crossJoin(right), both
    on = conds[0]
    for c in conds[1:]:
        on = on & c
    out = l.join(right, on, how)
    if how in ("left_semi", "left_anti"):
        return out, ls
    return out.drop(*(f"_r_{c}" for c in clash)), both


def bind_filter(df: DataFrame, schema: BindingSchema, preds: list[Expr]) -> DataFrame:
    """Predicates over several elements of a binding."""
    scope = scope_of(df, schema)
    for p in preds:
        df = df.where(compile_expr(p, scope))
    return df


def bind_project(df: DataFrame, schema: BindingSchema, keep: set[tuple[str, str]], extra: tuple[str, ...] = ()) -> tuple[DataFrame, BindingSchema]:
    """Drop properties that nothing reads later; ``extra`` columns stay."""
    props = {k: c for k, c in schema.properties.items() if k in keep}
    out = BindingSchema(schema.vertices, schema.edges, schema.paths, props)
    return df.select(*(f"`{c}`" for c in out.columns()), *extra), out


def value_join(l: DataFrame, ls: BindingSchema, r: DataFrame, rs: BindingSchema, pairs: list[Expr], rule: Morphism, eager: bool = True) -> tuple[DataFrame, BindingSchema]:  # noqa: E741
    """Join two sub-patterns on equal property values; NULL never joins."""
    return bind_join(l, ls, r, rs, rule, residual=pairs, eager=eager)


def salted_join(l: DataFrame, r: DataFrame, key_l: str, key_r: str, hubs: DataFrame, salts: int = 16) -> DataFrame:
    """Equi-join that spreads hub keys: rows of a hub take a random salt on the left and all salts on the right.

    ``hubs`` (column ``hub``) comes from the degree statistics; its join is with that short list only.
    """
    mark = hubs.select(F.col("hub"), F.lit(True).alias("_hub"))
    left = l.join(mark, l[key_l] == mark["hub"], "left").withColumn("_salt", F.when(F.col("_hub"), F.pmod(F.xxhash64(*l.columns), F.lit(salts)).cast("int")).otherwise(0)).drop("hub", "_hub")
    right = r.join(mark, r[key_r] == mark["hub"], "left").withColumn("_rsalt", F.explode(F.when(F.col("_hub"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0))))).drop("hub", "_hub")
    return left.join(right, (left[key_l] == right[key_r]) & (F.col("_salt") == F.col("_rsalt"))).drop("_salt", "_rsalt")
