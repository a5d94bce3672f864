"""The matching operator: text, graph and two rules in, a lazy result out."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import replace
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.functions import compile_expr
from patternspark.functions.expressions import is_aggregate
from patternspark.lang import parse, simplify
from patternspark.lang.ast import Op, Return, Var, properties
from patternspark.model import BindingSchema, GraphSet, Morphism, PropertyGraph
from patternspark.operators.join import all_injectivity, bind_join, scope_of
from patternspark.operators.lower import Lowering, Options
from patternspark.plans import planner_named
from patternspark.plans.nodes import Plan
from patternspark.query import QueryGraph, QVertex, build, labels_read


def _stats(graph: PropertyGraph, qg: QueryGraph):
    """Statistics of the pattern's labels; the whole graph's only if an element has no label."""
    plain = [x for x in (*qg.vertices.values(), *qg.edges.values()) if not x.labels]
    implied = all(isinstance(x, QVertex) and any(e.labels and not e.hops and x.var in (e.src, e.dst) for e in qg.edges.values()) for x in plain)
    if not implied:
        return graph.stats()
    return graph.stats(set().union(*(v.labels for v in qg.vertices.values())), set().union(*(e.labels for e in qg.edges.values())))


def _bindings(graph: PropertyGraph, qg: QueryGraph, rule: Morphism, options: Options) -> tuple[DataFrame, BindingSchema, Plan, Lowering]:
    stats = _stats(graph, qg) if options.stats and options.planner != "textual" else None
    plan = planner_named(options.planner, stats, options.selectivity, options.max_cross_rows).plan(qg, graph.store)
    low = Lowering(graph, qg, rule, options, stats)
    df, schema = low.run(plan)
    if options.morphism_check == "late":
        for c in all_injectivity(schema, rule):
            df = df.where(c)
    if qg.empty:
        df = df.where("false")
    return df, schema, plan, low


def _need_whole(graph: PropertyGraph, qg: QueryGraph) -> None:
    """Elements whose ``properties()`` are read need every column of their labels."""
    store = graph.store

    def asked(e: object) -> set[str]:
        if not isinstance(e, Op):
            return set()
        own = {a.name for a in e.args if isinstance(a, Var)} if e.name == "properties()" else set()
        return own.union(*(asked(a) for a in e.args))

    for v in set().union(*(asked(e) for e in (*(e for _, e in qg.cross), *(i.expr for i in qg.ret.items), *(e for e, _ in qg.ret.order)))):
        if v in qg.vertices:
            columns = store.vertices(qg.vertices[v].labels).columns
        elif v in qg.edges and not qg.edges[v].hops:
            columns = store.edges(qg.edges[v].labels).columns
        else:
            continue
        qg.needed.setdefault(v, set()).update(c for c in columns if c not in ("id", "sid", "tid", "label"))


def match(graph: PropertyGraph, text: str, rule: Morphism, params: Mapping[str, object], **options) -> MatchResult:
    own = Options(**options)
    qg = build(simplify(parse(text)), params, own.max_hops)
    _need_whole(graph, qg)
    return MatchResult(graph, qg, rule, own)


def _whole(graph: PropertyGraph, qg: QueryGraph, rule: Morphism, own: Options) -> tuple[DataFrame, BindingSchema, Plan, Lowering]:
    df, schema, plan, low = _bindings(graph, qg, rule, own)
    for positive, sub, _ in qg.exists:
        inner, inner_schema, _, _ = _bindings(graph, sub, rule, own)
        df, schema = bind_join(df, schema, inner, inner_schema, rule, "left_semi" if positive else "left_anti", eager=False)
    for sub, _ in qg.optional:
        inner, inner_schema, _, _ = _bindings(graph, sub, rule, own)
        df, schema = bind_join(df, schema, inner, inner_schema, rule, "left")
    return df, schema, plan, low


class MatchResult:
    """The matches of a pattern; nothing is planned or run before something is asked of it."""

    def __init__(self, graph: PropertyGraph, qg: QueryGraph, rule: Morphism, options: Options):
        self.graph, self.qg, self.rule, self.options = graph, qg, rule, options

    @cached_property
    def _built(self) -> tuple[DataFrame, BindingSchema, Plan, Lowering]:
        return _whole(self.graph, self.qg, self.rule, self.options)

    @property
    def df(self) -> DataFrame:
        return self._built[0]

    @property
    def schema(self) -> BindingSchema:
        return self._built[1]

    @property
    def plan(self) -> Plan:
        return self._built[2]

    @property
    def low(self) -> Lowering:
        return self._built[3]

    # Tables

    def bindings(self) -> DataFrame:
        """One row a match: a BIGINT column for each vertex and edge variable, a path struct for each path."""
        return self.df.select(*(f"`{v}`" for v in (*self.schema.vertices, *self.schema.edges, *self.schema.paths)))

    def table(self) -> DataFrame:
        """The RETURN clause as a table: items, grouping, DISTINCT, ORDER BY, SKIP, LIMIT."""
        ret, scope = self.qg.ret, scope_of(self.df, self.schema)
        if ret.everything:
            out = self.df.select(*(f"`{v}`" for v in self.qg.named if v in self.df.columns))
        else:
            cols = [(compile_expr(i.expr, scope).alias(i.name), is_aggregate(i.expr)) for i in ret.items]
            if any(agg for _, agg in cols):
                keys = [c for c, agg in cols if not agg]
                grouped = self.df.groupBy(*keys) if keys else self.df.groupBy()
                out = grouped.agg(*(c for c, agg in cols if agg)).select(*(f"`{i.name}`" for i in ret.items))
            elif ret.order:
                order = self._order(scope)
                out = self.df.select("*", *(c for c, _ in cols)).orderBy(*order) if not ret.distinct else None
                names = [f"`{i.name}`" for i in ret.items]
                out = out.select(*names) if out is not None else self.df.select(*(c for c, _ in cols)).distinct().orderBy(*self._order_by_name())
            else:
                out = self.df.select(*(c for c, _ in cols))
        if ret.distinct and not ret.order:
            out = out.distinct()
        if ret.order and any(is_aggregate(i.expr) for i in ret.items):
            out = out.orderBy(*self._order_by_name())
        if ret.skip:
            out = out.offset(ret.skip)
        return out if ret.limit is None else out.limit(ret.limit)

    def _names(self) -> dict[object, str]:
        return {i.expr: i.name for i in self.qg.ret.items}

    def _order(self, scope) -> list:
        own = {i.name: i.expr for i in self.qg.ret.items}
        cols = [(compile_expr(own[e.name] if isinstance(e, Var) and e.name in own else e, scope), up) for e, up in self.qg.ret.order]
        return [c.asc_nulls_last() if up else c.desc_nulls_last() for c, up in cols]

    def _order_by_name(self) -> list:
        names = self._names()
        cols = [(F.col(f"`{e.name if isinstance(e, Var) else names[e]}`"), up) for e, up in self.qg.ret.order]
        return [c.asc_nulls_last() if up else c.desc_nulls_last() for c, up in cols]

    def to_view(self, name: str) -> DataFrame:
        out = self.table()
        out.createOrReplaceTempView(name)
        return out

    # Counts

    def count_frame(self) -> DataFrame:
        """The number of matches; what only RETURN reads is not fetched, so endpoints that labels vouch for are not scanned."""
        needed: dict[str, set[str]] = {}
        for _, e in self.qg.cross:
            for v, k in properties(e):
                needed.setdefault(v, set()).add(k)
            for v in labels_read(e):
                needed.setdefault(v, set()).add("label")
        df = _whole(self.graph, replace(self.qg, needed=needed, ret=Return(True)), self.rule, self.options)[0]
        return df.agg(F.count(F.lit(1)).alias("matches"))

    def count(self) -> int:
        return self.count_frame().first()[0]

    def element_sets(self) -> DataFrame:
        """Distinct sub-graphs: mappings onto the same vertices and edges are one."""
        v = [F.array(F.col(f"`{x}`")) for x in self.schema.vertices]
        e = [F.array(F.col(f"`{x}`")) for x in self.schema.edges]
        pv = [F.filter(F.col(f"`{p}`.via"), lambda x, i: i % 2 == 1) for p in self.schema.paths]
        pe = [F.filter(F.col(f"`{p}`.via"), lambda x, i: i % 2 == 0) for p in self.schema.paths]
        none = [F.array().cast("array<bigint>")]
        return self.df.select(F.array_sort(F.array_distinct(F.concat(*(v + pv)))).alias("vertex_ids"), F.array_sort(F.array_distinct(F.concat(*(e + pe or none)))).alias("edge_ids")).distinct()

    def count_subgraphs(self) -> int:
        return self.element_sets().count()

    # Graphs

    def heads(self) -> DataFrame:
        """id, label, props: a head for each match, its bindings as properties.

        The id is a 62-bit hash of the bound ids above those of stored graphs: equal on every run, without a global order.
        """
        names = [*self.schema.vertices, *self.schema.edges]
        key = [F.col(f"`{v}`") for v in names] + [F.to_json(F.col(f"`{p}`")) for p in self.schema.paths]
        graph_id = (F.xxhash64(*key).bitwiseAND(F.lit((1 << 62) - 1)) + F.lit(1 << 62)).alias("id")
        pairs = []
        for v in names:
            pairs += [F.lit(v), F.col(f"`{v}`").cast("string")]
        for p in self.schema.paths:
            pairs += [F.lit(p), F.to_json(F.col(f"`{p}`"))]
        for (v, k), c in self.schema.properties.items():
            pairs += [F.lit(f"{v}.{k}"), F.col(f"`{c}`").cast("string")]
        return self.df.select(graph_id, F.lit("match").alias("label"), F.create_map(*pairs).alias("props"), *(F.col(f"`{v}`") for v in (*names, *self.schema.paths)))

    def membership(self) -> DataFrame:
        """(graph_id, kind, id): the vertices and edges of each result graph."""
        h = self.heads()
        v = [F.array(F.col(f"`{x}`")) for x in self.schema.vertices] + [F.filter(F.col(f"`{p}`.via"), lambda x, i: i % 2 == 1) for p in self.schema.paths]
        e = [F.array(F.col(f"`{x}`")) for x in self.schema.edges] + [F.filter(F.col(f"`{p}`.via"), lambda x, i: i % 2 == 0) for p in self.schema.paths]
        none = F.array().cast("array<bigint>")
        rows = h.select(F.col("id").alias("graph_id"), F.array_distinct(F.concat(*v)).alias("vs"), F.array_distinct(F.concat(*e) if e else none).alias("es"))
        return rows.select("graph_id", F.lit("vertex").alias("kind"), F.explode("vs").alias("id")).unionByName(rows.select("graph_id", F.lit("edge").alias("kind"), F.explode("es").alias("id")))

    def as_graphs(self) -> GraphSet:
        """The result as a set of graphs: new heads, and the member elements with old and new memberships."""
        heads = self.heads().select("id", "label", "props")
        store, old = self.graph.store, F.array(F.lit(self.graph.head_id).cast("bigint"))
        members = self.membership()
        v_labels = set().union(*(s or set(store.vertex_labels) for s in self.schema.vertices.values()), *(s[1] or set(store.vertex_labels) for s in self.schema.paths.values()))
        e_labels = set().union(*(s or set(store.edge_labels) for s in self.schema.edges.values()), *(s[0] or set(store.edge_labels) for s in self.schema.paths.values())) if self.schema.edges or self.schema.paths else set()

        def elements(kind: str, table: DataFrame) -> DataFrame:
            own = members.where(F.col("kind") == kind).groupBy("id").agg(F.sort_array(F.collect_set("graph_id")).alias("_new"))
            return table.join(own, "id").withColumn("graph_ids", F.concat(old, "_new")).drop("_new")

        edges = store.edges(e_labels) if e_labels else store.edges(["-"])
        return GraphSet(heads, elements("vertex", store.vertices(v_labels)), elements("edge", edges))

    def within_graphs(self) -> DataFrame:
        """graph_id and bindings, for a store whose tables carry ``graph_ids``: a match must lie in one graph as a whole.

        Ask for this before anything else of the result: the memberships are read with the elements.
        """
        if any(e.hops for e in self.qg.edges.values()):
            raise ValueError("matching within graphs takes edges of fixed length")
        names = [*self.qg.vertices, *self.qg.edges]
        for v in names:
            self.qg.needed.setdefault(v, set()).add("graph_ids")
        common = None
        for v in names:
            own = F.col(f"`{self.schema.properties[v, 'graph_ids']}`")
            common = own if common is None else F.array_intersect(common, own)
        return self.df.withColumn("_graphs", common).where(F.size("_graphs") > 0).select(F.explode("_graphs").alias("graph_id"), *(f"`{v}`" for v in names))

    # Plans

    def explain(self, analyze: bool = False) -> str:
        """The plan as text; with ``analyze`` each node's rows are counted beside its estimate."""
        return self.plan.explain(self.node_rows() if analyze else None)

    def node_rows(self) -> dict[int, int]:
        return {id(n): self.low.run(n)[0].count() for n in self.plan.walk()}


__all__ = ["MatchResult", "match"]
