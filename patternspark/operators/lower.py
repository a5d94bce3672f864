"""Plan tree to DataFrame: no job runs here but for looped expansions, which end early by design."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from patternspark.model import BindingSchema, Morphism, PropertyGraph
from patternspark.operators.expand import LOOP_FROM, Step, expand
from patternspark.operators.join import bind_filter, bind_join
from patternspark.operators.scan import edge_scan, hop_table, vertex_scan
from patternspark.plans.nodes import BindFilter, BindJoin, EdgeScan, PathExpand, Plan, VertexScan
from patternspark.query import QueryGraph


#: Below so many estimated rows an expansion is one plan; above, its levels are written.
SMALL = 5e6
#: Hop tables of at most so many bytes, by the statistics' exact count of edges (three ids each), are broadcast to a chain.
HOPS_BYTES = 16 << 20


@dataclass
class Options:
    planner: object = "greedy"
    expand: str = "auto"
    max_hops: int = 10
    morphism_check: str = "eager"
    join_hint: str | None = None
    broadcast_below: float = 50_000
    selectivity: str = "none"
    max_cross_rows: float = 1e9
    max_rows_per_hop: int | None = None
    stride: int | None = None
    stats: bool = True


#: Further operators by plan class; a new one needs only an entry here and a planner that makes it.
REGISTRY: dict[type, object] = {}


@dataclass
class Lowering:
    graph: PropertyGraph
    qg: QueryGraph
    rule: Morphism
    options: Options
    stats: object = None
    made: dict[int, tuple[DataFrame, BindingSchema]] = field(default_factory=dict)

    def run(self, node: Plan) -> tuple[DataFrame, BindingSchema]:
        if id(node) not in self.made:
            self.made[id(node)] = self._one(node)
        return self.made[id(node)]

    def _hint(self, node: Plan) -> str | None:
        """With ``join_hint='planner'`` a side whose estimate is small is broadcast; by default Spark decides from sizes."""
        if self.options.join_hint == "planner":
            return "broadcast" if node.est.rows <= self.options.broadcast_below else None
        return self.options.join_hint

    def _one(self, node: Plan) -> tuple[DataFrame, BindingSchema]:
        needed, eager = self.qg.needed, self.options.morphism_check == "eager"
        if type(node) in REGISTRY:
            return REGISTRY[type(node)](self, node)
        if isinstance(node, VertexScan):
            return vertex_scan(self.graph.store, node.qv, needed.get(node.qv.var, ()))
        if isinstance(node, EdgeScan):
            return edge_scan(self.graph.store, node.qe, needed.get(node.qe.var, ()), self.rule)
        if isinstance(node, BindJoin):
            (left, ls), (right, rs) = self.run(node.left), self.run(node.right)
            return bind_join(left, ls, right, rs, self.rule, hint=self._hint(node.right), residual=node.residual, eager=eager)
        if isinstance(node, PathExpand):
            df, schema = self.run(node.source)
            e, store = node.qe, self.graph.store
            start, end = (e.dst, e.src) if node.reverse else (e.src, e.dst)
            sources, targets = store.edge_ends(e.labels)
            step = Step(e.var, start, end, e.labels, sources | targets if sources and targets else frozenset(), *e.hops, node.reverse, e.open)
            used = not e.var.startswith("_") or len(self.qg.edges) > 1
            distinct = self.qg.ret.distinct
            strategy, hint = self.options.expand, None
            if strategy == "auto" and step.high >= LOOP_FROM and not step.open and self.options.max_rows_per_hop is None and node.est.rows < SMALL:
                strategy = "chain"
                edges = self.stats.edge_counts(e.labels)[0] * (2 if e.either else 1) if self.stats is not None else 0
                hint = "broadcast" if 0 < edges * 24 <= HOPS_BYTES else None
            return expand(df, schema, hop_table(store, e, node.reverse), step, self.rule, strategy, self.options.max_rows_per_hop, used, distinct, hint, self.options.stride or (3 if node.est.rows < SMALL else 1))
        if isinstance(node, BindFilter):
            df, schema = self.run(node.source)
            return bind_filter(df, schema, node.preds), schema
        raise TypeError(f"no operator for {type(node).__name__}")
