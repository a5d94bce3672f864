"""Query graph: elements with their own predicates, predicates over several elements, properties needed later."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field, replace

from patternspark.lang.ast import Edge, Exists, Expr, HasLabel, Lit, Node, Op, Param, Prop, Query, Return, Var, properties, variables
from patternspark.lang.parser import PatternError
from patternspark.lang.simplify import conjuncts, contradictory


@dataclass
class QVertex:
    var: str
    labels: frozenset[str] = frozenset()
    preds: list[Expr] = field(default_factory=list)


@dataclass
class QEdge:
    var: str
    src: str
    dst: str
    labels: frozenset[str] = frozenset()
    either: bool = False
    hops: tuple[int, int] | None = None
    preds: list[Expr] = field(default_factory=list)
    #: The range has no upper bound; ``hops`` then ends at ``max_hops``, for estimates and as a bound where no rule ends the walk.
    open: bool = False


@dataclass
class QueryGraph:
    vertices: dict[str, QVertex]
    edges: dict[str, QEdge]
    cross: list[tuple[frozenset[str], Expr]]
    exists: list[tuple[bool, "QueryGraph", frozenset[str]]]
    optional: list[tuple["QueryGraph", frozenset[str]]]
    ret: Return
    needed: dict[str, set[str]]
    empty: bool = False

    @property
    def named(self) -> list[str]:
        return [v for v in (*self.vertices, *self.edges) if not v.startswith("_")]


def substitute(e: Expr, params: Mapping[str, object]) -> Expr:
    """Parameters become literals of the tree; they never pass through text."""
    if isinstance(e, Param):
        if e.name not in params:
            raise PatternError(f"parameter ${e.name} has no value", 0)
        return Lit(params[e.name])
    return Op(e.name, tuple(substitute(a, params) for a in e.args)) if isinstance(e, Op) else e


class _Builder:
    def __init__(self, params: Mapping[str, object], max_hops: int, outer: QueryGraph | None = None, prefix: str = "_"):
        self.params, self.max_hops, self.prefix, self.n = params, max_hops, prefix, 0
        self.vertices: dict[str, QVertex] = {}
        self.edges: dict[str, QEdge] = {}
        self.outer = outer

    def fresh(self, kind: str) -> str:
        self.n += 1
        return f"{self.prefix}{kind}{self.n}"

    def path(self, path: tuple[Node | Edge, ...]) -> None:
        ends = [self.node(x) if isinstance(x, Node) else "" for x in path]
        for k, x in enumerate(path):
            if isinstance(x, Edge):
                self.edge(x, ends[k - 1], ends[k + 1])

    def node(self, n: Node) -> str:
        var = n.var or self.fresh("v")
        if var in self.edges:
            raise PatternError(f"{var} is an edge already", n.at)
        own = self.vertices.setdefault(var, QVertex(var))
        labels = frozenset(n.labels)
        if labels:
            if own.labels and not own.labels & labels:
                own.preds.append(Lit(False))
            own.labels = own.labels & labels if own.labels else labels
        own.preds += [Op("=", (Prop(var, k), substitute(v, self.params))) for k, v in n.props]
        return var

    def edge(self, e: Edge, left: str, right: str) -> None:
        var = e.var or self.fresh("e")
        if var in self.edges or var in self.vertices:
            raise PatternError(f"{var} is bound twice", e.at)
        src, dst = (right, left) if e.direction == "in" else (left, right)
        hops = None if e.hops is None else (e.hops[0], self.max_hops if e.hops[1] is None else e.hops[1])
        self.edges[var] = QEdge(var, src, dst, frozenset(e.labels), e.direction == "either", hops, [Op("=", (Prop(var, k), substitute(v, self.params))) for k, v in e.props], e.hops is not None and e.hops[1] is None)


def build(q: Query, params: Mapping[str, object] | None = None, max_hops: int = 10) -> QueryGraph:
    params = params or {}
    b = _Builder(params, max_hops)
    for p in q.paths:
        b.path(p)
    known = {*b.vertices, *b.edges}
    optional: list[tuple[QueryGraph, frozenset[str]]] = []
    for k, p in enumerate(q.optional):
        o = _Builder(params, max_hops, prefix=f"_o{k}")
        o.path(p)
        shared = frozenset({*o.vertices, *o.edges} & set(b.vertices))
        if not shared:
            raise PatternError("an OPTIONAL pattern shares no vertex with the pattern", p[0].at)
        optional.append((QueryGraph(o.vertices, o.edges, [], [], [], Return(True), {}), shared))
        known |= {*o.vertices, *o.edges}
    cross: list[tuple[frozenset[str], Expr]] = []
    exists: list[tuple[bool, QueryGraph, frozenset[str]]] = []
    parts = conjuncts(substitute(q.where, params)) if q.where is not None else []
    for part in parts:
        positive, inner = (False, part.args[0]) if isinstance(part, Op) and part.name == "not" else (True, part)
        if isinstance(inner, Exists):
            s = _Builder(params, max_hops, prefix=f"_x{len(exists)}")
            s.path(inner.path)
            shared = frozenset({*s.vertices} & set(b.vertices))
            if not shared:
                raise PatternError("EXISTS shares no vertex with the pattern", inner.path[0].at)
            exists.append((positive, QueryGraph(s.vertices, s.edges, [], [], [], Return(True), {}), shared))
            continue
        used = variables(part)
        for v in sorted(used - known):
            raise PatternError(f"variable {v} is not bound by the pattern", 0)
        for v in used & set(b.edges):
            if b.edges[v].hops and properties(part) & {(v, k) for _, k in properties(part)}:
                raise PatternError(f"a property of the path {v} cannot be tested in WHERE; write it inside the edge", 0)
        if isinstance(part, HasLabel) and part.var in b.vertices:
            own, labels = b.vertices[part.var], frozenset(part.labels)
            if own.labels and not own.labels & labels:
                own.preds.append(Lit(False))
            own.labels = own.labels & labels if own.labels else labels
        elif len(used) == 1 and (v := next(iter(used))) in {*b.vertices, *b.edges} and not (v in b.edges and b.edges[v].hops) and not _reads_element(part):
            (b.vertices.get(v) or b.edges[v]).preds.append(part)
        else:
            cross.append((frozenset(used), part))
    needed: dict[str, set[str]] = {}
    reads = [e for _, e in cross] + [i.expr for i in q.ret.items] + [e for e, _ in q.ret.order]
    for e in reads:
        for v in variables(e) - known - {i.name for i in q.ret.items}:
            raise PatternError(f"variable {v} is returned but not bound by the pattern", next((i.at for i in q.ret.items), 0))
        for v, k in properties(e):
            needed.setdefault(v, set()).add(k)
        for v in labels_read(e):
            needed.setdefault(v, set()).add("label")
    ret = replace(q.ret, items=tuple(replace(i, expr=substitute(i.expr, params)) for i in q.ret.items), order=tuple((substitute(e, params), up) for e, up in q.ret.order))
    every = [p for x in (*b.vertices.values(), *b.edges.values()) for p in x.preds]
    out = QueryGraph(b.vertices, b.edges, cross, exists, optional, ret, needed, contradictory(every + [e for _, e in cross]))
    for sub, _ in optional:
        sub.needed = needed
    return out


def _reads_element(e: Expr) -> bool:
    """True if the expression reads an element itself (its id or label), not only properties."""
    return isinstance(e, (Var, HasLabel)) or isinstance(e, Op) and any(_reads_element(a) for a in e.args)


def labels_read(e: Expr) -> set[str]:
    """Variables whose label an expression reads."""
    if isinstance(e, HasLabel):
        return {e.var}
    if isinstance(e, Op):
        own = {a.name for a in e.args if isinstance(a, Var)} if e.name == "label()" else set()
        return own.union(*(labels_read(a) for a in e.args)) if e.args else own
    return set()
