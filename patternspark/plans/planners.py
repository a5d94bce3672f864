"""Orderings of a query graph: greedy by estimated size, as written, exhaustive, and the worst for comparison.

A planner works on *components*: at first the scans of the pattern's elements.
A move joins two components or walks a variable-length edge from one; the
planners differ only in which move they take. Predicates over several elements
are taken into the first move that binds all they read.
"""

from __future__ import annotations

from typing import Protocol

from patternspark.lang.ast import Expr, Lit, Op, Prop, variables
from patternspark.model import Store
from patternspark.plans.nodes import BindFilter, BindJoin, EdgeScan, PathExpand, Plan, VertexScan
from patternspark.query import QEdge, QueryGraph, QVertex
from patternspark.stats import Est, GraphStats, join_estimate


class Planner(Protocol):
    def plan(self, qg: QueryGraph, store: Store) -> Plan: ...


class _Base:
    def __init__(self, stats: GraphStats | None, selectivity: str = "none", max_cross_rows: float = 1e9):
        self.stats, self.selectivity, self.max_cross_rows = stats or GraphStats(), selectivity, max_cross_rows

    # Leaves

    def _factor(self, preds: list[Expr], labels: frozenset[str]) -> float:
        if self.selectivity == "none":
            return 1.0
        out = 1.0
        for p in preds:
            if isinstance(p, Op) and p.name in ("=", "<>", "<", "<=", ">", ">=") and any(isinstance(a, Prop) for a in p.args) and any(isinstance(a, Lit) for a in p.args):
                key = next(a.key for a in p.args if isinstance(a, Prop))
                n = self.stats.values(labels, key) or 10
                out *= 1 / n if p.name == "=" else 1 - 1 / n if p.name == "<>" else 1 / 3
        return out

    def vertex(self, qv: QVertex) -> VertexScan:
        rows = self.stats.vertex_count(qv.labels) * self._factor(qv.preds, qv.labels)
        return VertexScan(Est(rows, {qv.var: rows}), frozenset([qv.var]), qv)

    def edge(self, qe: QEdge) -> EdgeScan:
        n, s, t = self.stats.edge_counts(qe.labels)
        if qe.either:
            n, s, t = 2 * n, max(s, t), max(s, t)
        f = self._factor(qe.preds, qe.labels)
        rows = n * f if qe.src != qe.dst else n * f / max(1.0, s, t)
        return EdgeScan(Est(rows, {qe.src: min(s, max(rows, 1)), qe.dst: min(t, max(rows, 1)), qe.var: rows}), frozenset([qe.src, qe.dst, qe.var]), qe)

    def needs_scan(self, qg: QueryGraph, store: Store, var: str) -> bool:
        """A vertex is scanned if something is read from it, or no fixed edge vouches for its existence and labels."""
        qv = qg.vertices[var]
        if qv.preds or qg.needed.get(var):
            return True
        implied = None
        for e in qg.edges.values():
            if e.hops or e.either:
                continue
            sources, targets = store.edge_ends(e.labels)
            for end, labels in ((e.src, sources), (e.dst, targets)):
                if end == var and (not qv.labels or (labels and labels <= qv.labels)):
                    implied = True
        return implied is None

    def leaves(self, qg: QueryGraph, store: Store) -> list[Plan]:
        """Scans in the order of the text."""
        out: list[Plan] = []
        seen: set[str] = set()
        for e in qg.edges.values():
            for v in (e.src, e.dst):
                if v not in seen and self.needs_scan(qg, store, v):
                    out.append(self.vertex(qg.vertices[v]))
                seen.add(v)
            if not e.hops:
                out.append(self.edge(e))
        return out + [self.vertex(qv) for v, qv in qg.vertices.items() if v not in seen]

    # Moves

    def _values(self, qg: QueryGraph, links: list[Expr], most: float) -> float:
        """Combinations of values that ``links`` compare: of each the larger side's count, ten where none was counted; ``most`` rows hold no more."""
        out = 1.0
        for e in links:
            known = [self.stats.values((qg.vertices.get(p.var) or qg.edges[p.var]).labels, p.key) for p in e.args if isinstance(p, Prop)]
            out *= max((n for n in known if n), default=10)
        return min(out, most)

    def join(self, qg: QueryGraph, a: Plan, b: Plan) -> BindJoin | None:
        shared = tuple(sorted(a.variables & b.variables))
        bound = a.variables | b.variables
        own = [e for need, e in qg.cross if need <= bound and not need <= a.variables and not need <= b.variables]
        kind = "join"
        if not shared:
            links = [e for e in own if isinstance(e, Op) and e.name == "=" and len(e.args) == 2 and variables(e.args[0]) and variables(e.args[1])]
            if not links:
                return None
            kind = "value"
        est = join_estimate(a.est, b.est, shared)
        if kind == "value":
            est = Est(est.rows / self._values(qg, links, max(a.est.rows, b.est.rows, 1.0)), est.distinct)
        return BindJoin(est, bound, a, b, shared, own, kind)

    def cross(self, qg: QueryGraph, a: Plan, b: Plan) -> BindJoin:
        bound = a.variables | b.variables
        rows = a.est.rows * b.est.rows
        if self.stats.vertices and rows > self.max_cross_rows:
            raise ValueError(f"the pattern's parts are not linked and would give about {rows:.0f} rows, more than max_cross_rows={self.max_cross_rows:.0f}")
        own = [e for need, e in qg.cross if need <= bound and not need <= a.variables and not need <= b.variables]
        return BindJoin(Est(rows, {**a.est.distinct, **b.est.distinct}), bound, a, b, (), own, "cross")

    def walk(self, qg: QueryGraph, a: Plan, e: QEdge, reverse: bool) -> PathExpand | None:
        start, end = (e.dst, e.src) if reverse else (e.src, e.dst)
        if start not in a.variables or e.var in a.variables:
            return None
        n, s, t = self.stats.edge_counts(e.labels)
        if reverse:
            s, t = t, s
        level, total = a.est.rows, 0.0
        low, high = e.hops
        for k in range(high + 1):
            if k:
                level = level * n / max(a.est.of(start) if k == 1 else t, s, 1.0)
            total += level if k >= low else 0
        if end in a.variables:
            total /= max(1.0, min(t, total))
        return PathExpand(Est(total, {**a.est.distinct, end: min(t or total, max(total, 1.0))}), a.variables | {end, e.var}, a, e, reverse)

    def moves(self, qg: QueryGraph, parts: list[Plan]) -> list[tuple[Plan, tuple[Plan, ...]]]:
        """Every next plan, with the components it replaces, in the order of the text."""
        out: list[tuple[Plan, tuple[Plan, ...]]] = []
        for k, a in enumerate(parts):
            out += [(j, (a, b)) for b in parts[k + 1 :] if (j := self.join(qg, a, b))]
            for e in qg.edges.values():
                if e.hops and not any(e.var in p.variables for p in parts):
                    for reverse in (False, True):
                        if (w := self.walk(qg, a, e, reverse)):
                            out.append((w, (a,)))
        return out

    def finish(self, qg: QueryGraph, plan: Plan) -> Plan:
        """Predicates that no join took: those of one component and those on paths."""
        taken = {id(e) for n in plan.walk() if isinstance(n, BindJoin) for e in n.residual}
        rest = [e for _, e in qg.cross if id(e) not in taken]
        return BindFilter(plan.est, plan.variables, plan, rest) if rest else plan

    def choose(self, moves: list[tuple[Plan, tuple[Plan, ...]]]) -> int:
        raise NotImplementedError

    def plan(self, qg: QueryGraph, store: Store) -> Plan:
        parts = self.leaves(qg, store)
        while True:
            moves = self.moves(qg, parts)
            if moves:
                new, old = moves[self.choose(moves)]
            elif len(parts) > 1:
                by_size = sorted(parts, key=lambda p: p.est.rows)
                new, old = self.cross(qg, by_size[0], by_size[1]), tuple(by_size[:2])
            else:
                return self.finish(qg, parts[0])
            at = min(k for k, p in enumerate(parts) if any(p is o for o in old))
            parts = [p for p in parts if not any(p is o for o in old)]
            parts.insert(at, new)


class GreedyPlanner(_Base):
    """Takes the move of the smallest estimated result; of equal ones the shallower, then the earlier in the text."""

    def choose(self, moves):
        return min(range(len(moves)), key=lambda k: (moves[k][0].est.rows, moves[k][0].depth, k))


class WorstPlanner(_Base):
    """Takes the move of the largest estimated result: the other end of the scale."""

    def choose(self, moves):
        return max(range(len(moves)), key=lambda k: (moves[k][0].est.rows, k))


class TextualPlanner(_Base):
    """Left-deep in the order of the text: no statistics are used."""

    def choose(self, moves):
        return 0


class DpPlanner(_Base):
    """The cheapest bushy plan by dynamic programming over connected sets of elements, up to ``limit`` elements."""

    def __init__(self, stats: GraphStats | None, selectivity: str = "none", max_cross_rows: float = 1e9, limit: int = 11):
        super().__init__(stats, selectivity, max_cross_rows)
        self.limit = limit

    def plan(self, qg: QueryGraph, store: Store) -> Plan:
        leaves = self.leaves(qg, store)
        paths = [e for e in qg.edges.values() if e.hops]
        n = len(leaves) + len(paths)
        if n > self.limit:
            return GreedyPlanner(self.stats, self.selectivity, self.max_cross_rows).plan(qg, store)
        best: dict[int, Plan] = {1 << k: p for k, p in enumerate(leaves)}

        def offer(mask: int, p: Plan | None) -> None:
            if p is not None and (mask not in best or p.cost < best[mask].cost):
                best[mask] = p

        for mask in sorted(range(1, 1 << n), key=lambda m: (m.bit_count(), m)):
            sub = (mask - 1) & mask
            while sub:
                rest = mask ^ sub
                if sub > rest and sub in best and rest in best:
                    offer(mask, self.join(qg, best[sub], best[rest]))
                sub = (sub - 1) & mask
            for k, e in enumerate(paths):
                bit = 1 << (len(leaves) + k)
                if mask & bit and (mask ^ bit) in best:
                    for reverse in (False, True):
                        offer(mask, self.walk(qg, best[mask ^ bit], e, reverse))
        full = (1 << n) - 1
        if full not in best:
            return GreedyPlanner(self.stats, self.selectivity, self.max_cross_rows).plan(qg, store)
        return self.finish(qg, best[full])


def planner_named(name: str | Planner, stats: GraphStats | None, selectivity: str, max_cross_rows: float) -> Planner:
    kinds = {"greedy": GreedyPlanner, "textual": TextualPlanner, "dp": DpPlanner, "worst": WorstPlanner}
    return kinds[name](stats, selectivity, max_cross_rows) if isinstance(name, str) else name


__all__ = ["DpPlanner", "GreedyPlanner", "Planner", "TextualPlanner", "WorstPlanner", "planner_named"]
