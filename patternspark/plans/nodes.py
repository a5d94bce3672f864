"""Plan tree: scans, joins, expansions, filters; every node holds its estimate."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

from patternspark.lang.ast import Expr
from patternspark.query import QEdge, QVertex
from patternspark.stats import Est


@dataclass
class Plan:
    est: Est
    variables: frozenset[str]

    @property
    def children(self) -> tuple[Plan, ...]:
        return ()

    def walk(self) -> Iterator[Plan]:
        for c in self.children:
            yield from c.walk()
        yield self

    @property
    def cost(self) -> float:
        """Sum of the estimated sizes of the intermediate results, leaves apart."""
        return sum(n.est.rows for n in self.walk() if n.children)

    @property
    def depth(self) -> int:
        return 1 + max((c.depth for c in self.children), default=0)

    def title(self) -> str:
        return type(self).__name__

    def explain(self, actual: dict[int, int] | None = None, level: int = 0) -> str:
        seen = f", actual {actual[id(self)]}" if actual and id(self) in actual else ""
        own = f"{'  ' * level}{self.title()} [est {self.est.rows:.0f}{seen}]"
        return "\n".join([own, *(c.explain(actual, level + 1) for c in self.children)])


@dataclass
class VertexScan(Plan):
    qv: QVertex

    def title(self) -> str:
        return f"VertexScan {self.qv.var}:{'|'.join(sorted(self.qv.labels)) or '*'}"


@dataclass
class EdgeScan(Plan):
    qe: QEdge

    def title(self) -> str:
        return f"EdgeScan {self.qe.src}-{self.qe.var}:{'|'.join(sorted(self.qe.labels)) or '*'}->{self.qe.dst}"


@dataclass
class BindJoin(Plan):
    left: Plan
    right: Plan
    on: tuple[str, ...]
    residual: list[Expr] = field(default_factory=list)
    kind: str = "join"  # join, value, cross

    @property
    def children(self) -> tuple[Plan, ...]:
        return self.left, self.right

    def title(self) -> str:
        return {"join": "BindJoin", "value": "ValueJoin", "cross": "CrossBind"}[self.kind] + f" on {', '.join(self.on) or '-'}" + (f" with {len(self.residual)} predicates" if self.residual else "")


@dataclass
class PathExpand(Plan):
    source: Plan
    qe: QEdge
    reverse: bool

    @property
    def children(self) -> tuple[Plan, ...]:
        return (self.source,)

    def title(self) -> str:
        low, high = self.qe.hops
        return f"PathExpand {self.qe.var}*{low}..{high} {'from target' if self.reverse else 'from source'}"


@dataclass
class BindFilter(Plan):
    source: Plan
    preds: list[Expr]

    @property
    def children(self) -> tuple[Plan, ...]:
        return (self.source,)
