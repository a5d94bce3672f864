"""Syntax tree of the pattern language."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Expr:
    pass


@dataclass(frozen=True)
class Lit(Expr):
    value: object


@dataclass(frozen=True)
class Param(Expr):
    name: str


@dataclass(frozen=True)
class Var(Expr):
    name: str


@dataclass(frozen=True)
class Prop(Expr):
    var: str
    key: str


@dataclass(frozen=True)
class HasLabel(Expr):
    var: str
    labels: tuple[str, ...]


@dataclass(frozen=True)
class Op(Expr):
    """An operator or function applied to arguments."""

    name: str
    args: tuple[Expr, ...]


@dataclass(frozen=True)
class Exists(Expr):
    """EXISTS of a path that shares variables with the pattern."""

    path: tuple["Node | Edge", ...]


@dataclass(frozen=True)
class Node:
    var: str | None
    labels: tuple[str, ...] = ()
    props: tuple[tuple[str, Expr], ...] = ()
    at: int = 0


@dataclass(frozen=True)
class Edge:
    var: str | None
    labels: tuple[str, ...] = ()
    props: tuple[tuple[str, Expr], ...] = ()
    direction: str = "out"  # out, in, either
    hops: tuple[int, int | None] | None = None
    at: int = 0


@dataclass(frozen=True)
class Item:
    expr: Expr
    name: str
    at: int = 0


@dataclass(frozen=True)
class Return:
    everything: bool = False
    items: tuple[Item, ...] = ()
    distinct: bool = False
    order: tuple[tuple[Expr, bool], ...] = ()
    skip: int | None = None
    limit: int | None = None


@dataclass(frozen=True)
class Query:
    paths: tuple[tuple[Node | Edge, ...], ...]
    where: Expr | None = None
    ret: Return = field(default_factory=Return)
    optional: tuple[tuple[Node | Edge, ...], ...] = ()


def variables(e: Expr) -> set[str]:
    """Variables that an expression reads."""
    if isinstance(e, (Prop, HasLabel)):
        return {e.var}
    if isinstance(e, Var):
        return {e.name}
    if isinstance(e, Op):
        return set().union(*map(variables, e.args)) if e.args else set()
    if isinstance(e, Exists):
        return {x.var for x in e.path if x.var}
    return set()


def properties(e: Expr) -> set[tuple[str, str]]:
    """(variable, property) pairs that an expression reads."""
    if isinstance(e, Prop):
        return {(e.var, e.key)}
    if isinstance(e, Op):
        return set().union(*map(properties, e.args)) if e.args else set()
    return set()
