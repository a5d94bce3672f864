"""Rewrites of a predicate before planning: constants, negation, conjunctive form, duplicates, contradictions."""

from __future__ import annotations

from dataclasses import replace

from patternspark.lang.ast import Expr, HasLabel, Lit, Op, Prop, Query

MAX_CLAUSES = 64
_NEGATED = {"=": "<>", "<>": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">", "is null": "is not null", "is not null": "is null"}


def _push(e: Expr, negate: bool = False) -> Expr:
    """Negation moved to the leaves; valid in three-valued logic."""
    if isinstance(e, Op):
        if e.name == "not":
            return _push(e.args[0], not negate)
        if e.name in ("and", "or"):
            name = {"and": "or", "or": "and"}[e.name] if negate else e.name
            return Op(name, tuple(_push(a, negate) for a in e.args))
        if negate and e.name in _NEGATED:
            return Op(_NEGATED[e.name], e.args)
    if isinstance(e, Lit) and negate and isinstance(e.value, bool):
        return Lit(not e.value)
    return Op("not", (e,)) if negate else e


def _fold(e: Expr) -> Expr:
    if not isinstance(e, Op):
        return e
    args = tuple(_fold(a) for a in e.args)
    if e.name in ("and", "or"):
        unit, zero = (True, False) if e.name == "and" else (False, True)
        if any(a == Lit(zero) for a in args):
            return Lit(zero)
        rest = tuple(dict.fromkeys(a for a in args if a != Lit(unit)))
        return Lit(unit) if not rest else rest[0] if len(rest) == 1 else Op(e.name, rest)
    if e.name in ("=", "<>", "<", "<=", ">", ">=") and all(isinstance(a, Lit) and isinstance(a.value, (int, float)) and not isinstance(a.value, bool) for a in args):
        a, b = args[0].value, args[1].value
        return Lit({"=": a == b, "<>": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[e.name])
    return Op(e.name, args)


def _clauses(e: Expr, name: str) -> list[Expr]:
    return [c for a in e.args for c in _clauses(a, name)] if isinstance(e, Op) and e.name == name else [e]


def conjuncts(e: Expr | None) -> list[Expr]:
    """Conjunctive normal form as a list; disjunctions that would grow beyond a bound stay as they are."""
    if e is None:
        return []
    out: list[Expr] = []
    for part in _clauses(e, "and"):
        choices = [_clauses(a, "and") for a in _clauses(part, "or")]
        size = 1
        for c in choices:
            size *= len(c)
        if size == 1 or size > MAX_CLAUSES:
            out.append(part)
            continue
        rows: list[tuple[Expr, ...]] = [()]
        for c in choices:
            rows = [(*r, x) for r in rows for x in c]
        out += [Op("or", r) for r in rows]
    return list(dict.fromkeys(_fold(x) for x in out if _fold(x) != Lit(True)))


def _type(value: object) -> str:
    return "number" if isinstance(value, (int, float)) and not isinstance(value, bool) else type(value).__name__


def contradictory(parts: list[Expr]) -> bool:
    """True if no row can satisfy all parts: FALSE itself, two values for one property, disjoint labels."""
    values: dict[tuple[Prop, str], object] = {}
    labels: dict[str, set[str]] = {}
    for p in parts:
        if p in (Lit(False), Lit(None)):
            return True
        if isinstance(p, Op) and p.name == "=" and len(p.args) == 2:
            a, b = p.args if isinstance(p.args[0], Prop) else p.args[::-1]
            # Values of two types may both be equal to a property: the engine compares '1' with 1 as numbers.
            if isinstance(a, Prop) and isinstance(b, Lit) and values.setdefault((a, _type(b.value)), b.value) != b.value:
                return True
        if isinstance(p, HasLabel):
            labels[p.var] = labels.get(p.var, set(p.labels)) & set(p.labels)
            if not labels[p.var]:
                return True
    return False


def simplify(q: Query) -> Query:
    """The query with its predicate in conjunctive form."""
    if q.where is None:
        return q
    parts = conjuncts(_fold(_push(q.where)))
    where: Expr | None = None
    for p in parts:
        where = p if where is None else Op("and", (where, p))
    return replace(q, where=where)
