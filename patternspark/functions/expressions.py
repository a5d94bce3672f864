"""Expressions of the language to Spark columns: built-in functions only, three-valued logic, no error on odd types."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from patternspark.lang.ast import Expr, HasLabel, Lit, Op, Prop, Var
from patternspark.lang.parser import PatternError

NUMERIC = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)


@dataclass
class Scope:
    """What names stand for in one table: columns of elements and properties, and their types."""

    elements: set[str] = field(default_factory=set)
    paths: set[str] = field(default_factory=set)
    columns: dict[tuple[str, str], str] = field(default_factory=dict)
    types: dict[str, T.DataType] = field(default_factory=dict)

    def prop(self, var: str, key: str) -> Column:
        name = self.columns.get((var, key))
        return F.col(f"`{name}`") if name else F.lit(None)

    def kind(self, e: Expr) -> type | None:
        """'number', 'string' or None for an operand whose type is plain."""
        if isinstance(e, Lit):
            return "number" if isinstance(e.value, (int, float)) and not isinstance(e.value, bool) else "string" if isinstance(e.value, str) else None
        if isinstance(e, Prop) and (name := self.columns.get((e.var, e.key))):
            t = self.types.get(name)
            return "number" if isinstance(t, NUMERIC) else "string" if isinstance(t, T.StringType) else None
        return None


def _inner(path: Column, odd: bool) -> Column:
    return F.filter(path["via"], lambda x, i: (i % 2 == 1) if odd else (i % 2 == 0))


def _nodes(path: Column) -> Column:
    ends = F.when(F.size(path["via"]) == 0, F.array(path["sid"])).otherwise(F.concat(F.array(path["sid"]), _inner(path, True), F.array(path["tid"])))
    return ends


FUNCTIONS: dict[str, Callable[..., Column]] = {
    # strings
    "lower()": F.lower, "upper()": F.upper, "trim()": F.trim, "ltrim()": F.ltrim, "rtrim()": F.rtrim,
    "tolower()": F.lower, "toupper()": F.upper, "reverse()": F.reverse, "split()": F.split,
    "replace()": lambda s, a, b: F.replace(s, a, b), "substring()": lambda s, a, n=None: F.substr(s, a + 1, n) if n is not None else F.substr(s, a + 1),
    "left()": lambda s, n: F.left(s, n), "right()": lambda s, n: F.right(s, n), "concat()": F.concat, "length()": F.length,
    "regexp()": F.regexp_extract, "tostring()": lambda x: x.cast("string"),
    # numbers
    "abs()": F.abs, "ceil()": F.ceil, "floor()": F.floor, "round()": lambda x, n=None: F.round(x) if n is None else F.call_function("round", x, n), "sqrt()": F.sqrt, "ln()": F.ln, "log()": F.ln,
    "exp()": F.exp, "power()": F.pow, "sign()": F.signum, "tointeger()": lambda x: x.try_cast("bigint"), "tofloat()": lambda x: x.try_cast("double"),
    # time; date_trunc would turn a time without zone into one with the session's zone
    "year()": F.year, "month()": F.month, "day()": F.dayofmonth, "hour()": F.hour, "date()": F.to_date, "datediff()": F.datediff,
    # null handling
    "coalesce()": F.coalesce, "nullif()": F.nullif,
    # lists and maps
    "size()": F.size, "head()": lambda x: F.try_element_at(x, F.lit(1)), "last()": lambda x: F.try_element_at(x, F.lit(-1)), "json()": lambda x, p: F.call_function("get_json_object", x, p),
}
AGGREGATES: dict[str, Callable[..., Column]] = {
    "count()": F.count, "sum()": F.sum, "avg()": F.avg, "min()": F.min, "max()": F.max, "collect()": F.collect_list, "stdev()": F.stddev,
}


def is_aggregate(e: Expr) -> bool:
    return isinstance(e, Op) and (e.name in AGGREGATES or any(is_aggregate(a) for a in e.args))


def _literal(value: object) -> Column:
    return F.array(*map(F.lit, value)) if isinstance(value, (list, tuple)) else F.lit(value)


def compile_expr(e: Expr, scope: Scope) -> Column:
    c = lambda x: compile_expr(x, scope)
    if isinstance(e, Lit):
        return _literal(e.value)
    if isinstance(e, Var):
        return F.col(f"`{e.name}`")
    if isinstance(e, Prop):
        return scope.prop(e.var, e.key)
    if isinstance(e, HasLabel):
        return scope.prop(e.var, "label").isin(*e.labels)
    assert isinstance(e, Op), e
    a = e.args
    if e.name in ("=", "<>", "<", "<=", ">", ">="):
        left, right = c(a[0]), c(a[1])
        kinds = scope.kind(a[0]), scope.kind(a[1])
        if kinds == ("string", "number"):
            left = left.try_cast("double")
        elif kinds == ("number", "string"):
            right = right.try_cast("double")
        return {"=": left.__eq__, "<>": left.__ne__, "<": left.__lt__, "<=": left.__le__, ">": left.__gt__, ">=": left.__ge__}[e.name](right)
    if e.name in ("and", "or"):
        out = c(a[0])
        for x in a[1:]:
            out = out & c(x) if e.name == "and" else out | c(x)
        return out
    if e.name == "xor":
        x, y = c(a[0]), c(a[1])
        return (x | y) & ~(x & y)
    if e.name == "not":
        return ~c(a[0])
    if e.name == "is null":
        return c(a[0]).isNull()
    if e.name == "is not null":
        return c(a[0]).isNotNull()
    if e.name == "in":
        if isinstance(a[1], Op) and a[1].name == "list":
            return c(a[0]).isin(*(c(x) for x in a[1].args))
        if isinstance(a[1], Lit) and isinstance(a[1].value, (list, tuple)):
            return c(a[0]).isin(*a[1].value)
        return F.array_contains(c(a[1]), c(a[0]))
    if e.name in ("starts with", "ends with", "contains"):
        return {"starts with": F.startswith, "ends with": F.endswith, "contains": F.contains}[e.name](c(a[0]), c(a[1]))
    if e.name == "=~":
        return F.rlike(c(a[0]), F.concat(F.lit("^(?:"), c(a[1]), F.lit(")$")))
    if e.name == "+":
        texts = "string" in (scope.kind(a[0]), scope.kind(a[1]))
        return F.concat(c(a[0]).cast("string"), c(a[1]).cast("string")) if texts else F.try_add(c(a[0]), c(a[1]))
    if e.name == "-":
        return F.try_subtract(c(a[0]), c(a[1]))
    if e.name == "*":
        return F.try_multiply(c(a[0]), c(a[1]))
    if e.name == "/":
        return F.try_divide(c(a[0]), c(a[1]))
    if e.name == "%":
        return F.try_mod(c(a[0]), c(a[1]))
    if e.name == "neg":
        return -c(a[0])
    if e.name == "list":
        return F.array(*map(c, a))
    if e.name == "case":
        out = F.when(c(a[0]), c(a[1]))
        for k in range(2, len(a) - 1, 2):
            out = out.when(c(a[k]), c(a[k + 1]))
        return out.otherwise(c(a[-1]))
    if a and isinstance(a[0], Var):
        name = a[0].name
        own = F.col(f"`{name}`")
        if e.name == "id()":
            return own
        if e.name == "label()":
            return scope.prop(name, "label")
        if name in scope.paths:
            if e.name in ("length()", "size()"):
                return F.when(F.size(own["via"]) == 0, 0).otherwise(((F.size(own["via"]) + 1) / 2).cast("int"))
            if e.name in ("nodes()", "edges()", "startnode()", "endnode()"):
                return {"nodes()": lambda: _nodes(own), "edges()": lambda: _inner(own, False), "startnode()": lambda: own["sid"], "endnode()": lambda: own["tid"]}[e.name]()
        if e.name == "properties()":
            return F.struct(*(F.col(f"`{n}`").alias(k) for (v, k), n in scope.columns.items() if v == name))
    if e.name in AGGREGATES:
        distinct = bool(a) and a[0] == Op("distinct", ())
        args = [F.lit(1) if x == Lit("*") else c(x) for x in a[distinct:]]
        if distinct:
            return F.collect_set(*args) if e.name == "collect()" else F.count_distinct(*args) if e.name == "count()" else F.call_function(e.name[:-2], *args)
        return AGGREGATES[e.name](*args)
    if e.name in FUNCTIONS:
        if e.name in ("json()", "regexp()") and all(isinstance(x, Lit) for x in a[1:]):
            return F.get_json_object(c(a[0]), a[1].value) if e.name == "json()" else F.regexp_extract(c(a[0]), a[1].value, a[2].value if len(a) > 2 else 0)
        if e.name == "round()" and len(a) == 2 and isinstance(a[1], Lit):
            return F.round(c(a[0]), a[1].value)
        if e.name == "split()":
            return F.split(c(a[0]), a[1].value if isinstance(a[1], Lit) else c(a[1]))
        return FUNCTIONS[e.name](*map(c, a))
    raise PatternError(f"unknown function {e.name}", 0)
