"""Recursive-descent parser of the pattern language; every error names its position."""

from __future__ import annotations

import re

from patternspark.lang.ast import Edge, Exists, Expr, HasLabel, Item, Lit, Node, Op, Param, Prop, Query, Return, Var


class PatternError(ValueError):
    def __init__(self, message: str, at: int):
        super().__init__(f"{message} (at character {at})")
        self.at = at


_TOKEN = re.compile(
    r"""\s+|//[^\n]*|(?P<number>\d+\.\d+(?:[eE][+-]?\d+)?|\d+)|(?P<string>'(?:[^'\\]|\\.)*'|"(?:[^"\\]|\\.)*")
    |(?P<name>[A-Za-z_]\w*|`[^`]+`)|(?P<op><=|>=|<>|=~|\.\.|[-+*/%=<>()\[\]{},.:|$])""",
    re.X,
)
_CLAUSES = {"MATCH", "OPTIONAL", "WHERE", "RETURN", "ORDER", "BY", "SKIP", "LIMIT", "DISTINCT", "AS", "AND", "OR", "XOR", "NOT", "IS", "IN", "NULL", "STARTS", "ENDS", "WITH", "CONTAINS", "ASC", "DESC", "CASE", "WHEN", "THEN", "ELSE", "END", "TRUE", "FALSE", "EXISTS"}
_REFUSED = {"CREATE", "MERGE", "DELETE", "DETACH", "SET", "REMOVE", "CALL", "UNWIND", "UNION", "FOREACH", "LOAD"}


def tokens(text: str) -> list[tuple[str, str, int]]:
    """(kind, text, position) triples, closed by an end mark."""
    out, at = [], 0
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise PatternError(f"unexpected character {text[at]!r}", at)
        if m.lastgroup:
            value = m[m.lastgroup]
            if m.lastgroup == "name" and value.upper() in _REFUSED:
                raise PatternError(f"{value.upper()} is not part of the pattern language", at)
            out.append((m.lastgroup, value, at))
        at = m.end()
    return [*out, ("end", "", len(text))]


class _Parser:
    def __init__(self, text: str):
        self.toks, self.k = tokens(text), 0

    def peek(self, *words: str, ahead: int = 0) -> bool:
        kind, value, _ = self.toks[min(self.k + ahead, len(self.toks) - 1)]
        return kind in ("op", "name") and (value in words or (kind == "name" and value.upper() in words and value.upper() in _CLAUSES))

    def take(self, *words: str) -> bool:
        if self.peek(*words):
            self.k += 1
            return True
        return False

    def need(self, word: str) -> None:
        if not self.take(word):
            kind, value, at = self.toks[self.k]
            raise PatternError(f"expected {word!r}, found {value or 'the end'!r}", at)

    @property
    def at(self) -> int:
        return self.toks[self.k][2]

    def name(self) -> str:
        kind, value, at = self.toks[self.k]
        if kind != "name":
            raise PatternError(f"expected a name, found {value or 'the end'!r}", at)
        self.k += 1
        return value.strip("`")

    def integer(self) -> int:
        kind, value, at = self.toks[self.k]
        if kind != "number" or not value.isdigit():
            raise PatternError(f"expected a whole number, found {value or 'the end'!r}", at)
        self.k += 1
        return int(value)

    # Patterns

    def query(self) -> Query:
        paths, optional = [], []
        while self.peek("MATCH", "OPTIONAL"):
            into = optional if self.take("OPTIONAL") else paths
            self.need("MATCH")
            into.append(self.path())
            while self.take(","):
                into.append(self.path())
        if not paths:
            raise PatternError("a query starts with MATCH", self.at)
        where = self.expr() if self.take("WHERE") else None
        self.need("RETURN")
        ret = self.returned()
        if self.toks[self.k][0] != "end":
            raise PatternError(f"unexpected {self.toks[self.k][1]!r}", self.at)
        return Query(tuple(paths), where, ret, tuple(optional))

    def path(self) -> tuple[Node | Edge, ...]:
        out: list[Node | Edge] = [self.node()]
        while self.peek("-", "<"):
            out += [self.edge(), self.node()]
        return tuple(out)

    def labels(self) -> tuple[str, ...]:
        out = []
        if self.take(":"):
            out.append(self.name())
            if self.peek(":"):
                raise PatternError("a colon stands before labels only, not before a variable", self.at)
            while self.take("|"):
                self.take(":")
                out.append(self.name())
        return tuple(out)

    def props(self) -> tuple[tuple[str, Expr], ...]:
        out = []
        if self.take("{"):
            while not self.peek("}"):
                key = self.name()
                self.need(":")
                out.append((key, self.expr()))
                if not self.take(","):
                    break
            self.need("}")
        return tuple(out)

    def node(self) -> Node:
        at = self.at
        self.need("(")
        var = self.name() if self.toks[self.k][0] == "name" else None
        out = Node(var, self.labels(), self.props(), at)
        self.need(")")
        return out

    def edge(self) -> Edge:
        at, left = self.at, self.take("<")
        self.need("-")
        var, labels, hops, props = None, (), None, ()
        if self.take("["):
            var = self.name() if self.toks[self.k][0] == "name" else None
            labels, hops, props = self.labels(), self.hops(), self.props()
            self.need("]")
        self.need("-")
        right = self.take(">")
        if left and right:
            raise PatternError("an edge has one direction", at)
        return Edge(var, labels, props, "in" if left else "out" if right else "either", hops, at)

    def hops(self) -> tuple[int, int | None] | None:
        if not self.take("*"):
            return None
        at = self.at
        low = self.integer() if self.toks[self.k][0] == "number" else None
        if self.take(".."):
            high = self.integer() if self.toks[self.k][0] == "number" else None
            low = 1 if low is None else low
        else:
            low, high = (1, None) if low is None else (low, low)
        if high is not None and high < low:
            raise PatternError("the upper bound of hops lies below the lower", at)
        return low, high

    # Expressions, loosest binding first

    def expr(self) -> Expr:
        return self._left(self._xor, {"OR": "or"})

    def _xor(self) -> Expr:
        return self._left(self._and, {"XOR": "xor"})

    def _and(self) -> Expr:
        return self._left(self._not, {"AND": "and"})

    def _not(self) -> Expr:
        return Op("not", (self._not(),)) if self.take("NOT") else self._compare()

    def _left(self, inner, ops: dict[str, str]) -> Expr:
        out = inner()
        while word := next((w for w in ops if self.peek(w)), None):
            self.k += 1
            out = Op(ops[word], (out, inner()))
        return out

    def _compare(self) -> Expr:
        out = self._sum()
        while True:
            if word := next((w for w in ("=", "<>", "<=", ">=", "<", ">", "=~") if self.peek(w)), None):
                self.k += 1
                out = Op(word, (out, self._sum()))
            elif self.take("IS"):
                word = "is not null" if self.take("NOT") else "is null"
                self.need("NULL")
                out = Op(word, (out,))
            elif self.take("IN"):
                out = Op("in", (out, self._sum()))
            elif self.take("STARTS"):
                self.need("WITH")
                out = Op("starts with", (out, self._sum()))
            elif self.take("ENDS"):
                self.need("WITH")
                out = Op("ends with", (out, self._sum()))
            elif self.take("CONTAINS"):
                out = Op("contains", (out, self._sum()))
            else:
                return out

    def _sum(self) -> Expr:
        return self._left(self._product, {"+": "+", "-": "-"})

    def _product(self) -> Expr:
        return self._left(self._unary, {"*": "*", "/": "/", "%": "%"})

    def _unary(self) -> Expr:
        return Op("neg", (self._unary(),)) if self.take("-") else self._atom()

    def _atom(self) -> Expr:
        kind, value, at = self.toks[self.k]
        if kind == "number":
            self.k += 1
            return Lit(int(value) if value.isdigit() else float(value))
        if kind == "string":
            self.k += 1
            return Lit(re.sub(r"\\(.)", r"\1", value[1:-1]))
        if self.take("TRUE"):
            return Lit(True)
        if self.take("FALSE"):
            return Lit(False)
        if self.take("NULL"):
            return Lit(None)
        if self.take("$"):
            return Param(self.name())
        if self.take("["):
            items = []
            while not self.peek("]"):
                items.append(self.expr())
                if not self.take(","):
                    break
            self.need("]")
            return Op("list", tuple(items))
        if self.take("CASE"):
            parts = []
            while self.take("WHEN"):
                parts.append(self.expr())
                self.need("THEN")
                parts.append(self.expr())
            parts.append(self.expr() if self.take("ELSE") else Lit(None))
            self.need("END")
            return Op("case", tuple(parts))
        if self.peek("EXISTS"):
            self.k += 1
            self.need("(")
            path = self.path()
            self.need(")")
            return Exists(path)
        if self.take("("):
            out = self.expr()
            self.need(")")
            return out
        if kind == "name":
            name = self.name()
            if self.take("("):
                args = [Op("distinct", ())] if self.take("DISTINCT") else []
                if self.take("*"):
                    args.append(Lit("*"))
                while not self.peek(")"):
                    args.append(self.expr())
                    if not self.take(","):
                        break
                self.need(")")
                return Op(f"{name.lower()}()", tuple(args))
            if self.take("."):
                return Prop(name, self.name())
            if self.peek(":"):
                return HasLabel(name, self.labels())
            return Var(name)
        raise PatternError(f"expected an expression, found {value or 'the end'!r}", at)

    def returned(self) -> Return:
        distinct = self.take("DISTINCT")
        items, everything = [], self.take("*")
        while not everything:
            start, at = self.k, self.at
            e = self.expr()
            plain = "".join(t[1] for t in self.toks[start : self.k])
            items.append(Item(e, self.name() if self.take("AS") else plain, at))
            if not self.take(","):
                break
        order, skip, limit = [], None, None
        if self.take("ORDER"):
            self.need("BY")
            while True:
                e = self.expr()
                order.append((e, not self.take("DESC")))
                self.take("ASC")
                if not self.take(","):
                    break
        if self.take("SKIP"):
            skip = self.integer()
        if self.take("LIMIT"):
            limit = self.integer()
        return Return(everything, tuple(items), distinct, tuple(order), skip, limit)


def parse(text: str) -> Query:
    return _Parser(text).query()
