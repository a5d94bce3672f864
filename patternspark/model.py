"""Graph model: single graphs, sets of graphs, matching rules, binding schema.

A graph is held as one table per label (``LabelStore``) or as one table of all
vertices and one of all edges (``UnionStore``). Ids are BIGINT, unique over all
vertex labels and, in a space of their own, over all edge labels. An absent
property is NULL.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

HOMO, ISO = "HOMO", "ISO"
PATH_TYPE = T.StructType([T.StructField("sid", T.LongType()), T.StructField("tid", T.LongType()), T.StructField("via", T.ArrayType(T.LongType()))])


@dataclass(frozen=True)
class Morphism:
    """Which elements of a match must differ: ISO forbids that two variables share one."""

    vertices: str = HOMO
    edges: str = ISO

    def __post_init__(self):
        for rule in (self.vertices, self.edges):
            if rule not in (HOMO, ISO):
                raise ValueError(f"a rule is HOMO or ISO, not {rule!r}")


@dataclass
class BindingSchema:
    """Which columns of a binding table hold what; never part of the rows themselves."""

    vertices: dict[str, frozenset[str]] = field(default_factory=dict)
    edges: dict[str, frozenset[str]] = field(default_factory=dict)
    #: path variable -> (edge labels, labels of inner vertices, start variable, end variable)
    paths: dict[str, tuple[frozenset[str], frozenset[str], str, str]] = field(default_factory=dict)
    properties: dict[tuple[str, str], str] = field(default_factory=dict)

    def merged(self, other: BindingSchema) -> BindingSchema:
        both = {v: _narrow(s, other.vertices.get(v)) for v, s in self.vertices.items()}
        return BindingSchema({**other.vertices, **both}, {**self.edges, **other.edges}, {**self.paths, **other.paths}, {**self.properties, **other.properties})

    @property
    def variables(self) -> set[str]:
        return {*self.vertices, *self.edges, *self.paths}

    def columns(self) -> list[str]:
        return [*self.vertices, *self.edges, *self.paths, *self.properties.values()]


def _narrow(a: frozenset[str], b: frozenset[str] | None) -> frozenset[str]:
    """Labels that both sides allow; an empty set stands for any label."""
    return a if not b else b if not a else a & b or a


class Store:
    """Access to the tables of a graph by label; tables are opened when asked for."""

    layout = "label"

    def __init__(self, spark: SparkSession, vertices: Mapping[str, Callable[[], DataFrame]], edges: Mapping[str, Callable[[], DataFrame]], endpoints: Mapping[str, tuple[Iterable[str], Iterable[str]]] | None = None):
        self.spark, self._vertices, self._edges = spark, dict(vertices), dict(edges)
        #: edge label -> labels of its sources, labels of its targets; what is listed needs no endpoint scan
        self.endpoints = {k: (frozenset(s), frozenset(t)) for k, (s, t) in (endpoints or {}).items()}
        self._open: dict[tuple[str, str], DataFrame] = {}
        #: Statistics kept beside a stored graph, if there are any; a graph over the store then counts nothing.
        self.statistics = None
        self.asked: list[tuple[str, str]] = []

    @property
    def vertex_labels(self) -> list[str]:
        return list(self._vertices)

    @property
    def edge_labels(self) -> list[str]:
        return list(self._edges)

    def table(self, kind: str, label: str) -> DataFrame:
        self.asked.append((kind, label))
        if (kind, label) not in self._open:
            source = (self._vertices if kind == "vertex" else self._edges)[label]
            self._open[kind, label] = source()
        return self._open[kind, label]

    def _several(self, kind: str, labels: Iterable[str], props: Iterable[str] | None) -> DataFrame:
        known = self.vertex_labels if kind == "vertex" else self.edge_labels
        wanted = [x for x in known if not labels or x in labels]
        fixed = ["id"] if kind == "vertex" else ["id", "sid", "tid"]
        parts = []
        for label in wanted:
            df = self.table(kind, label)
            keep = [c for c in df.columns if c not in fixed and (props is None or c in props)]
            parts.append(df.select(*fixed, F.lit(label).alias("label"), *keep))
        if not parts:
            return self.spark.createDataFrame([], T.StructType([T.StructField(c, T.LongType()) for c in fixed] + [T.StructField("label", T.StringType())]))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p, allowMissingColumns=True)
        return out

    def vertices(self, labels: Iterable[str] = (), props: Iterable[str] | None = None) -> DataFrame:
        return self._several("vertex", frozenset(labels), props)

    def edges(self, labels: Iterable[str] = (), props: Iterable[str] | None = None) -> DataFrame:
        return self._several("edge", frozenset(labels), props)

    def edge_ends(self, labels: Iterable[str]) -> tuple[frozenset[str], frozenset[str]]:
        """Possible labels of sources and targets; empty if unknown."""
        labels = list(labels) or self.edge_labels
        if any(x not in self.endpoints for x in labels):
            return frozenset(), frozenset()
        return frozenset().union(*(self.endpoints[x][0] for x in labels)), frozenset().union(*(self.endpoints[x][1] for x in labels))


class LabelStore(Store):
    """One table per label: a pattern opens only the tables of its labels."""

    @staticmethod
    def open(spark: SparkSession, path: str) -> LabelStore:
        from patternspark.sources.parquet import open_store

        return open_store(spark, path)


class UnionStore(Store):
    """One table of all vertices and one of all edges: the layout without an index by label."""

    layout = "union"

    def __init__(self, inner: Store):
        super().__init__(inner.spark, inner._vertices, inner._edges, {k: v for k, v in inner.endpoints.items()})
        self._inner = inner

    def _several(self, kind: str, labels: Iterable[str], props: Iterable[str] | None) -> DataFrame:
        every = self._inner._several(kind, (), None)
        fixed = ["id", "label"] if kind == "vertex" else ["id", "sid", "tid", "label"]
        out = every.where(F.col("label").isin(*labels)) if labels else every
        return out.select(*fixed, *[c for c in every.columns if c not in fixed and (props is None or c in props)])


class GraphSet:
    """Graphs that may overlap: heads (id, label, props), vertices and edges with ``graph_ids``."""

    def __init__(self, heads: DataFrame, vertices: DataFrame, edges: DataFrame):
        self.heads, self.vertices, self.edges = heads, vertices, edges

    def bridge(self) -> DataFrame:
        """(graph_id, kind, id): membership as rows, the form for sets with very many graphs."""
        v = self.vertices.select(F.explode("graph_ids").alias("graph_id"), F.lit("vertex").alias("kind"), "id")
        e = self.edges.select(F.explode("graph_ids").alias("graph_id"), F.lit("edge").alias("kind"), "id")
        return v.unionByName(e)


class PropertyGraph:
    """A single graph: a store and a head; the matching operator starts here."""

    def __init__(self, store: Store, head_id: int = 0, label: str = "Graph", props: Mapping[str, str] | None = None):
        self.store, self.head_id, self.label, self.props = store, head_id, label, dict(props or {})
        self._stats = store.statistics

    @property
    def head(self) -> DataFrame:
        return self.store.spark.createDataFrame([(self.head_id, self.label, self.props)], "id bigint, label string, props map<string,string>")

    def as_set(self, v_labels: Iterable[str] = (), e_labels: Iterable[str] = ()) -> GraphSet:
        own = F.array(F.lit(self.head_id).cast("bigint")).alias("graph_ids")
        v, e = self.store.vertices(v_labels), self.store.edges(e_labels)
        return GraphSet(self.head, v.select("*", own), e.select("*", own))

    def stats(self, v_labels: Iterable[str] | None = None, e_labels: Iterable[str] | None = None):
        """Statistics of the labels named (all, with the totals, by default); each label is counted once."""
        from patternspark.stats import GraphStats, collect, ensure

        if v_labels is None or e_labels is None:
            if self._stats is None or not self._stats.overall[0]:
                self._stats = collect(self.store)
        else:
            self._stats = self._stats or GraphStats()
            ensure(self._stats, self.store, v_labels, e_labels)
        return self._stats

    def match(self, text: str, vertices: str = HOMO, edges: str = ISO, params: Mapping[str, object] | None = None, **options):
        """Every match of the pattern ``text`` under the two rules; nothing runs before an action on the result."""
        from patternspark.match import match

        return match(self, text, Morphism(vertices, edges), params or {}, **options)
