"""Pre-computed statistics of a graph and the cardinality rules that use them."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternspark.model import Store


@dataclass
class GraphStats:
    """Counts by label; for edges also distinct sources and targets; optionally distinct values of properties."""

    vertices: dict[str, int] = field(default_factory=dict)
    edges: dict[str, tuple[int, int, int]] = field(default_factory=dict)
    overall: tuple[int, int, int, int] = (0, 0, 0, 0)  # vertices, edges, distinct sources, distinct targets
    ndv: dict[str, int] = field(default_factory=dict)

    def vertex_count(self, labels: Iterable[str]) -> float:
        return float(sum(self.vertices.get(x, 0) for x in labels)) if labels else float(self.overall[0])

    def edge_counts(self, labels: Iterable[str]) -> tuple[float, float, float]:
        if not labels:
            return tuple(map(float, self.overall[1:]))
        own = [self.edges.get(x, (0, 0, 0)) for x in labels]
        return tuple(float(sum(x[k] for x in own)) for k in range(3))

    def values(self, labels: Iterable[str], key: str) -> int | None:
        own = [self.ndv[f"{x}.{key}"] for x in labels if f"{x}.{key}" in self.ndv]
        return max(own) if own else None


def stats_frame(store: Store, exact: bool = True, v_labels: Iterable[str] | None = None, e_labels: Iterable[str] | None = None, rsd: float = 0.02) -> DataFrame:
    """(kind, label, n, distinct_src, distinct_tgt): two aggregates, each a partial one before its exchange."""
    distinct = (lambda c: F.count_distinct(c)) if exact else (lambda c: F.approx_count_distinct(c, rsd))
    none = F.lit(None).cast("bigint")
    parts = []
    if v_labels is None or v_labels:
        v = store.vertices(v_labels or (), ()).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
        parts.append(v.select(F.lit("vertex").alias("kind"), "label", "n", none.alias("distinct_src"), none.alias("distinct_tgt")))
    if e_labels is None or e_labels:
        e = store.edges(e_labels or (), ()).groupBy("label").agg(F.count(F.lit(1)).alias("n"), distinct("sid").alias("distinct_src"), distinct("tid").alias("distinct_tgt"))
        parts.append(e.select(F.lit("edge").alias("kind"), "label", "n", "distinct_src", "distinct_tgt"))
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def overall_frame(store: Store) -> DataFrame:
    """One row: vertices, edges, distinct sources, distinct targets."""
    v = store.vertices((), ()).agg(F.count(F.lit(1)).alias("vertices"))
    e = store.edges((), ()).agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("sid").alias("distinct_src"), F.count_distinct("tid").alias("distinct_tgt"))
    return v.join(e)


def collect(store: Store, exact: bool = True, properties: Iterable[tuple[str, str]] = ()) -> GraphStats:
    """Run the statistics jobs over all labels; only a row per label comes back to the driver."""
    out = GraphStats()
    ensure(out, store, store.vertex_labels, store.edge_labels, exact)
    out.overall = tuple(overall_frame(store).first()) if exact else (sum(out.vertices.values()), *(sum(x[k] for x in out.edges.values()) for k in range(3)))
    for label, key in properties:
        out.ndv[f"{label}.{key}"] = store.vertices([label], [key]).agg(F.approx_count_distinct(key)).first()[0]
    return out


def ensure(out: GraphStats, store: Store, v_labels: Iterable[str], e_labels: Iterable[str], exact: bool = True) -> None:
    """Add the labels that are not yet counted, in one job."""
    vs, es = [x for x in v_labels if x not in out.vertices], [x for x in e_labels if x not in out.edges]
    if not vs and not es:
        return
    frame = stats_frame(store, exact, vs, es)
    for r in frame.collect():
        if r["kind"] == "vertex":
            out.vertices[r["label"]] = r["n"]
        else:
            out.edges[r["label"]] = (r["n"], r["distinct_src"], r["distinct_tgt"])
    out.vertices.update({x: 0 for x in vs if x not in out.vertices})
    out.edges.update({x: (0, 0, 0) for x in es if x not in out.edges})


def degree_report(store: Store, label: str, top: int = 100) -> DataFrame:
    """(hub, n): the vertices of most in-edges of a label, for salting and for the skew report."""
    return store.edges([label], ()).groupBy(F.col("tid").alias("hub")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "hub").limit(top)


@dataclass(frozen=True)
class Est:
    """Estimated rows and distinct values by variable."""

    rows: float
    distinct: dict[str, float] = field(default_factory=dict)

    def of(self, var: str) -> float:
        return max(1.0, min(self.distinct.get(var, self.rows), max(self.rows, 1.0)))


def join_estimate(a: Est, b: Est, shared: Iterable[str]) -> Est:
    """Rows of a join: the product over the larger distinct count of each shared variable."""
    rows = a.rows * b.rows
    for v in shared:
        rows /= max(a.of(v), b.of(v))
    distinct = {}
    for v in {*a.distinct, *b.distinct}:
        own = [x.of(v) for x in (a, b) if v in x.distinct]
        distinct[v] = min([*own, max(rows, 1.0)])
    return Est(rows, distinct)


SAVED = "kind string, label string, n bigint, distinct_src bigint, distinct_tgt bigint"


def save_frame(spark: SparkSession, stats: GraphStats, path: str) -> None:
    """Statistics as a small table beside a store."""
    rows = [("vertex", k, n, None, None) for k, n in stats.vertices.items()] + [("edge", k, *x) for k, x in stats.edges.items()] + [("values", k, n, None, None) for k, n in stats.ndv.items()]
    rows += [("overall", "vertices", stats.overall[0], None, None), ("overall", "edges", *stats.overall[1:])]
    spark.createDataFrame(rows, SAVED).coalesce(1).write.mode("overwrite").parquet(path)


def load_frame(spark: SparkSession, path: str) -> GraphStats:
    """The statistics that ``save_frame`` wrote: a row for each label."""
    out, totals = GraphStats(), {}
    for kind, label, n, src, tgt in spark.read.schema(SAVED).parquet(path).collect():
        if kind == "vertex":
            out.vertices[label] = n
        elif kind == "edge":
            out.edges[label] = (n, src, tgt)
        elif kind == "values":
            out.ndv[label] = n
        else:
            totals[label] = (n,) if label == "vertices" else (n, src, tgt)
    out.overall = (*totals.get("vertices", (0,)), *totals.get("edges", (0, 0, 0)))
    return out
