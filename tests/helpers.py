"""Small graphs and comparison helpers."""

from __future__ import annotations

import pandas as pd

from patternspark.baseline import SmallGraph
from patternspark.model import LabelStore, PropertyGraph


def small_store(spark, g: SmallGraph) -> LabelStore:
    """A label store of a small graph; all properties are strings."""
    vertices, edges = {}, {}
    for v, (label, props) in g.vertices.items():
        vertices.setdefault(label, []).append((v, props))
    for e, (label, s, t, props) in g.edges.items():
        edges.setdefault(label, []).append((e, s, t, props))

    def table(rows, fixed):
        keys = sorted({k for r in rows for k in r[-1]})
        ddl = ", ".join([f"{c} bigint" for c in fixed] + [f"{k} string" for k in keys])
        data = [(*r[:-1], *(None if r[-1].get(k) is None else str(r[-1][k]) for k in keys)) for r in rows]
        return lambda: spark.createDataFrame(data, ddl)

    return LabelStore(spark, {k: table(r, ["id"]) for k, r in vertices.items()}, {k: table(r, ["id", "sid", "tid"]) for k, r in edges.items()})


def small_graph(spark, g: SmallGraph) -> PropertyGraph:
    return PropertyGraph(small_store(spark, g))


def social() -> SmallGraph:
    """Persons 10, 20, 30, a university 40, a city 50; edges 3 and 4 study, 5 to 8 know."""
    g = SmallGraph()
    g.vertices = {10: ("Person", {"name": "Alice", "gender": "female"}), 20: ("Person", {"name": "Eve", "yob": "1984"}), 30: ("Person", {"name": "Bob", "gender": "male"}), 40: ("University", {"name": "Uni Leipzig"}), 50: ("City", {"name": "Leipzig"})}
    g.edges = {1: ("located", 10, 50, {}), 2: ("located", 40, 50, {}), 3: ("study", 10, 40, {"year": "2015"}), 4: ("study", 20, 40, {"year": "2015"}), 5: ("know", 10, 20, {}), 6: ("know", 20, 10, {}), 7: ("know", 20, 30, {}), 8: ("know", 30, 20, {})}
    return g


def plain(value):
    if value is None or (pd.api.types.is_scalar(value) and pd.isna(value)):
        return ""
    if isinstance(value, bool):
        return str(value)
    if isinstance(value, (int, float)):
        return repr(round(float(value), 6))
    return str(pd.Timestamp(value)) if hasattr(value, "isoformat") else str(value)


def rows_of(df: pd.DataFrame) -> list[tuple]:
    df = df[sorted(df.columns)].astype(object)
    return sorted(tuple(map(plain, r)) for r in df.itertuples(index=False))
