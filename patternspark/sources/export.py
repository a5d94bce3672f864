"""Small results for people: edge lists and DOT text, both with an enforced bound."""

from __future__ import annotations

from pyspark.sql import DataFrame

BOUND = 1000


def edge_list(edges: DataFrame, limit: int = BOUND) -> list[tuple[int, int, int]]:
    rows = edges.select("id", "sid", "tid").orderBy("id").limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"more than {limit} edges; write the table instead")
    return [tuple(r) for r in rows]


def to_dot(edges: DataFrame, limit: int = BOUND) -> str:
    lines = [f'  {s} -> {t} [label="{e}"];' for e, s, t in edge_list(edges, limit)]
    return "\n".join(["digraph {", *lines, "}"])


def export(df: DataFrame, path: str, kind: str = "json") -> None:
    """JSON, ORC, CSV or Parquet by Spark's writers."""
    df.write.format(kind).save(path)


def run_through(df: DataFrame) -> None:
    """Compute every row and column and keep nothing: the sink for timing, since a count lets columns be pruned."""
    df.write.format("noop").mode("overwrite").save()
