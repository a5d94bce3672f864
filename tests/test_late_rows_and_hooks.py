"""Late rows of streams, the sink that keeps nothing, temporal pairs, and operators added through the registry."""

import os
import uuid
from dataclasses import dataclass

from pyspark.sql import functions as F

from patternspark import streaming
from patternspark.operators import lower
from patternspark.operators.join import bind_filter
from patternspark.plans.nodes import Plan
from patternspark.plans.planners import GreedyPlanner
from patternspark.sources.export import run_through
from tests.helpers import small_graph, social


def events(spark, path, *parts):
    """One file of events for each part, in order of time of writing."""
    for k, rows in enumerate(parts):
        df = spark.createDataFrame(rows, "event_id bigint, t string, user_id bigint, event_type string").selectExpr("event_id", "CAST(t AS timestamp_ntz) AS ts", "user_id", "event_type", "1.0D AS value", "'' AS props")
        df.coalesce(1).write.mode("append").parquet(str(path))
        for f in path.glob("part-*"):
            if f.stat().st_mtime > 1_600_000_000 + len(parts):
                os.utime(f, (1_600_000_000 + k, 1_600_000_000 + k))
    return streaming.edge_stream(spark, str(path))


def test_rows_behind_the_watermark_are_counted(spark, tmp_path):
    first = [(1, "2024-01-02 00:00:01", 7, "A")]
    second = [(2, "2024-01-01 00:00:01", 7, "A"), (3, "2024-01-01 05:00:00", 7, "B"), (4, "2024-01-02 00:00:05", 7, "A")]
    last = [(5, "2024-01-03 00:00:00", 7, "C")]
    # Spark holds a batch's rows against the watermark of the batch before, so one batch lies between.
    between = [(6, "2024-01-02 00:00:03", 7, "A")]
    stream = events(spark, tmp_path / "ev", first, between, second, last)
    out, late = streaming.run_counting_late(streaming.window_counts(stream, "tumbling", "1 hour", watermark="1 hour"), f"l{uuid.uuid4().hex}")
    assert late == 2
    assert [(r.event_type, r.n) for r in out.collect()] == [("A", 3)]


def test_no_late_rows_in_order(spark, tmp_path):
    stream = events(spark, tmp_path / "ev", [(1, "2024-01-01 00:00:01", 7, "A")], [(2, "2024-01-02 00:00:01", 7, "A")])
    _, late = streaming.run_counting_late(streaming.window_counts(stream, "tumbling", "1 hour", watermark="1 hour"), f"l{uuid.uuid4().hex}")
    assert late == 0


def test_temporal_pairs_equal_brute_force(spark):
    rows = [(k, f"2024-01-01 {k // 4:02d}:{k % 4 * 15:02d}:00", k % 3, "AB"[k % 2]) for k in range(40)]
    df = spark.createDataFrame(rows, "event_id bigint, t string, user_id bigint, event_type string").select("event_id", F.col("t").cast("timestamp").alias("ts"), "user_id", "event_type")
    got = streaming.temporal_pair(df.where("event_type = 'A'"), df.where("event_type = 'B'"), "user_id").collect()
    want = {(a, b) for a, _, u, x in rows for b, _, v, y in rows if u == v and (x, y) == ("A", "B") and 0 < b - a <= 4}
    assert want and {(r.first_id, r.second_id) for r in got} == want and len(got) == len(want)


def test_run_through_computes_every_row(spark):
    seen = spark.sparkContext.accumulator(0)

    def touch(batches):
        for b in batches:
            seen.add(len(b))
            yield b

    run_through(spark.range(1000).mapInPandas(touch, "id long"))
    assert seen.value == 1000


@dataclass
class KeepNamed(Plan):
    """An operator of a user's own: bindings whose first vertex bears a name."""

    source: Plan
    var: str

    @property
    def children(self):
        return (self.source,)


class NamedPlanner(GreedyPlanner):
    def plan(self, qg, store):
        inner = super().plan(qg, store)
        return KeepNamed(inner.est, inner.variables, inner, "a")


def test_registry_takes_further_operators(spark, monkeypatch):
    made = []

    def keep_named(lowering, node):
        df, schema = lowering.run(node.source)
        made.append(node)
        return bind_filter(df, schema, []).where(F.col(f"`{schema.properties[node.var, 'name']}`") == "Alice"), schema

    monkeypatch.setitem(lower.REGISTRY, KeepNamed, keep_named)
    graph = small_graph(spark, social())
    text = "MATCH (a:Person)-[x:know]->(b:Person) RETURN a.name AS a, b.name AS b"
    plain = graph.match(text).table()
    result = graph.match(text, planner=NamedPlanner(graph.stats()))
    assert plain.count() == 4
    assert [tuple(r) for r in result.table().collect()] == [("Alice", "Eve")]
    assert made and "KeepNamed" in result.explain()
