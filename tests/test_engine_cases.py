"""Open ranges, expansion strategies, typed contradictions, whole elements, stored statistics, CSV values, open matches."""

import random
import uuid

import pytest

from patternspark import workloads
from patternspark.baseline import SmallGraph, brute_force
from patternspark.lang import parse
from patternspark.model import HOMO, ISO, LabelStore, Morphism, PropertyGraph
from patternspark.operators.expand import EndlessPaths
from patternspark.query import build
from tests.helpers import rows_of, small_graph, small_store
from tests.test_matching import canonical, mine

D = "/root/testdata/sf0.001"


def chain(n):
    return SmallGraph({k: ("A", {"name": str(k)}) for k in range(n + 1)}, {100 + k: ("e", k, k + 1, {}) for k in range(n)})


def test_open_ranges_end_where_paths_end(spark):
    graph = small_graph(spark, chain(14))
    for text, n in (("*", 14), ("*2..", 13), ("*0..", 15)):
        assert graph.match(f"MATCH (a:A)-[p:e{text}]->(b:A) WHERE a.name = '0' RETURN b.name AS b").count() == n
    assert graph.match("MATCH (a:A)-[p:e*]->(b:A) RETURN *", vertices=ISO, edges=HOMO).count() == 14 * 15 // 2
    with pytest.raises(EndlessPaths):
        graph.match("MATCH (a:A)-[p:e*]->(b:A) RETURN *", HOMO, HOMO).count()
    assert graph.match("MATCH (a:A)-[p:e*]->(b:A) RETURN *", HOMO, HOMO, max_hops=15).count() == 105
    with pytest.raises(ValueError, match="upper bound"):
        graph.match("MATCH (a:A)-[p:e*]->(b:A) RETURN *", HOMO, HOMO, expand="doubling").count()


@pytest.mark.parametrize("seed", [3, 4])
@pytest.mark.parametrize("text", ["MATCH (a)-[p:e*0..4]->(b) RETURN a.name AS x", "MATCH (a)-[p:e*1..5]->(a) RETURN a.name AS x", "MATCH (a)-[x:e]->(b), (b)-[p:e*2..4]->(a) RETURN a.name AS x, b.name AS y", "MATCH (a)-[p:e*0..4]->(b)-[q:e|f*1..2]-(c) RETURN c.name AS x"])
def test_chain_and_loop_against_brute_force(spark, text, seed):
    r = random.Random(seed)
    g = SmallGraph({k: (r.choice("AB"), {"name": f"n{k}"}) for k in range(1, 6)}, {100 + k: (r.choice("eef"), r.randint(1, 5), r.randint(1, 5), {}) for k in range(6)})
    for k, label in enumerate("ABef"):
        if label in "AB":
            g.vertices.setdefault(91 + k, (label, {"name": label}))
        else:
            g.edges.setdefault(190 + k, (label, 91, 92, {}))
    graph, qg = small_graph(spark, g), build(parse(text))
    for v, e in ((HOMO, ISO), (ISO, ISO), (ISO, HOMO), (HOMO, HOMO)):
        want = canonical(brute_force(g, qg, Morphism(v, e)), qg)
        for options in ({"expand": "chain"}, {"expand": "loop", "stride": 2}):
            result = graph.match(text, v, e, **options)
            assert canonical(mine(result), qg) == want, (v, e, options)
        names = sorted(result.table().columns)
        assert result.table().count() == len(want) and names == sorted(i.name for i in qg.ret.items)


def test_values_of_two_types_do_not_contradict(spark):
    graph = small_graph(spark, SmallGraph({1: ("A", {"name": "1"}), 2: ("A", {"name": "2"})}, {5: ("e", 1, 2, {})}))
    count = lambda cond: graph.match(f"MATCH (a:A) WHERE {cond} RETURN a.name AS n").count()
    assert count("a.name = '1' AND a.name = 1") == 1 and count("a.name = '1' AND a.name = 2") == 0
    assert count("a.name = '1' AND a.name = '2'") == 0 and build(parse("MATCH (a:A) WHERE a.x = 1 AND a.x = 2 RETURN *")).empty


def test_properties_returns_the_whole_element(spark):
    graph = small_graph(spark, SmallGraph({1: ("A", {"name": "x", "age": "3"}), 2: ("A", {"name": "y"})}, {5: ("e", 1, 2, {"w": "9"})}))
    (row,) = graph.match("MATCH (a:A)-[x:e]->(b:A) RETURN properties(a) AS p, properties(x) AS q, properties(b) AS r").table().collect()
    assert row.p.asDict() == {"name": "x", "age": "3"} and row.q.asDict() == {"w": "9"} and row.r.asDict() == {"name": "y", "age": None}


def test_statistics_are_kept_with_the_store(spark, tmp_path):
    from patternspark.sources.parquet import open_store, write_store

    store = small_store(spark, chain(5))
    write_store(store, str(tmp_path / "s"))
    graph = PropertyGraph(open_store(spark, str(tmp_path / "s")))
    assert graph.store.asked == []
    stats = graph.stats()
    assert graph.store.asked == [] and stats.vertices == {"A": 6} and stats.edges == {"e": (5, 5, 5)} and stats.overall == (6, 5, 5, 5)
    assert stats.__dict__ == PropertyGraph(store).stats().__dict__
    assert graph.match("MATCH (a:A)-[x:e]->(b:A) RETURN *").count() == 5


def test_csv_data_source_undoes_escapes(spark, tmp_path):
    from patternspark.sources.csv import read_csv, write_csv
    from patternspark.sources.datasource import GraphCsvSource

    values = ["n;2|x", "a\\sb", "line\nend\r", "", None, "\\e", "plain"]
    vertices = spark.createDataFrame([(k, v, str(k)) for k, v in enumerate(values)], "id bigint, name string, k string")
    edges = spark.createDataFrame([(9, 0, 1, "|;")], "id bigint, sid bigint, tid bigint, note string")
    store = LabelStore(spark, {"A": lambda: vertices}, {"e": lambda: edges}, {"e": (["A"], ["A"])})
    write_csv(store, str(tmp_path / "g"))
    spark.dataSource.register(GraphCsvSource)
    read = lambda kind, label: spark.read.format("graphcsv").option("path", str(tmp_path / "g")).option("kind", kind).option("label", label).load()
    assert {r.id: r.props[0] for r in read("vertices", "A").collect()} == dict(enumerate(values))
    assert [(r.id, r.sid, r.tid, r.props) for r in read("edges", "e").collect()] == [(9, 0, 1, ["|;"])]
    back = read_csv(spark, str(tmp_path / "g"))
    assert {r.id: r.name for r in back.table("vertex", "A").collect()} == dict(enumerate(values))
    assert [tuple(r) for r in back.table("edge", "e").collect()] == [(9, 0, 1, "|;")]


def test_open_matches_keep_every_open_event(spark, tmp_path):
    from patternspark import streaming

    rows = [(1, "2024-01-01 00:00:01", 7, "A"), (2, "2024-01-01 00:00:02", 7, "A"), (3, "2024-01-01 00:00:03", 7, "B"), (4, "2024-01-01 00:00:04", 8, "B"), (5, "2024-01-01 00:00:05", 7, "B"), (6, "2024-01-01 00:00:06", 8, "A")]
    df = spark.createDataFrame(rows, "event_id bigint, t string, user_id bigint, event_type string").selectExpr("event_id", "CAST(t AS timestamp_ntz) AS ts", "user_id", "event_type", "1.0D AS value", "'' AS props")
    df.coalesce(1).write.parquet(str(tmp_path / "ev"))
    found = streaming.open_matches(streaming.edge_stream(spark, str(tmp_path / "ev")), "user_id", "A", "B")
    got = streaming.run_available(found, f"o{uuid.uuid4().hex}", "append").collect()
    assert sorted((r.first_id, r.second_id) for r in got) == [(1, 3), (1, 5), (2, 3), (2, 5)]


@pytest.mark.parametrize("name", "expand_open expand_open_answers expand_chain expand_loop_properties fn_properties w2_high_viso w3_medium".split())
def test_new_queries_equal_sql(spark, duck, name):
    got = workloads.queries()[name](spark, D).toPandas()
    want = duck.execute(workloads.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and rows_of(got) == rows_of(want)
