import random

import pytest

from patternspark.baseline import SmallGraph, brute_force
from patternspark.lang import parse
from patternspark.model import HOMO, ISO, Morphism, UnionStore, PropertyGraph
from patternspark.operators import packed
from patternspark.operators.expand import TooManyRows
from patternspark.query import build
from tests.helpers import small_graph, small_store, social

RULES = [(v, e) for v in (HOMO, ISO) for e in (HOMO, ISO)]
PATTERNS = [
    "MATCH (a)-[x:e]->(b) RETURN *",
    "MATCH (a)-[x:e]->(b)-[y:e]->(c) RETURN *",
    "MATCH (a:A)-[x:e]->(b)<-[y:f]-(c) RETURN *",
    "MATCH (a)-[x:e]->(b)-[y:e]->(c), (a)-[z:e|f]->(c) RETURN *",
    "MATCH (a)-[x:e]->(a) RETURN *",
    "MATCH (a)-[x:e]-(b) RETURN *",
    "MATCH (a:A)-[x:e]->(b), (c:B) RETURN *",
    "MATCH (a)-[x:e*0..2]->(b) RETURN *",
    "MATCH (a:A)-[x:e*1..3]->(b:B) RETURN *",
    "MATCH (a)-[x:e*1..3]->(a) RETURN *",
    "MATCH (a)-[x:e]->(b), (a)-[y:e*1..3]->(b) RETURN *",
    "MATCH (a:A)-[x:e*1..2]->(b)-[y:e*1..2]->(c) RETURN *",
]


def random_graph(seed: int) -> SmallGraph:
    r, g = random.Random(seed), SmallGraph()
    n = r.randint(3, 6)
    g.vertices = {k: (r.choice("AB"), {}) for k in range(1, n + 1)}
    g.edges = {100 + k: (r.choice("eef"), r.randint(1, n), r.randint(1, n), {}) for k in range(r.randint(3, 9))}
    for label in "AB":
        g.vertices.setdefault({"A": 91, "B": 92}[label], (label, {}))
    for k, label in enumerate("ef"):
        g.edges.setdefault(190 + k, (label, 91, 92, {}))
    return g


def canonical(rows, qg):
    out = []
    for m in rows:
        item = []
        for v in sorted({*qg.vertices, *qg.edges}):
            x = m[v]
            if v in qg.edges and qg.edges[v].hops:
                x = tuple(x[0]), tuple(x[1])
            item.append((v, x))
        out.append(tuple(item))
    return sorted(out, key=str)


def mine(result):
    rows = []
    for r in result.bindings().collect():
        m = r.asDict(recursive=True)
        for p in result.schema.paths:
            via = m[p]["via"]
            m[p] = (via[0::2], via[1::2])
        rows.append(m)
    return rows


@pytest.mark.parametrize("seed", [1, 2])
@pytest.mark.parametrize("text", PATTERNS)
def test_against_brute_force(spark, text, seed):
    g = random_graph(seed)
    graph, qg = small_graph(spark, g), build(parse(text))
    for v, e in RULES:
        want = canonical(brute_force(g, qg, Morphism(v, e)), qg)
        got = canonical(mine(graph.match(text, v, e)), qg)
        assert got == want, (v, e)


def test_options_do_not_change_the_answer(spark):
    g = random_graph(7)
    graph = small_graph(spark, g)
    text = "MATCH (a)-[x:e]->(b)-[y:e]->(c), (a)-[z:e*1..2]->(c) RETURN *"
    for v, e in RULES:
        n = graph.match(text, v, e).count()
        for options in ({"planner": "textual"}, {"planner": "dp"}, {"planner": "worst"}, {"expand": "loop"}, {"join_hint": "merge"}, {"selectivity": "ndv"}):
            assert graph.match(text, v, e, **options).count() == n
        assert PropertyGraph(UnionStore(small_store(spark, g))).match(text, v, e).count() == n
    edges = "MATCH (a)-[x:e]->(b)-[y:e]->(c)-[z:e|f]->(d) RETURN *"
    for v, e in RULES:
        assert graph.match(edges, v, e).count() == graph.match(edges, v, e, morphism_check="late").count()
    whole = graph.match("MATCH (a)-[p:e*1..3]->(b) RETURN *").count()
    assert whole == sum(graph.match(f"MATCH (a)-[p:e*{k}]->(b) RETURN *").count() for k in (1, 2, 3))


def test_worked_examples(spark):
    graph = small_graph(spark, social())
    study = graph.match("MATCH (p:Person)-[s:study]->(u:University) WHERE s.year > 2014 RETURN p.name AS p, u.name AS u")
    assert sorted(map(tuple, study.table().collect())) == [("Alice", "Uni Leipzig"), ("Eve", "Uni Leipzig")]
    assert sorted((r.p, r.s, r.u) for r in study.bindings().collect()) == [(10, 3, 40), (20, 4, 40)]
    paths = lambda v, e: sorted((r.e.tid, r.e.via) for r in graph.match("MATCH (a:Person)-[e:know*1..3]->(b:Person) WHERE a.name = 'Alice' RETURN *", v, e).bindings().collect())
    assert paths(HOMO, HOMO) == sorted([(20, [5]), (10, [5, 20, 6]), (30, [5, 20, 7]), (20, [5, 20, 6, 10, 5]), (20, [5, 20, 7, 30, 8])])
    assert paths(HOMO, ISO) == sorted([(20, [5]), (10, [5, 20, 6]), (30, [5, 20, 7]), (20, [5, 20, 7, 30, 8])])
    assert paths(ISO, HOMO) == [(20, [5]), (30, [5, 20, 7])]
    friends = lambda v: sorted(r.c for r in graph.match("MATCH (a:Person)-[:know]->(b:Person)-[:know]->(c:Person) WHERE a.name = 'Alice' RETURN id(c) AS c", v, HOMO).table().collect())
    assert friends(HOMO) == [10, 30] and friends(ISO) == [30]
    other = graph.match("MATCH (a:Person)-[e:know*1..3]->(b:Person) WHERE a.gender <> b.gender AND a.name = 'Alice' RETURN *")
    assert [(r.b, r.e.via) for r in other.bindings().collect()] == [(30, [5, 20, 7])]


def test_packed_rows():
    row = packed.pack_row([10, (5, 20, 7), 30], ["Alice", "Bob"])
    assert [packed.read_id(row, k) for k in range(3)] == [10, [5, 20, 7], 30]
    assert [packed.read_prop(row, k) for k in range(2)] == ["Alice", "Bob"] and len(row[0]) == 3 * packed.ENTRY.size
    both = packed.merge(row, packed.pack_row([40, (8,)], [None, "x"]))
    assert [packed.read_id(both, k) for k in range(5)] == [10, [5, 20, 7], 30, 40, [8]]
    assert [packed.read_prop(both, k) for k in range(4)] == ["Alice", "Bob", None, "x"]


def test_expansion_stops_early_and_guards(spark):
    g = SmallGraph({k: ("A", {}) for k in range(1, 5)}, {k: ("e", k, k + 1, {}) for k in range(1, 4)})
    graph = small_graph(spark, g)
    assert graph.match("MATCH (a:A)-[p:e*1..10]->(b:A) RETURN *", expand="loop").count() == 6
    with pytest.raises(TooManyRows):
        graph.match("MATCH (a:A)-[p:e*1..10]->(b:A) RETURN *", expand="loop", max_rows_per_hop=2).count()
    with pytest.raises(ValueError, match="not linked"):
        graph.match("MATCH (a:A), (b:A) RETURN *", max_cross_rows=3).count()


def test_only_asked_labels_are_opened_and_no_cartesian(spark):
    graph = small_graph(spark, social())
    result = graph.match("MATCH (p:Person)-[:study]->(u:University) RETURN p.name AS p")
    plan = result.table()._jdf.queryExecution().toString()
    assert {x for _, x in graph.store.asked} == {"Person", "study", "University"} and "CartesianProduct" not in plan


def test_result_graphs(spark):
    result = small_graph(spark, social()).match("MATCH (a:Person)-[x:know]->(b:Person) WHERE a.name = 'Alice' RETURN *")
    gs = result.as_graphs()
    (head,) = gs.heads.collect()
    assert head.props["a"] == "10" and head.props["b"] == "20"
    assert {(r.kind, r.id) for r in gs.bridge().where("graph_id <> 0").collect()} == {("vertex", 10), ("vertex", 20), ("edge", 5)}
    assert all(sorted(r.graph_ids) == sorted([0, head.id]) for r in gs.vertices.collect())
    cyc = small_graph(spark, social()).match("MATCH (a:Person)-[:know]->(b:Person)-[:know]->(a) RETURN *")
    assert cyc.count() == 4 and cyc.count_subgraphs() == 2
