import pytest

from patternspark.lang import PatternError, parse, simplify
from patternspark.lang.ast import Edge, HasLabel, Lit, Node, Op, Prop
from patternspark.lang.simplify import conjuncts, contradictory
from patternspark.query import build


def test_tree_of_a_pattern():
    q = parse("MATCH (a:X)-[e:y|:z*1..3]->(b {k: 1})<-[]-() WHERE a.p <> b.p RETURN a.p AS one")
    a, e, b, f, c = q.paths[0]
    assert a == Node("a", ("X",), (), a.at) and e == Edge("e", ("y", "z"), (), "out", (1, 3), e.at)
    assert b.props == (("k", Lit(1)),) and f.direction == "in" and c.var is None
    assert q.where == Op("<>", (Prop("a", "p"), Prop("b", "p"))) and q.ret.items[0].name == "one"


@pytest.mark.parametrize("text,hops", [("*", (1, None)), ("*2", (2, 2)), ("*2..", (2, None)), ("*..4", (1, 4)), ("*0..10", (0, 10))])
def test_hop_ranges(text, hops):
    assert parse(f"MATCH (a)-[:x{text}]->(b) RETURN *").paths[0][1].hops == hops


@pytest.mark.parametrize(
    "text,at",
    [("MATCH (a RETURN *", 9), ("MATCH (a)-[:x*3..1]->(b) RETURN *", 14), ("CREATE (a) RETURN a", 0), ("MATCH (:a:B) RETURN *", 9), ("MATCH (a) RETURN a.", 19), ("MATCH (a) WHERE a.x ! 1 RETURN *", 20)],
)
def test_errors_name_their_place(text, at):
    with pytest.raises(PatternError) as e:
        parse(text)
    assert e.value.at == at


def test_undefined_variables_are_refused():
    with pytest.raises(PatternError, match="returned but not bound"):
        build(parse("MATCH (a:X) RETURN b.name"))
    with pytest.raises(PatternError, match="not bound"):
        build(parse("MATCH (a:X) WHERE z.name = 1 RETURN a"))
    with pytest.raises(PatternError, match="has no value"):
        build(parse("MATCH (a:X) WHERE a.name = $x RETURN a"))
    with pytest.raises(PatternError, match="inside the edge"):
        build(parse("MATCH (a)-[p:x*1..2]->(b) WHERE p.w = 1 RETURN a"))


def test_simplification():
    q = simplify(parse("MATCH (a) WHERE NOT (a.x = 1 OR NOT a.y < 2) AND TRUE AND a.x <> 1 RETURN a"))
    assert conjuncts(q.where) == [Op("<>", (Prop("a", "x"), Lit(1))), Op("<", (Prop("a", "y"), Lit(2)))]
    q = simplify(parse("MATCH (a) WHERE a.x = 1 OR (a.y = 2 AND a.z = 3) RETURN a"))
    assert len(conjuncts(q.where)) == 2
    assert contradictory([Op("=", (Prop("a", "x"), Lit(1))), Op("=", (Prop("a", "x"), Lit(2)))])
    assert contradictory([HasLabel("a", ("X",)), HasLabel("a", ("Y",))])
    assert build(simplify(parse("MATCH (a:X) WHERE 1 > 2 RETURN a"))).empty


def test_predicates_are_placed_at_their_element():
    qg = build(parse("MATCH (a:X)-[e:y]->(b:Z) WHERE a.p = 1 AND e.q > 2 AND a.r < b.r RETURN b.s"))
    assert len(qg.vertices["a"].preds) == 1 and len(qg.edges["e"].preds) == 1 and [set(v) for v, _ in qg.cross] == [{"a", "b"}]
    assert qg.needed == {"a": {"r"}, "b": {"r", "s"}}
