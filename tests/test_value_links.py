"""Equal property values as links between parts of a pattern."""

from patternspark.lang import parse
from patternspark.plans import DpPlanner, GreedyPlanner
from patternspark.plans.nodes import BindJoin
from patternspark.query import build
from patternspark.sources.commerce import commerce
from patternspark.stats import GraphStats

D = "/root/testdata/sf0.001"
TEXT = "MATCH (a:Customer)-[:refers]->(b:Customer) WHERE a.nationkey = b.nationkey AND a.acctbal < b.acctbal RETURN a.custkey AS a, b.custkey AS b"
#: Counts of the commerce graph with customers and events 60 times those of sf0.1.
COUNTS = {"vertices": {"Customer": 900_000}, "edges": {"refers": (1_218_090, 90_000, 90_000)}}


def joins(spark, kind, **more):
    plan = kind(GraphStats(**COUNTS, **more)).plan(build(parse(TEXT)), commerce(spark, D))
    return [(n.kind, n.est.rows) for n in plan.walk() if isinstance(n, BindJoin)]


def test_few_values_do_not_join_before_edges(spark):
    for kind in (GreedyPlanner, DpPlanner):
        for more in ({}, {"ndv": {"Customer.nationkey": 25}}):
            assert [k for k, _ in joins(spark, kind, **more)] == ["join", "join"]


def test_counted_values_set_the_estimate(spark):
    text = "MATCH (a:Customer), (b:Customer) WHERE a.nationkey = b.nationkey RETURN a.custkey AS a, b.custkey AS b"
    for ndv, rows in (({}, 8.1e10), ({"Customer.nationkey": 25}, 3.24e10), ({"Customer.nationkey": 900_000}, 9e5), ({"Customer.nationkey": 10**9}, 9e5)):
        plan = GreedyPlanner(GraphStats(**COUNTS, ndv=ndv)).plan(build(parse(text)), commerce(spark, D))
        assert plan.kind == "value" and round(plan.est.rows) == rows
