import pytest

from patternspark import workloads
from patternspark.model import PropertyGraph
from patternspark.plans import DpPlanner, GreedyPlanner, WorstPlanner
from patternspark.query import build
from patternspark.lang import parse
from patternspark.sources.commerce import commerce
from patternspark.stats import GraphStats
from tests.helpers import rows_of

D = "/root/testdata/sf0.001"
SOME = "w1_low w2_low_vhomo w3_all w4_profile w4_factorised_count w5_hi w5_ii w6_viso w8_basic w10_referred expand_reach expand_recursive value_join optional_pattern not_exists_pattern fn_string fn_null_case subgraph exclude set_union set_difference collection_membership w17_missing_ne csv_roundtrip".split()


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, duck, name):
    got = workloads.queries()[name](spark, D).toPandas()
    want = duck.execute(workloads.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and rows_of(got) == rows_of(want)


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 651


#: Statistics of the commerce graph at sf0.01.
STATS = GraphStats({"Customer": 1500, "PartName": 64, "Segment": 5, "Nation": 25, "Supplier": 100}, {"refers": (1987, 150, 150), "likes": (6875, 1464, 64), "buysFrom": (1342, 767, 100), "livesIn": (1500, 1500, 25), "lists": (1500, 5, 1500), "vips": (153, 5, 153)}, (1, 1, 1, 1))


def test_estimates_and_orders(spark):
    store = commerce(spark, D)
    bare = lambda text: build(parse(text.split(" RETURN")[0] + " RETURN *"))
    p = GreedyPlanner(STATS).plan(bare(workloads.W5), store)
    assert round(p.est.rows) == 2324 and round(p.children[0].est.rows) == 26321
    p = GreedyPlanner(STATS).plan(bare(workloads.W6), store)
    assert sorted(round(n.est.rows) for n in p.walk() if n.children) == [685, 3215, 9331]
    for text in (workloads.W4, workloads.W5, workloads.W6):
        costs = [kind(STATS).plan(bare(text), store).cost for kind in (DpPlanner, GreedyPlanner, WorstPlanner)]
        assert costs == sorted(costs)


def test_scan_prunes_and_pushes_down(spark):
    plan = PropertyGraph(commerce(spark, D)).match("MATCH (c:Customer) WHERE c.segment = 'BUILDING' RETURN c.name AS name").table()._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(c_mktsegment), EqualTo(c_mktsegment,BUILDING)]" in plan and "c_acctbal" not in plan.split("FileScan")[1]


def test_streams(spark, tmp_path):
    import uuid

    from patternspark import streaming

    folder = str(tmp_path / "events")
    spark.read.parquet(f"{D}/events.parquet").repartition(2).write.parquet(folder)
    stream = streaming.edge_stream(spark, folder)
    for kind, size, more in (("sliding", "1 day", "12 hours"), ("session", "30 minutes", None)):
        got = streaming.run_available(streaming.window_counts(stream, kind, size, more, watermark="90 days"), f"w{uuid.uuid4().hex}")
        want = streaming.window_counts(spark.read.parquet(f"{D}/events.parquet"), kind, size, more)
        assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    delta = streaming.match_delta(stream, spark.createDataFrame([(1, "a")], "user_id bigint, name string"), {"user_id": "user_id"})
    got = streaming.run_available(delta, f"d{uuid.uuid4().hex}", "append").count()
    assert got == spark.read.parquet(f"{D}/events.parquet").where("user_id = 1").count()
