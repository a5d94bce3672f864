"""Raking goes on until its marginals are met, or says how far off they are."""

import logging

from patternspark.llm import mixing

TARGET = "_source string, share double"


def test_slow_tables_are_raked_to_their_targets(spark, caplog):
    # Nearly all tokens on the diagonal: each round moves little.
    rows = [(f"s{i}", f"g{j}", "x", 1000.0 if i == j else 20.0) for i in range(3) for j in range(3)]
    cells = spark.createDataFrame(rows, "_source string, _lang string, _topic string, tokens double")
    source = spark.createDataFrame([("s0", 0.34), ("s1", 0.33), ("s2", 0.33)], TARGET)
    lang = spark.createDataFrame([("g0", 0.32), ("g1", 0.34), ("g2", 0.34)], "_lang string, share double")
    with caplog.at_level(logging.WARNING, logger=mixing.__name__):
        raked = mixing.rake(cells, {"_source": source, "_lang": lang}).toPandas()
    assert not caplog.records
    assert abs(raked.groupby("_source").weight.sum() - [0.34, 0.33, 0.33]).max() <= mixing.TOLERANCE
    assert abs(raked.groupby("_lang").weight.sum() - [0.32, 0.34, 0.34]).max() <= mixing.TOLERANCE


def test_contradicting_targets_are_reported(spark, caplog):
    cells = spark.createDataFrame([("a", "en", "x", 10.0), ("b", "de", "x", 10.0)], "_source string, _lang string, _topic string, tokens double")
    source = spark.createDataFrame([("a", 0.9), ("b", 0.1)], TARGET)
    with caplog.at_level(logging.WARNING, logger=mixing.__name__):
        mixing.rake(cells, {"_source": source}, rounds=4)
    assert "0.4" in caplog.text
