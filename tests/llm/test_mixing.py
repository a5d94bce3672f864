"""The volume that mixing keeps."""

import numpy as np
import pytest

from patternspark.llm import mixing

CELLS = "_source string, _lang string, _topic string, tokens double, weight double"


def cells(spark, tokens, weights):
    rows = [(f"s{k}", None if k % 2 else "en", "x", float(t), float(w)) for k, (t, w) in enumerate(zip(tokens, weights, strict=True))]
    return spark.createDataFrame(rows, CELLS)


@pytest.mark.parametrize("keep", [0.0, 0.05, 0.3, 0.9, 1.0])
@pytest.mark.parametrize("scale", [1, 5000])
def test_kept_share_is_the_one_asked_for(spark, keep, scale):
    tokens = np.array([5.0, *(np.array([400.0, 900.0, 60.0, 3000.0, 1200.0]) * scale)])
    weight = tokens**0.4 / (tokens**0.4).sum()
    got = mixing.rates(cells(spark, tokens, weight), keep).toPandas().sort_values("_source").rate.to_numpy()
    assert np.isclose((got * tokens).sum(), keep * tokens.sum()) and (got <= 1).all()
    free = got < 1
    factor = (got * tokens / weight)[free]
    assert np.allclose(factor, factor[:1]) and (got[~free] * tokens[~free] <= factor.max(initial=np.inf) * weight[~free] + 1e-9).all()


def test_cells_of_weight_zero_are_not_drawn(spark):
    got = mixing.rates(cells(spark, [10, 20, 70], [0.5, 0.5, 0]), 0.6).toPandas().sort_values("_source").rate.tolist()
    assert got == [1.0, 1.0, 0.0]


def test_a_stray_document_does_not_empty_the_sample(spark):
    docs = spark.createDataFrame([(k, "word " * 50, "en" if k % 3 else "de", f"s{k % 4}") for k in range(2000)], "doc_id bigint, text string, lang string, source string")
    stray = docs.unionByName(spark.createDataFrame([(9999, "a b c d e", "zz", "stray")], docs.schema))
    for d in (docs, stray):
        got = mixing.report(d).toPandas()
        assert abs((got.rate * got.tokens).sum() / got.tokens.sum() - mixing.KEEP) < 1e-4
        assert abs(got.kept.mean() - mixing.KEEP) < 0.04
        assert mixing.sampled(d).count() == got.kept.sum()
