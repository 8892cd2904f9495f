"""Sampled and planted query graphs."""

import pytest

from sgmatch.operators import match as mt
from sgmatch.operators.graph import LabeledGraph
from sgmatch.plans.sampler import mean_degree, planted_query, sample_query


def test_planted_queries_reach_their_degree():
    for size, degree in ((6, 2), (8, 4), (12, 6), (18, 16)):
        q = planted_query(size, degree, 250)
        assert q.n == size and mean_degree(q) == degree and len(q.distances(0)) == size


def test_sample_is_connected_and_occurs(spark):
    v = spark.createDataFrame([(i, f"l{i % 3}") for i in range(12)], "vid long, vlabel string")
    e = spark.createDataFrame([(i, (i + s) % 12) for i in range(12) for s in (1, 2)], "src long, dst long")
    g = LabeledGraph.build(v, e)
    q = sample_query(g, 4, 2.0)
    assert q.n == 4 and mean_degree(q) <= 2.0 and q == sample_query(g, 4, 2.0)
    assert mt.match_raw(g, q).count() >= 1
    with pytest.raises(ValueError, match="no edge"):
        sample_query(LabeledGraph.build(v, e.limit(0)), 3)
