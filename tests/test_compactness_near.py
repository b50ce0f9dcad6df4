"""Compactness over edges that are made where a search goes, against the stored index of all parts."""

import pytest

from closeset import queries, workloads
from closeset.operators import community


def test_same_as_with_the_index(spark, sf):
    """Same diameters and numbers of nodes."""
    rows = lambda df: sorted(map(tuple, df.collect()))
    g = queries.trade_index(spark, sf)
    want = rows(workloads.compactness_of(g, [(workloads.brands_of(l), 10_000) for l in (2, 3)], 10))
    assert rows(workloads.compactness_near(workloads.near_index(spark, sf), workloads.brands_of(3), (2, 3), 10_000, 10)) == want != []


def test_no_stored_index(spark, sf, monkeypatch):
    """The query asks for no balls of all parts, which no disk holds at sixty times the tables."""
    monkeypatch.setattr(queries.index, "stored", lambda *a, **b: pytest.fail("an index of all parts was asked for"))
    rows = spark.createDataFrame([(2, "star", 1, 9, 3)], "l int, method string, rank int, diameter long, n_nodes long")
    asked = []
    monkeypatch.setattr(workloads, "compactness_near", lambda g, *a: asked.append((g.relations is not None, *a)) or rows)
    assert queries.QUERIES["compactness"](spark, sf).count() == 1
    assert asked == [(True, workloads.brands_of(4), (2, 3, 4), 10_000, 10)]


@pytest.mark.parametrize("k", [3, 400])
def test_first_communities(spark, sf, k):
    """The k best cores are those of balls of the whole radius, also where half the radius is too little."""
    g = workloads.near_index(spark, sf)
    q = g.query(workloads.brands_of(2), 11_000)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(g.first_communities(q, k, g.near_reach(q))[0]) == rows(community.topk(q.content, g.reach(q), 2, 11_000, k))
