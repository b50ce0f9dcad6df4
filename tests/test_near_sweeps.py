"""Workloads over edges that are made where a search goes, against the stored index of all parts."""

import pytest

from closeset import graphs, queries, workloads
from closeset.api import KeywordGraph


@pytest.mark.parametrize("name", ["delays", "quality_by_radius"])
def test_no_stored_index(spark, sf, name, monkeypatch):
    """No search asks for the balls of all parts, which no disk holds at sixty times the tables."""
    def asked(*a, **b):
        raise LookupError("an index of all parts was asked for")

    monkeypatch.setattr(queries.index, "stored", asked)
    assert queries.QUERIES[name](spark, sf).count() > 0


def test_few_distances_are_asked_for(spark, sf, monkeypatch):
    """Same rows as from a table of all distances, and pairs beyond the radius are looked for around first answers alone."""
    terms, radii = workloads.brands_of(3), (11_000, 12_000)
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(workloads.quality(KeywordGraph(graphs.trade(spark, sf)), terms, radii, 6))
    g, asked = workloads.near_index(spark, sf), []
    monkeypatch.setattr(KeywordGraph, "among", lambda self, nodes, r, own=KeywordGraph.among: asked.append(len(nodes)) or own(self, nodes, r))
    assert rows(workloads.quality(g, terms, radii, 6)) == want != []
    assert sum(asked) < g.query(terms, 12_000).content.select("node_id").distinct().count()


def test_close_sets_are_bounded(spark, sf, monkeypatch):
    """Close sets of a radius are not listed beyond the k-th of the radius before."""
    bounds = []
    monkeypatch.setattr(workloads.exact, "enumerate_sets", lambda *a, own=workloads.exact.enumerate_sets, bound=None, **b: bounds.append(bound) or own(*a, bound=bound, **b))
    got = workloads.quality(workloads.near_index(spark, sf), workloads.brands_of(2), (10_000, 11_000), 3).where("rank = 3").orderBy("r").collect()
    assert [x["pct_close"] for x in got] == [100, 100] and bounds[0] is None and bounds[1] is not None
