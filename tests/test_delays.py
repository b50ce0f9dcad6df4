"""Answers one by one over edges that are made where a search goes, against plain loops and the stored index."""

import random

import pytest

from closeset import graphs, queries, workloads
from closeset.api import KeywordGraph
from closeset.operators import star
from closeset.operators.spaces import split, whole


def plain_best(rows, space, r):
    """star.LocalReach.best() by loops over all rows."""
    near = {}
    for ci, c, pos, v, d in rows:
        fixed, banned = space.fixed[pos - 1], space.banned[pos - 1]
        if d <= r and (v == fixed if fixed is not None else v not in banned):
            near.setdefault((ci, c), {}).setdefault(pos, []).append((d, v))
    found = [(sum(min(x)[0] for x in by.values()), tuple(min(by[p])[1] for p in sorted(by)), c) for (_, c), by in near.items() if len(by) == len(space.fixed)]
    return min(found, default=None)


def test_best_stars_by_loops(spark):
    """The best of a space and of the spaces it is split into, with ties, missing nodes and smaller radii."""
    rng = random.Random(5)
    rows = sorted({(rng.randint(1, 2), rng.randint(1, 9), p, 10 * p + v): rng.randint(0, 4) for p in (1, 2, 3) for v in range(5) for _ in range(9)}.items())
    rows = [(*key, d) for key, d in rows]
    local = star.LocalReach(spark.createDataFrame(rows, "ci int, c long, pos int, v long, d long"))
    spaces, seen = [whole(3)], 0
    while spaces and seen < 80:
        space = spaces.pop(0)
        for r in (9, 3):
            assert local.within(r).best(space) == plain_best(rows, space, r)
        seen += 1
        if found := local.best(space):
            spaces += split(space, found[1])
    assert seen > 40 and star.LocalReach(spark.createDataFrame([], "ci int, c long, pos int, v long, d long")).best(whole(3)) is None


@pytest.mark.parametrize(("rank_by", "every_node", "k"), [("pair", False, 50), ("star", True, 3), ("star", True, 50)])
def test_same_as_with_the_index(spark, sf, rank_by, every_node, k):
    g, work, held = workloads.near_index(spark, sf), {}, {}
    q, near = g.halved(workloads.brands_of(3), 10_500)
    full = KeywordGraph(graphs.trade(spark, sf))
    want = list(full.answers(full.query(q.terms, q.r), k, rank_by, every_node=every_node, work=held))
    assert list(g.answers(q, k, rank_by, every_node=every_node, work=work, near=near)) == want != []
    assert rank_by == "star" or work == held  # the same spaces, the same queue


def test_few_balls_and_distances(spark, sf, monkeypatch):
    """Best cores come from the half balls that pairs were found by, and distances of all the query's nodes are not asked for."""
    g, grown = workloads.near_index(spark, sf), []
    monkeypatch.setattr(type(g.relations), "index", lambda self, nodes, r, keep=False, own=type(g.relations).index: grown.append((nodes.count(), r)) or own(self, nodes, r, keep))
    q, near = g.halved(workloads.brands_of(3), 10_500)
    n = q.content.count()
    assert len(list(g.answers(q, 1, "star", every_node=True, near=near))) == 1 and all(r < 6_000 for _, r in grown)
    grown.clear()
    assert len(list(g.answers(q, 5))) == 5 and all(nodes < n for nodes, _ in grown)


def test_degrees_of_passes(spark, sf, monkeypatch):
    """Orders get their customer's edge in their own pass."""
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(queries.graphs.trade_relations(spark, sf).deg)
    monkeypatch.setattr(graphs, "LINES", 0)
    assert rows(graphs.trade_relations(spark, sf).deg) == want
