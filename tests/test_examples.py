"""Worked examples and hand-made graphs."""

import pytest

from closeset import graphs, workloads
from closeset.api import KeywordGraph
from closeset.operators import community, distance, exact, measures, present, spaces, star


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


@pytest.fixture(scope="module")
def triangle(spark):
    """Two close pairs and a far one: a-b 2, b-c 2, a-c 4 by b; d is apart."""
    return KeywordGraph(graphs.from_pairs(spark, [(1, 2, 2), (2, 3, 2)], {1: "x", 2: "y", 3: "z", 4: "x"}))


def test_rankings_disagree(spark):
    got = {r["answer"]: (r["pair_weight"], r["tree_cost"], r["center_sum"]) for r in workloads.example_report(spark).collect()}
    assert got == {"a": (12000, 8000, 8000), "c": (14000, 7000, 7000)}


def test_radius_is_inclusive(triangle):
    assert rows(triangle.search(["x", "z"], 4, 5, "exact"), "v1", "v2", "weight") == [(1, 3, 4)]
    assert rows(triangle.search(["x", "z"], 3, 5, "exact"), "v1") == []


def test_absent_keyword(triangle):
    for method in ("exact", "star_all", "star_topk", "community_topk", "community_all"):
        assert triangle.search(["x", "nothing"], 10, 5, method).collect() == []


def test_one_keyword(triangle):
    assert rows(triangle.search(["x"], 5, 5, "exact"), "v1", "weight") == [(1, 0), (4, 0)]
    assert rows(triangle.search(["x"], 5, 5), "v1", "star") == [(1, 0), (4, 0)]


def test_leaves_around_a_centre(spark):
    """Leaves at r from the centre and 2r from each other: a star set, not a close set; the pair bound is tight."""
    g = KeywordGraph(graphs.from_pairs(spark, [(1, 2, 5), (1, 3, 5)], {1: "x", 2: "y", 3: "z"}))
    top = g.search(["x", "y", "z"], 5, 5)
    assert rows(top, "v1", "v2", "v3", "star", "center") == [(1, 2, 3, 10, 1)]
    q = g.query(["x", "y", "z"], 5)
    assert rows(star.with_weights(top, g.wide(q), 3), "weight", "max_pair") == [(20, 10)]
    assert g.search(["x", "y", "z"], 5, 5, strict=True).collect() == []


def test_several_keywords_in_two_nodes(spark):
    g = KeywordGraph(graphs.from_pairs(spark, [(1, 2, 1)], {1: "x y", 2: "x y"}))
    top = g.search(["x", "y"], 3, 10)
    assert rows(top, "rank", "v1", "v2") == [(1, 1, 1), (2, 2, 2), (3, 1, 2), (4, 2, 1)]
    assert rows(star.dedupe(top, 2), "rank") == [(1,), (2,), (3,)]
    assert measures.duplicates(top, 2).first()["n_repeats"] == 1


def test_one_node_holds_all(spark):
    g = KeywordGraph(graphs.from_pairs(spark, [(1, 2, 1)], {1: "x y z", 2: "w"}))
    top = g.search(["x", "y", "z"], 3, 5)
    assert rows(top, "v1", "v2", "v3", "star") == [(1, 1, 1, 0)]
    trees, nodes = g.trees(top, 3, 3)
    assert trees.collect() == [] and rows(nodes, "rank", "node_id", "role") == [(1, 1, "content")]


def test_directed_needs_both_ways(spark):
    edges = spark.createDataFrame([(1, 2, 1, "e"), (2, 1, 9, "e")], "src long, dst long, w long, etype string")
    ends = spark.createDataFrame([(1,), (2,)], "node_id long")
    assert rows(distance.directed_distances(edges, ends, 5).where("src <> dst"), "d") == []
    assert rows(distance.directed_distances(edges, ends, 9).where("src < dst"), "d") == [(9,)]


def test_ties_take_the_smallest_id(spark):
    g = KeywordGraph(graphs.from_pairs(spark, [(5, 9, 2), (5, 8, 2)], {5: "x", 9: "y", 8: "y"}))
    assert g.search(["x", "y"], 3, 1).first()["v2"] == 8


def test_unconnected(spark):
    g = KeywordGraph(graphs.from_pairs(spark, [(1, 2, 1), (3, 4, 1)], {1: "x", 2: "a", 3: "y", 4: "a"}))
    assert g.search(["x", "y"], 10**6, 5, "exact").collect() == []


def test_tree_and_community_of_common_neighbours(spark):
    """Two content nodes with one mediator near and three more common neighbours: 3 nodes against 2 + 4."""
    pairs = [(1, 10, 1), (2, 10, 1)] + [(n, m, 2) for m in (11, 12, 13) for n in (1, 2)]
    g = KeywordGraph(graphs.from_pairs(spark, pairs, {1: "x", 2: "y", 10: "m", 11: "m", 12: "m", 13: "m"}))
    top = g.search(["x", "y"], 2, 1)
    trees, nodes = g.trees(top, 2, 2)
    assert rows(trees, "src", "dst", "w") == [(1, 10, 1), (2, 10, 1)]
    assert rows(nodes, "node_id", "role") == [(1, "content"), (2, "content"), (10, "mediator")]
    q = g.query(["x", "y"], 2)
    cores = community.topk(q.content, g.reach(q), 2, 2, 1)
    assert rows(community.members(cores, g.reach(q), 2, 2), "node_id") == [(1,), (2,), (10,), (11,), (12,), (13,)]


def test_split_is_a_partition():
    from itertools import product

    sets = [[1, 2, 3], [4, 5, 6], [7, 8, 9], [10, 11, 12]]
    answer = (2, 4, 9, 11)
    parts = spaces.split(spaces.whole(4), answer)
    assert len(parts) == 4
    for combo in product(*sets):
        assert sum(p.holds(combo) for p in parts) == (combo != answer)
    again = spaces.split(parts[0], (1, 4, 7, 10))
    for combo in product(*sets):
        if parts[0].holds(combo):
            assert sum(p.holds(combo) for p in again) == (combo != (1, 4, 7, 10))
    assert 4 - 1 + len(again) == 7  # the queue after the second answer, which came from the first space


def test_precision_by_hand(spark):
    members = spark.createDataFrame([(1, 1), (1, 2), (1, 3), (2, 4)], "rank int, node_id long")
    said = spark.createDataFrame([("a", 1, 1.0), ("a", 2, 0.5), ("a", 3, 0.0), ("b", 1, 1.0), ("b", 2, 1.0), ("a", 4, 0.0)], "rater string, node_id long, score double")
    assert rows(measures.precision_nodes(members, said), "rank", "precision") == [(1, 0.75), (2, 0.375)]
    assert rows(measures.irrelevant_share(members, said), "rank", "irrelevant") == [(1, round(1 / 3, 6)), (2, 1.0)]


def test_paths_and_exact_trees(spark, tmp_path):
    g = KeywordGraph(graphs.from_pairs(spark, [(1, 2, 1), (2, 3, 1), (1, 3, 5), (3, 4, 1)], {n: "n" for n in (1, 2, 3, 4)}))
    dist = distance.bounded_index(g.edges, None, 10)
    path = distance.expand_paths(dist, spark.createDataFrame([(1, 4)], "src long, dst long"))
    assert rows(path, "a", "b", "w") == [(1, 2, 1), (2, 3, 1), (3, 4, 1)]
    assert present.steiner_exact([(1, 2, 1), (2, 3, 1), (1, 3, 5), (3, 4, 1)], [{1}, {4}]) == 3
    with pytest.raises(ValueError):
        g.store(str(tmp_path / "index"), 10).query(["n"], 11)


def test_incremental_edges(spark):
    from closeset.streaming.stream import insert_edges

    g = graphs.from_pairs(spark, [(1, 2, 4), (2, 3, 4)], {1: "a", 2: "a", 3: "a"})
    new = graphs.from_pairs(spark, [(1, 3, 1)], {1: "a"}).edges
    old = distance.bounded_index(g.edges, None, 10)
    whole = distance.bounded_index(g.edges.unionByName(new), None, 10)
    assert rows(insert_edges(old, g.edges, new, 10), "src", "dst", "d") == rows(whole, "src", "dst", "d")


def test_exact_topk_equals_ranked(triangle):
    q = triangle.query(["x", "y", "z"], 4)
    assert rows(exact.topk(q.content, q.pairs, 3, 2), "rank", "v1", "v2", "v3") == rows(exact.rank(exact.enumerate_sets(q.content, q.pairs, 3), 3, 2), "rank", "v1", "v2", "v3")
