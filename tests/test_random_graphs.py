"""Invariants on random graphs, against brute force in Python."""

import random
from itertools import product

import pytest

from closeset import graphs
from closeset.api import KeywordGraph
from closeset.operators import community, distance, exact, present, star

WORDS = ["x", "y", "z"]


def build(seed):
    rng = random.Random(seed)
    n = rng.randint(8, 14)
    pairs = [(a, b, rng.randint(1, 9)) for a in range(n) for b in range(a + 1, n) if rng.random() < 0.3]
    texts = {i: " ".join(w for w in WORDS if rng.random() < 0.35) or "none" for i in range(n)}
    return n, pairs, texts, rng.randint(5, 9)


def floyd(n, pairs):
    big = 10**9
    d = [[0 if i == j else big for j in range(n)] for i in range(n)]
    for a, b, w in pairs:
        d[a][b] = d[b][a] = min(d[a][b], w)
    for k, i, j in product(range(n), repeat=3):
        d[i][j] = min(d[i][j], d[i][k] + d[k][j])
    return d


def ordered_by_pair(sets, d, r, allow_center):
    """The answer-by-answer search in plain loops over whole products: every space keeps its own sets; the least pair
    weight of all spaces' best stars goes out, and its space is split at each position."""

    def best(space):
        found = []
        for u in allow_center(space):
            nearest = [min(((d[u][v], v) for v in s), default=(10**9, None)) for s in space]
            at = [i for i, s in enumerate(space) if u in s]
            for i in at or [None]:  # a content centre stands at one of its positions
                pick = [(0, u) if j == i else n for j, n in enumerate(nearest)]
                if all(c <= r for c, _ in pick):
                    found.append((sum(c for c, _ in pick), tuple(v for _, v in pick), u))
        return min(found, default=None)

    weight = lambda a: sum(d[x][y] for n, x in enumerate(a) for y in a[n + 1 :])
    waiting, out = [], []
    todo = [[list(s) for s in sets]]
    while todo or waiting:
        for space in todo:
            if hit := best(space):
                waiting.append((weight(hit[1]), hit[1], hit[0], space))
        if not waiting:
            break
        head = min(waiting, key=lambda x: x[:3])
        waiting.remove(head)
        out.append(head[:3])
        answer, space = head[1], head[3]
        todo = [[[answer[j]] for j in range(i)] + [[v for v in space[i] if v != answer[i]]] + space[i + 1 :] for i in range(len(space))]
    return out


@pytest.mark.parametrize("seed", range(10, 15))
def test_pair_order(spark, seed):
    """The exact sequence of the pair-ordered search, weights and star costs included, and where it is not monotone."""
    n, pairs, texts, r = build(seed)
    d = floyd(n, pairs)
    g = KeywordGraph(graphs.from_pairs(spark, pairs, texts))
    q = g.query(WORDS, r)
    sets = [[i for i in range(n) if w in texts[i].split()] for w in WORDS]
    want = ordered_by_pair(sets, d, r, lambda space: sorted({v for s in space for v in s}))
    work: dict = {}
    assert [(key, a, cost) for key, cost, a, _ in g.answers(q, None, "pair", work=work)] == want
    assert work["calls"] <= 1 + 3 * len(want) and work["queue"] <= 1 + 2 * len(want)
    if seed == 10:
        wide = star.WideWeights(g.wide(q))
        some = list(star.enumerate_loop(g.centres(q), 3, 5, "pair", wide, mode="batched", batch=2))
        assert [(key, a, cost) for key, cost, a, _ in some] == want[:5]


@pytest.mark.parametrize("seed", [10])
@pytest.mark.parametrize("mode", ["local", "batched"])
def test_pair_order_from_bounds(spark, seed, mode):
    """The same sequence where weights are asked for only as answers come to the head; a part of them, never asked for again."""
    n, pairs, texts, r = build(seed)
    g = KeywordGraph(graphs.from_pairs(spark, pairs, texts))
    q = g.query(WORDS, r)
    wide, asked = {(x["src"], x["dst"]): x["d"] for x in g.wide(q).collect()}, []

    def between(nodes, most):
        asked.append(nodes)
        return spark.createDataFrame([(a, b, d) for (a, b), d in wide.items() if a in nodes and b in nodes and d <= most], "src long, dst long, d long")

    want = list(g.answers(q, 12, "pair"))
    weights = star.BoundedWeights(q.pairs, between, r)
    assert list(star.enumerate_loop(g.centres(q), 3, 12, "pair", weights, mode)) == want != []
    once = len(asked)
    assert list(star.enumerate_loop(g.centres(q), 3, 12, "pair", weights)) == want and len(asked) == once


@pytest.mark.parametrize("seed", [1, 2])
def test_methods(spark, seed, tmp_path):
    n, pairs, texts, r = build(seed)
    d = floyd(n, pairs)
    g = KeywordGraph(graphs.from_pairs(spark, pairs, texts))
    q = g.query(WORDS, r)
    sets = [[i for i in range(n) if w in texts[i].split()] for w in WORDS]
    combos = list(product(*sets))
    v = lambda df, *more: sorted(tuple(x[c] for c in ("v1", "v2", "v3", *more)) for x in df.collect())
    weight = lambda c: d[c[0]][c[1]] + d[c[0]][c[2]] + d[c[1]][c[2]]
    near = lambda c, u: all(d[u][x] <= r for x in c)
    close = {c for c in combos if all(d[a][b] <= r for a in c for b in c)}
    stars = {c: min(sum(d[u][x] for x in c) for u in set(c) if near(c, u)) for c in combos if any(near(c, u) for u in c)}
    cores = {c: min(sum(d[u][x] for x in c) for u in range(n) if near(c, u)) for c in combos if any(near(c, u) for u in range(n))}

    half = {(x["src"], x["dst"]): x["d"] for x in distance.content_distances(g.edges, q.content, r).collect()}
    content = {i for s in sets for i in s}
    assert half == {(a, b): d[a][b] for a in content for b in content if d[a][b] <= r}
    assert v(exact.enumerate_sets(q.content, q.pairs, 3, order="size"), "weight") == sorted((*c, weight(c)) for c in close)
    reach = star.reach_content(q.content, q.pairs)
    assert v(star.all_setwise(reach, 3), "star") == sorted((*c, s) for c, s in stars.items())
    order = sorted((s, c) for c, s in stars.items())
    assert [(x["star"], (x["v1"], x["v2"], x["v3"])) for x in star.topk_setwise(reach, 3, 7).orderBy("rank").collect()] == order[:7]
    assert v(star.close_only(star.all_setwise(reach, 3), q.pairs, 3)) == sorted(close)
    assert close <= set(stars) <= set(cores)
    assert v(community.every(q.content, g.reach(q), 3, r), "cost") == sorted((*c, s) for c, s in cores.items())

    loop = list(star.enumerate_loop(reach, 3, None, "star"))
    assert [(k, a) for k, _, a, _ in loop] == order
    by_pair = list(g.answers(q, None, "pair"))
    assert {a for _, _, a, _ in by_pair} == set(stars) and len(by_pair) == len(stars)
    assert all(k == weight(a) for k, _, a, _ in by_pair)
    for _, _, a, _ in by_pair:
        assert max(d[x][y] for x in a for y in a) <= 2 * r
    if close and loop:
        assert 3 * weight(loop[0][2]) <= 4 * min(map(weight, close))
    batched = list(star.enumerate_loop(reach, 3, 4, "star", mode="batched", batch=3))
    assert [(k, a) for k, _, a, _ in batched] == order[:4]
    of_cores = sorted((s, c) for c, s in cores.items())
    assert [(k, a) for k, _, a, _ in g.answers(q, None, "star", every_node=True)] == of_cores
    assert v(community.every(q.content, g.reach(q), 3, r, stop_at=5), "cost") == sorted((*c, s) for s, c in of_cores[:5])
    ranked = community.rank_by_center(exact.enumerate_sets(q.content, q.pairs, 3), q.content, g.reach(q), 3, r)
    assert [(x["cost"], (x["v1"], x["v2"], x["v3"])) for x in ranked.orderBy("rank").collect()] == [(s, c) for s, c in of_cores if c in close]

    kept = g.store(str(tmp_path / "index"), 2 * r)  # the stored index answers every smaller radius alike
    p = kept.query(WORDS, r)
    assert {tuple(x) for x in p.pairs.select("i", "u", "j", "v", "d").collect()} == {tuple(x) for x in q.pairs.select("i", "u", "j", "v", "d").collect()}
    assert {tuple(x) for x in kept.reach(p).select("src", "dst", "d").collect()} == {tuple(x) for x in g.reach(q).select("src", "dst", "d").collect()}
    assert {tuple(x) for x in kept.wide(p).select("src", "dst", "d").collect()} == {tuple(x) for x in g.wide(q).select("src", "dst", "d").collect()}

    cheapest = min((present.steiner_exact(pairs, [{x} for x in c]) for c in combos if all(d[a][b] < 10**9 for a in c for b in c)), default=None)
    assert [x["tree_cost"] for x in g.direct_tree(WORDS).collect()] == ([cheapest] if cheapest is not None else [])
    top = star.topk_setwise(reach, 3, 4)
    trees, nodes = g.trees(top, 3, r)
    found = {x["rank"]: (x["v1"], x["v2"], x["v3"]) for x in top.collect()}
    edges = {}
    for t in trees.collect():
        edges.setdefault(t["rank"], []).append((t["src"], t["dst"], t["w"]))
    for rank, answer in found.items():
        tree = edges.get(rank, [])
        inside = {x for a, b, _ in tree for x in (a, b)} | set(answer)
        assert len(tree) == len(inside) - 1
        leaves = [x for x in inside if sum(x in (a, b) for a, b, _ in tree) == 1]
        assert set(leaves) <= set(answer)
        assert sum(w for *_, w in tree) <= 2 * present.steiner_exact(pairs, [{x} for x in answer])
    assert {(x["rank"], x["node_id"]) for x in nodes.collect()} >= {(k, x) for k, a in found.items() for x in a}
