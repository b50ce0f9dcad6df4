"""Presentation trees: how the nodes of an answer hang together in the graph."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.model import answer_columns
from closeset.operators.distance import bounded_index, expand_paths
from closeset.operators.exact import rank

TREE = "rank int, src long, dst long, w long"


def terminals(answers: DataFrame, l: int) -> DataFrame:  # noqa: E741
    return answers.select("rank", F.explode(F.array_distinct(F.array(*answer_columns(l)))).alias("node_id"))


def spanning_tree(edges: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """A minimum spanning forest of (w, a, b), a < b; ties by (w, a, b)."""
    parent: dict[int, int] = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for w, a, b in sorted(edges):
        x, y = find(a), find(b)
        if x != y:
            parent[x] = y
            out.append((w, a, b))
    return out


def prune(edges: list[tuple[int, int, int]], keep: set) -> list[tuple[int, int, int]]:
    """The tree without leaves that are not to be kept, again and again."""
    edges = list(edges)
    while True:
        degree: dict[int, int] = {}
        for _, a, b in edges:
            degree[a], degree[b] = degree.get(a, 0) + 1, degree.get(b, 0) + 1
        bare = {n for n, d in degree.items() if d == 1 and n not in keep}
        if not bare:
            return edges
        edges = [e for e in edges if e[1] not in bare and e[2] not in bare]


def tree(answers: DataFrame, edges: DataFrame, l: int, r: int) -> DataFrame:  # noqa: E741
    """rank, src, dst, w (src < dst): a tree through the nodes of each of few ranked answers.

    The spanning tree of the answer's distances up to r (an answer with a centre needs no longer ones), its edges
    written out as paths, a spanning tree of these, and its bare leaves taken off: at most twice the least tree.
    An answer of one node has no edges.
    """
    ends = terminals(answers, l)
    dist = bounded_index(edges, ends.select("node_id"), r)
    a, b = ends.select("rank", F.col("node_id").alias("src")), ends.select("rank", F.col("node_id").alias("dst"))
    closure = dist.where("src < dst").select("src", "dst", "d").join(a, "src").join(b, ["rank", "dst"]).select("rank", "src", "dst", "d")

    def span(pdf):
        found = spanning_tree(list(zip(pdf["d"], pdf["src"], pdf["dst"])))
        return pd.DataFrame([(pdf["rank"].iloc[0], a, b) for _, a, b in found], columns=["rank", "src", "dst"])

    used = closure.groupBy("rank").applyInPandas(span, "rank int, src long, dst long")
    paths = expand_paths(dist, used.select("src", "dst").distinct())
    full = used.join(paths, ["src", "dst"]).select("rank", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), "w", F.lit(False).alias("end"))
    full = full.distinct().unionByName(ends.select("rank", F.col("node_id").alias("src"), F.col("node_id").alias("dst"), F.lit(0).cast("long").alias("w"), F.lit(True).alias("end")))

    def finish(pdf):
        keep = set(pdf[pdf["end"]]["src"])
        rows = pdf[~pdf["end"]]
        found = prune(spanning_tree(list(zip(rows["w"], rows["src"], rows["dst"]))), keep)
        return pd.DataFrame([(pdf["rank"].iloc[0], a, b, w) for w, a, b in found], columns=["rank", "src", "dst", "w"])

    return full.groupBy("rank").applyInPandas(finish, TREE)


def tree_nodes(answers: DataFrame, trees: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """rank, node_id, role: 'content' for the answer's nodes, 'mediator' for others of its tree."""
    ends = terminals(answers, l).withColumn("role", F.lit("content"))
    inner = trees.select("rank", F.explode(F.array("src", "dst")).alias("node_id")).distinct().join(ends, ["rank", "node_id"], "left_anti").withColumn("role", F.lit("mediator"))
    return ends.unionByName(inner)


def tree_costs(answers: DataFrame, trees: DataFrame) -> DataFrame:
    return answers.select("rank").join(trees.groupBy("rank").agg(F.sum("w").alias("tree_cost")), "rank", "left").na.fill(0, ["tree_cost"])


def rank_by_tree(answers: DataFrame, trees: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """answers with tree_cost and tree_rank: the order in which a tree method would give them."""
    out = answers.join(tree_costs(answers, trees), "rank").withColumnRenamed("rank", "__rank")
    return rank(out, l, by="tree_cost").withColumnsRenamed({"rank": "tree_rank", "__rank": "rank"})


def direct_tree(edges: DataFrame, content: DataFrame, l: int, most_edges: int = 500_000) -> DataFrame:  # noqa: E741
    """tree_cost of the cheapest tree that holds a node of each of the l keywords of content(pos, node_id), from the graph
    itself: what tree methods search for. On the driver and exponential in l, so only for graphs of at most `most_edges`."""
    if edges.limit(most_edges + 1).count() > most_edges:
        raise ValueError(f"over {most_edges} edges: find star sets first and build their trees")
    pairs = [(r["src"], r["dst"], r["w"]) for r in edges.where("src < dst").select("src", "dst", "w").collect()]
    groups: list[set] = [set() for _ in range(l)]
    for r in content.collect():
        groups[r["pos"] - 1].add(r["node_id"])
    cost = steiner_exact(pairs, groups) if all(groups) else None
    return edges.sparkSession.createDataFrame([(cost,)] if cost is not None else [], "tree_cost long")


def steiner_exact(edges: list[tuple[int, int, int]], groups: list[set]) -> int | None:
    """The cost of the cheapest tree with a node of every group (dynamic programme over subsets; small graphs).

    With groups of one node each this is the least tree through given nodes; with keyword sets it is what a tree
    method searches for directly.
    """
    near: dict[int, list] = {}
    for a, b, w in edges:
        near.setdefault(a, []).append((b, w))
        near.setdefault(b, []).append((a, w))
    full = (1 << len(groups)) - 1
    best: list[dict[int, int]] = [{} for _ in range(full + 1)]  # by subset of the groups: node -> cost
    for n in {x for g in groups for x in g}:
        mask = sum(1 << i for i, g in enumerate(groups) if n in g)
        sub = mask
        while sub:
            best[sub][n] = 0
            sub = (sub - 1) & mask
    for mask in range(1, full + 1):
        here = best[mask]
        sub = (mask - 1) & mask
        while sub:
            other = best[mask ^ sub]
            for n, c in best[sub].items():
                if n in other and c + other[n] < here.get(n, 1 << 62):
                    here[n] = c + other[n]
            sub = (sub - 1) & mask
        queue = [(c, n) for n, c in here.items()]
        heapq.heapify(queue)
        done: dict[int, int] = {}
        while queue:
            c, n = heapq.heappop(queue)
            if n in done:
                continue
            done[n] = c
            for m, w in near.get(n, ()):
                if m not in done:
                    heapq.heappush(queue, (c + w, m))
        best[mask] = done
    return min(best[full].values(), default=None)
