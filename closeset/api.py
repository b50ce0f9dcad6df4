"""One object for searching a graph: index what a query needs, pick a way to run, and return ranked answers."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closeset import index
from closeset.index import SearchIndex
from closeset.model import Graph, answer_columns
from closeset.operators import community, distance, exact, keywords, present, star
from closeset.plans.stages import LOCAL_PAIRS, cut, passing, route
from closeset.relations import Relations

METHODS = ("exact", "exact_topk", "star_all", "star_topk", "star_loop", "community_topk", "community_all", "community_loop")


@dataclass
class Query:
    """A parsed query on one graph, with its node sets and the pairs within r."""

    terms: list[str]
    r: int
    content: DataFrame
    pairs: DataFrame

    @property
    def l(self) -> int:  # noqa: E743
        return len(self.terms)


class KeywordGraph:
    """search(terms, r, k, method) over a graph, or over a stored index, whose postings and distances all methods share.

    Without an index, a query reads the nodes' texts and grows half balls around its own nodes; edges are written once, or
    over relations made only where a search goes.
    """

    def __init__(self, graph: Graph | SearchIndex | Relations, directed: bool = False):
        self.index = graph if isinstance(graph, SearchIndex) else None
        self.relations = graph if isinstance(graph, Relations) else None
        if self.relations and directed:
            raise ValueError("relations have no direction")
        self.nodes, self.directed = graph.nodes, self.index.directed if self.index else directed
        self.edges = None if self.relations else graph.edges if self.index else cut(graph.edges, "edges")

    def halved(self, terms: list[str], r: int) -> tuple[Query, tuple[DataFrame, int]]:
        """query() and its near_reach(), over relations: the same half balls give both."""
        content = cut(keywords.search(self.nodes, terms), "content")
        near = self._halves(content, r)
        with passing(self.nodes.sparkSession) as stay:
            return Query(terms, r, content, stay(distance.content_pairs(content, self.relations.between(content, r, near[0]), r), "pairs")), near

    def query(self, terms: list[str], r: int) -> Query:
        content = cut(self.index.content(terms) if self.index else keywords.search(self.nodes, terms), "content")
        with passing(self.nodes.sparkSession) as stay:
            if self.directed:
                near = distance.both_directions(self._to_content(self._from(content, r), content), r)
            elif self.index:
                near = self._to_content(self._from(content, r), content)
            elif self.relations:
                near = self.relations.between(content, r)
            else:
                near = distance.content_distances(self.edges, content, r)
            return Query(terms, r, content, stay(distance.content_pairs(content, near, r), "pairs"))

    def reached(self, terms: list[str], r: int) -> tuple[Query, DataFrame]:
        """query() and its reach(); without an index, the same balls give both."""
        if self.index or self.relations or self.directed:
            q = self.query(terms, r)
            return q, cut(self.reach(q).select("src", "dst", "d"), "reach")
        content = cut(keywords.search(self.nodes, terms), "content")
        with passing(self.nodes.sparkSession) as stay:
            dist = stay(distance.bounded_index(self.edges, content, r).select("src", "dst", "d"), "reach")
        return Query(terms, r, content, cut(distance.content_pairs(content, self._to_content(dist, content), r), "pairs")), dist

    def _from(self, content: DataFrame, r: int) -> DataFrame:
        """Distances up to r from content nodes to any node."""
        if self.relations:
            return self.relations.index(content, r)[0]
        if not self.index:
            return distance.bounded_index(self.edges, content, r)
        ends = content.select(F.col("node_id").alias("src")).distinct()
        return self.index.within(r).join(ends, "src", "left_semi")

    def _to_content(self, dist: DataFrame, content: DataFrame) -> DataFrame:
        return dist.join(content.select(F.col("node_id").alias("dst")).distinct(), "dst", "left_semi")

    def store(self, path: str, r_max: int, sources: DataFrame | None = None) -> "KeywordGraph":
        """Write an index of this graph; searches of the graph that is returned use it."""
        if self.relations:
            raise ValueError("a stored index needs all edges: build it from a graph")
        return KeywordGraph(index.build(Graph(self.nodes, self.edges), path, r_max, sources, self.directed))

    def wide(self, q: Query) -> DataFrame:
        """Distances between the query's nodes up to 2r."""
        if self.index:
            return distance.from_half_balls(self._from(q.content, q.r), self.edges, 2 * q.r)
        if self.relations:
            return self.relations.between(q.content, 2 * q.r)
        return distance.content_distances(self.edges, q.content, 2 * q.r)

    def among(self, nodes: list[int], r: int) -> DataFrame:
        """Distances up to r between a few nodes, over relations."""
        spark = self.nodes.sparkSession
        with passing(spark) as stay:
            return stay(self.relations.between(spark.createDataFrame([(n,) for n in nodes], "node_id long"), r), "among")

    def top_communities(self, q: Query, k: int) -> tuple[DataFrame, DataFrame]:
        """The k best communities of a query, and the distances that they are found in."""
        dist = self.reach(q)
        reach = star.first_centres(star.reach_all(q.content, dist, q.r), q.l, k)
        return community.named(star.topk_setwise(reach, q.l, k)), dist

    def _halves(self, content: DataFrame, r: int) -> tuple[DataFrame, int]:
        half = (r + 1) // 2
        return self.relations.index(content, half)[0].select("src", "dst", "d"), half

    def near_reach(self, q: Query) -> tuple[DataFrame, int]:
        """Distances from the query's nodes to any node, and how far they go: half the radius, for first_reach()."""
        return self._halves(q.content, q.r)

    def first_reach(self, q: Query, k: int, near: tuple[DataFrame, int]) -> tuple[DataFrame, DataFrame, tuple[DataFrame, int]]:
        """star.first_centres() of centres(q, every_node=True) without balls of the whole radius, its k cheapest cores, and the
        near_reach() that it came to need.

        A centre that is a node of its own answer is found from pairs. Any other is no nearer to any node of its answer than
        the least edge of a content node, so in an answer of cost c it is at most c less l - 1 such edges from each. The
        k-th cost of what `near` and the pairs give bounds c; only if the balls of `near` end before that are larger ones made.
        """
        dist, far = near
        own = star.reach_content(q.content, q.pairs).withColumn("ci", F.lit(0)).select("ci", "c", "pos", "v", "d")
        reach = lambda dist: star.first_centres(star.reach_all(q.content, dist, q.r).unionByName(own).distinct(), q.l, k)
        some = cut(reach(dist), "reach")
        found = cut(star.cheapest(some, q.l, k), "cores")
        costs = [x["star"] for x in found.select("star").orderBy("star").collect()]
        least = dist.where("d > 0").agg(F.min("d")).first()[0]
        need = q.r if len(costs) < k else min(q.r, costs[-1] - (q.l - 1) * (far if least is None else least))
        if need > far:
            dist, far = near = self.relations.index(q.content, need)[0].select("src", "dst", "d"), need
            some = cut(reach(dist), "reach")
            found = star.cheapest(some, q.l, k)
        return some, found, near

    def first_communities(self, q: Query, k: int, near: tuple[DataFrame, int]) -> tuple[DataFrame, tuple[DataFrame, int]]:
        """top_communities() from first_reach(), and the near_reach() that it came to need."""
        _, found, near = self.first_reach(q, k, near)
        v = answer_columns(q.l)
        return community.named(found.withColumn("rank", F.row_number().over(Window.orderBy("star", *v)).cast("int")).select("rank", *v, "star", "center")), near

    def around(self, nodes: DataFrame, r: int) -> DataFrame:
        """Edges that paths of at most r from few nodes(node_id) can use; all that are stored, where they are."""
        return self.relations.edges(nodes, r) if self.relations else self.edges

    def reach(self, q: Query) -> DataFrame:
        """Distances up to r from the query's nodes to any node of the graph."""
        return self._from(q.content, q.r)

    def centres(self, q: Query, every_node: bool = False) -> DataFrame:
        """What centres reach: the query's own nodes, or every node of the graph."""
        return star.reach_all(q.content, self.reach(q), q.r) if every_node else star.reach_content(q.content, q.pairs)

    def search(self, terms: list[str], r: int, k: int | None = 10, method: str = "star_topk", rank_by: str = "star", strict: bool = False, dedupe: bool = False, min_cover: int | None = None) -> DataFrame:
        """Ranked answers. min_cover asks for answers to every choice of so many of the terms (column cover tells which)."""
        if method not in METHODS:
            raise ValueError(f"method is one of {METHODS}")
        if min_cover is not None and min_cover < len(terms):
            return self._partial(terms, r, k, method, min_cover)
        q = self.query(terms, r)
        if method == "exact":
            return exact.rank(exact.enumerate_sets(q.content, q.pairs, q.l, order="size"), q.l, k)
        if method == "exact_topk":
            return exact.topk(q.content, q.pairs, q.l, k)
        if method == "community_topk":
            return community.topk(q.content, self.reach(q), q.l, r, k)
        if method == "community_all":
            return community.every(q.content, self.reach(q), q.l, r, k)
        if method == "star_all":
            out = star.all_setwise(star.reach_content(q.content, q.pairs), q.l)
            return star.close_only(out, q.pairs, q.l) if strict else out
        if method == "star_topk" and rank_by == "star":
            out = star.topk_setwise(star.reach_content(q.content, q.pairs), q.l, k)
        else:
            out = self.loop(q, k, rank_by, every_node=method == "community_loop")
        out = star.close_only(out, q.pairs, q.l) if strict else out
        return star.dedupe(out, q.l) if dedupe else out

    def answers(self, q: Query, k: int | None, rank_by: str = "pair", mode: str | None = None, batch: int = 4, every_node: bool = False, work: dict | None = None, near: tuple[DataFrame, int] | None = None) -> Iterator[tuple]:
        """(queue key, star, answer, center), one by one; every_node gives communities in place of star sets, over relations from
        near_reach() where that is given.

        On the driver if what centres reach is small, else by batched jobs; likewise the distances behind pair weights.
        """
        weights, first = None, self.relations and rank_by == "star" and k is not None
        if first and every_node:
            reach = self.first_reach(q, k, near or self.near_reach(q))[0]
        else:
            reach = self.centres(q, every_node)
            reach = star.first_centres(reach, q.l, k) if first else reach
        if mode is None:
            reach = cut(reach, "reach")
            mode = route(rank_by, reach.count(), star.LocalReach.ROWS, ordered=True).mode
        if rank_by == "pair" and self.relations:
            weights = star.BoundedWeights(q.pairs, self.among, q.r)
            reach = star.LocalReach(reach) if mode == "local" else reach
            if k is not None and mode == "local":  # what the search would give if all weights were as small as they can be
                weights.settle([[x[2] for x in star.enumerate_loop(reach, q.l, 2 * k, "pair", weights.least)]], k)
            elif k is not None:
                likely = star.topk_setwise(star.first_centres(reach, q.l, 4 * k), q.l, 4 * k).select(*answer_columns(q.l)).collect()
                weights.settle([[tuple(x) for x in likely]], k)
        elif rank_by == "pair":
            wide = cut(self.wide(q), "wide")
            weights = (star.LocalWeights if wide.count() <= LOCAL_PAIRS else star.WideWeights)(wide)
        return star.enumerate_loop(reach, q.l, k, rank_by, weights, mode, batch if mode == "batched" else 1, work)

    def by_radius(self, whole: Query, radii, k: int) -> Iterator[tuple]:
        """(r, the first k answers of answers() in pair order), for radii up to the query's own: what centres reach and the
        distances that were asked for serve all of them."""
        reach, l = self.centres(whole), whole.l  # noqa: E741
        local = star.LocalReach(reach) if reach.count() <= star.LocalReach.ROWS else None
        if self.relations:
            weights = star.BoundedWeights(whole.pairs, self.among, whole.r)
            if local is None:
                likely = [[tuple(x) for x in star.topk_setwise(star.first_centres(reach, l, 4 * k), l, 4 * k).select(*answer_columns(l)).collect()]]
            else:  # what the search would give if all weights were as small as they can be
                likely = [[x[2] for x in star.enumerate_loop(local.within(r), l, 2 * k, "pair", weights.least)] for r in radii]
            weights.settle(likely, k)
        else:
            wide = cut(self.wide(whole), "wide")
            weights = (star.LocalWeights if wide.count() <= LOCAL_PAIRS else star.WideWeights)(wide)
        for r in radii:
            some = local.within(r) if local else cut(reach.where(F.col("d") <= r), "reach")
            yield r, list(star.enumerate_loop(some, l, k, "pair", weights, "local" if local else "batched", 1 if local else 4))

    def loop(self, q: Query, k: int | None, rank_by: str = "pair", mode: str | None = None, batch: int = 4, every_node: bool = False) -> DataFrame:
        """rank, v1..vl, star, center, key as the answer-by-answer search gives them."""
        found = self.answers(q, k, rank_by, mode, batch, every_node)
        rows = [(n, *answer, cost, center, key) for n, (key, cost, answer, center) in enumerate(found, 1)]
        schema = "rank int, " + ", ".join(f"{c} long" for c in answer_columns(q.l)) + ", star long, center long, key long"
        return self.nodes.sparkSession.createDataFrame(rows, schema)

    def _partial(self, terms, r, k, method, m) -> DataFrame:
        from itertools import combinations

        out = None
        for some in combinations(range(len(terms)), m):
            a = self.search([terms[i] for i in some], r, k, method)
            cols = {f"v{i + 1}": F.col(f"v{some.index(i) + 1}") if i in some else F.lit(None).cast("long") for i in range(len(terms))}
            a = a.select(F.lit("+".join(terms[i] for i in some)).alias("cover"), *[c.alias(n) for n, c in cols.items()], *[c for c in a.columns if not c.startswith("v")])
            out = a if out is None else out.unionByName(a)
        return out

    def trees(self, answers: DataFrame, l: int, r: int) -> tuple[DataFrame, DataFrame]:  # noqa: E741
        """(tree edges, tree nodes with roles) of ranked answers."""
        found = cut(present.tree(answers, self.around(present.terminals(answers, l), r), l, r), "trees")
        return found, present.tree_nodes(answers, found, l)

    def direct_tree(self, terms: list[str]) -> DataFrame:
        """tree_cost of the cheapest tree of the graph with a node of every keyword, searched for directly: no row if there is none."""
        if self.relations:
            raise ValueError("edges are made around answers only: find star sets first and build their trees")
        q = keywords.search(self.nodes, terms) if not self.index else self.index.content(terms)
        return present.direct_tree(self.edges, q, len(terms))

    def render(self, answers: DataFrame, l: int, r: int) -> DataFrame:  # noqa: E741
        """rank, node_id, role, kind, text of each answer's tree, for reading."""
        _, nodes = self.trees(answers, l, r)
        return nodes.join(self.nodes, "node_id").select("rank", "node_id", "role", "kind", "text")
