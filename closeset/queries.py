"""Registered queries of the engine: one per method, variant, baseline, measure and operator, with SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closeset import graphs, index, oracles
from closeset.api import KeywordGraph, Query
from closeset.model import SPAN, node_id
from closeset.operators import community, distance, exact, keywords, measures, present, spaces, star
from closeset.plans.stages import cut
from closeset.sources.tables import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
BRANDS = ["Brand#1", "Brand#2", "Brand#3", "Brand#4"]
TURN_TERMS = ["user", "assistant", "ther"]
R = 11_000
#: A part reaches another through an order: log2(1 + lines of the part) there and 1000 back, the larger of both ways.
DIRECTED_R = 6_000
#: Documents that share a line of at most 32 documents are this near.
DOC_R = 5_000


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def trade_index(spark: SparkSession, sf_dir: str) -> KeywordGraph:
    """The relational graph with its stored index: distances from parts, up to the largest radius of the sweeps."""
    return KeywordGraph(index.stored(spark, "trade", sf_dir, 12_000, graphs.trade, ("part",)))


def turn_index(spark: SparkSession, sf_dir: str) -> KeywordGraph:
    return KeywordGraph(index.stored(spark, "turn", sf_dir, 4000, graphs.turn))


def brands(spark: SparkSession, sf_dir: str, l: int = 4, r: int = R) -> tuple[KeywordGraph, Query]:  # noqa: E741
    g = trade_index(spark, sf_dir)
    return g, g.query(BRANDS[:l], r)


def near_brands(spark: SparkSession, sf_dir: str, l: int = 4, r: int = R) -> tuple[KeywordGraph, Query]:  # noqa: E741
    """brands() without the stored index of all parts, whose balls outgrow the tables: edges are made where the search goes."""
    g = KeywordGraph(graphs.trade_relations(spark, sf_dir))
    return g, g.query(BRANDS[:l], r)


def turns(spark: SparkSession, sf_dir: str, terms=TURN_TERMS, r: int = 2000) -> tuple[KeywordGraph, Query]:
    g = turn_index(spark, sf_dir)
    return g, g.query(list(terms), r)


def star_topk(spark: SparkSession, sf_dir: str, k: int = 10, r: int = R) -> DataFrame:
    """The k best star sets for four brands, in one set-wise job."""
    _, q = brands(spark, sf_dir, 4, r)
    return star.topk_setwise(star.reach_content(q.content, q.pairs), 4, k)


# Graphs


@query(f"SELECT kind, count(*) AS n, min(node_id) AS lo, max(node_id) AS hi FROM ({oracles.TRADE_NODES}) GROUP BY kind")
def trade_nodes(spark, sf_dir):
    return graphs.trade(spark, sf_dir).nodes.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.min("node_id").alias("lo"), F.max("node_id").alias("hi"))


@query(f"WITH {oracles.TRADE} SELECT src, dst, w, etype FROM ways")
def trade_edges(spark, sf_dir):
    return graphs.trade(spark, sf_dir).edges


@query(f"WITH {oracles.TRADE} SELECT etype, count(*) AS n, sum(w)::BIGINT AS total, min(w) AS lo, max(w) AS hi FROM ways GROUP BY etype")
def trade_weights(spark, sf_dir):
    return graphs.trade(spark, sf_dir).edges.groupBy("etype").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("total"), F.min("w").alias("lo"), F.max("w").alias("hi"))


@query(oracles.LINE_GRAPH)
def trade_line_nodes(spark, sf_dir):
    g = graphs.trade(spark, sf_dir, weight="unit", lineitems=True)
    return g.edges.groupBy("etype").agg(F.count(F.lit(1)).alias("n")).join(g.nodes.agg(F.count(F.lit(1)).alias("n_nodes")))


@query(oracles.WEB_EDGES)
def web_edges(spark, sf_dir):
    return graphs.web(spark, sf_dir).edges


@query(f"WITH {oracles.DOC} SELECT src, dst, w FROM ways")
def doc_edges(spark, sf_dir):
    return graphs.doc(spark, sf_dir).edges.select("src", "dst", "w")


@query(f"WITH {oracles.TURN} SELECT src, dst, w FROM tways")
def turn_edges(spark, sf_dir):
    return graphs.turn(spark, sf_dir).edges.select("src", "dst", "w")


@query(f"SELECT 14*{SPAN}+event_id AS src, 13*{SPAN}+user_id AS dst, 1000::BIGINT AS w FROM events UNION ALL SELECT 13*{SPAN}+user_id, 14*{SPAN}+event_id, 1000 FROM events")
def event_edges(spark, sf_dir):
    return graphs.event(spark, sf_dir).edges.select("src", "dst", "w")


@query(f"WITH {oracles.DIRECTED} SELECT src, dst, w FROM dways")
def dir_edges(spark, sf_dir):
    return graphs.directed(spark, sf_dir).edges.select("src", "dst", "w")


@query(f"WITH x AS (SELECT a.vec_id AS a, b.vec_id AS b, round(1000*list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]))::BIGINT AS w FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) SELECT 15*{SPAN}+a AS src, 15*{SPAN}+b AS dst, w, 'near' AS etype FROM x WHERE w <= 1150")
def vec_edges(spark, sf_dir):
    return graphs.vec(spark, sf_dir).edges


# Keywords


@query(oracles.POSTINGS)
def postings(spark, sf_dir):
    return keywords.build_postings(graphs.trade(spark, sf_dir).nodes.where("kind = 'part'"))


@query(f"SELECT keyword, count(*) AS df FROM ({oracles.POSTINGS}) GROUP BY keyword")
def keyword_df(spark, sf_dir):
    return keywords.frequencies(keywords.build_postings(graphs.trade(spark, sf_dir).nodes.where("kind = 'part'")))


@query(f"WITH {oracles.content()} SELECT pos, n AS node_id FROM content")
def content_nodes(spark, sf_dir):
    return keywords.content_nodes(keywords.build_postings(graphs.trade(spark, sf_dir).nodes), BRANDS)


@query(f"SELECT i AS pos, 5*{SPAN}+p_partkey AS node_id FROM part, range(1, 5) t(i) WHERE p_brand = 'Brand#' || i AND list_contains(string_split(lower(p_name || ' ' || p_type), ' '), 'economy')")
def content_conjunction(spark, sf_dir):
    return keywords.search(graphs.trade(spark, sf_dir).nodes, [f"{b}+economy" for b in BRANDS])


@query("SELECT NULL::BIGINT AS v1, NULL::BIGINT AS v2, NULL::BIGINT AS weight, NULL::BIGINT AS max_pair WHERE false")
def no_content_query(spark, sf_dir):
    q = trade_index(spark, sf_dir).query(["Brand#1", "nosuchword"], R)
    return exact.enumerate_sets(q.content, q.pairs, 2)


# Distances


@query(f"WITH {oracles.TRADE}, {oracles.content()}, {oracles.pairs(R)} SELECT DISTINCT u AS src, v AS dst, d FROM dist2")
def dist_two_hop(spark, sf_dir):
    g, q = brands(spark, sf_dir)
    ends = q.content.select(F.col("node_id").alias("dst")).distinct()
    return distance.bounded_index(g.edges, q.content, R).join(ends, "dst", "left_semi").select("src", "dst", "d")


@query(f"WITH {oracles.TRADE}, {oracles.content()}, {oracles.pairs(R)} SELECT DISTINCT u AS src, v AS dst, d FROM dist2")
def dist_half_ball(spark, sf_dir):
    """Without the stored index: half balls around the query's nodes alone."""
    g, q = brands(spark, sf_dir)
    return distance.content_distances(g.edges, q.content, R)


@query(f"WITH {oracles.TRADE}, {oracles.content()}, {oracles.pairs(R)} SELECT DISTINCT u AS src, v AS dst, d FROM dist2")
def dist_stored(spark, sf_dir):
    """From the stored index: bands up to the radius, both ends among the query's nodes."""
    g, q = brands(spark, sf_dir)
    return g._to_content(g._from(q.content, R), q.content).select("src", "dst", "d")


@query(f"WITH {oracles.TURN} SELECT a.id AS src, b.id AS dst, 1000*abs(a.turn-b.turn) AS d, abs(a.turn-b.turn)::INTEGER AS hops FROM tn a JOIN tn b ON a.conv_id=b.conv_id WHERE abs(a.turn-b.turn) <= 3")
def dist_turn(spark, sf_dir):
    return distance.bounded_index(cut(graphs.turn(spark, sf_dir).edges, "edges"), None, 3000).select("src", "dst", "d", "hops")


@query(f"WITH {oracles.TURN} SELECT a.id AS src, count(*) AS n, max(1000*abs(a.turn-b.turn)) AS far FROM tn a JOIN tn b ON a.conv_id=b.conv_id GROUP BY a.id")
def dist_all_pairs(spark, sf_dir):
    return distance.bounded_index(cut(graphs.turn(spark, sf_dir).edges, "edges")).groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.max("d").alias("far"))


@query(oracles.RECURSIVE)
def dist_unit_recursive(spark, sf_dir):
    return distance.bounded_index(cut(graphs.doc(spark, sf_dir).edges, "edges"), None, 2000).groupBy("d").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {oracles.DIRECTED}, {oracles.content(2)}, {oracles.directed_balls(DIRECTED_R)} SELECT x.s AS src, x.t AS dst, greatest(x.d, y.d) AS d FROM dball x JOIN dball y ON x.s=y.t AND x.t=y.s")
def dist_directed(spark, sf_dir):
    g = graphs.directed(spark, sf_dir)
    content = cut(keywords.search(g.nodes, BRANDS[:2]), "content")
    return distance.directed_distances(cut(g.edges, "edges"), content, DIRECTED_R)


@query(f"WITH {oracles.TURN} SELECT a.id AS src, b.id AS dst, count(*) AS n_edges, 1000*count(*) AS total FROM tn a JOIN tn b ON a.conv_id=b.conv_id AND b.turn > a.turn AND b.turn-a.turn <= 3 JOIN tn m ON m.conv_id=a.conv_id AND m.turn > a.turn AND m.turn <= b.turn GROUP BY a.id, b.id")
def paths_turn(spark, sf_dir):
    dist = distance.bounded_index(cut(graphs.turn(spark, sf_dir).edges, "edges"), None, 3000)
    path = distance.expand_paths(dist, dist.where("src < dst").select("src", "dst"))
    return path.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_edges"), F.sum("w").alias("total"))


@query(f"WITH {oracles.TRADE}, {oracles.content()}, {oracles.pairs(R)} SELECT i, u, j, v, d FROM pr")
def content_pairs(spark, sf_dir):
    return brands(spark, sf_dir)[1].pairs


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)} SELECT c.pos, t.id AS node_id, 1000*min(abs(t.turn-x.turn)) AS d FROM content c JOIN tn x ON x.id=c.n JOIN tn t ON t.conv_id=x.conv_id WHERE abs(t.turn-x.turn) <= 2 GROUP BY c.pos, t.id")
def whole_graph_search(spark, sf_dir):
    g, q = turns(spark, sf_dir)
    return distance.on_the_fly(g.edges, q.content, 2000)


# Exact enumeration


def _exact(l: int, r: int):  # noqa: E741
    def run(spark, sf_dir):
        _, q = brands(spark, sf_dir, l, r)
        return exact.enumerate_sets(q.content, q.pairs, l)

    run.__name__ = f"exact_l{l}"
    return query(f"WITH {oracles.TRADE}, {oracles.content(l)}, {oracles.pairs(r)} {oracles.exact(l)}")(run)


for _l, _r in ((2, 10_000), (3, 10_500), (4, R)):
    _exact(_l, _r)


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)} {oracles.exact(3)}")
def exact_turns(spark, sf_dir):
    _, q = turns(spark, sf_dir)
    return exact.enumerate_sets(q.content, q.pairs, 3, order="size")


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(R)}, x AS ({oracles.exact(3)}) SELECT row_number() OVER (ORDER BY weight, v1, v2, v3)::INTEGER AS rank, * FROM x")
def exact_ranked(spark, sf_dir):
    _, q = brands(spark, sf_dir, 3)
    return exact.rank(exact.enumerate_sets(q.content, q.pairs, 3, order="size"), 3)


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(R)}, x AS ({oracles.exact(4)}) SELECT * FROM x ORDER BY weight, v1, v2, v3, v4 LIMIT 1")
def exact_best(spark, sf_dir):
    _, q = brands(spark, sf_dir)
    return exact.best(q.content, q.pairs, 4)


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(R)}, x AS ({oracles.exact(3)}) SELECT row_number() OVER (ORDER BY weight, v1, v2, v3)::INTEGER AS rank, * FROM x ORDER BY weight, v1, v2, v3 LIMIT 20")
def exact_topk_bounded(spark, sf_dir):
    _, q = brands(spark, sf_dir, 3)
    return exact.topk(q.content, q.pairs, 3, 20)


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(8000)} {oracles.exact(4)}")
def exact_no_answer(spark, sf_dir):
    _, q = brands(spark, sf_dir, 4, 8000)
    return exact.enumerate_sets(q.content, q.pairs, 4)


# Star sets


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(R)}, {oracles.stars(4)} SELECT star, v1, v2, v3, v4, center FROM st ORDER BY star, v1, v2, v3, v4 LIMIT 1")
def best_star(spark, sf_dir):
    _, q = brands(spark, sf_dir)
    return star.best_batch(star.reach_content(q.content, q.pairs), [spaces.whole(4)], 4).drop("space_id")


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(10_500)}, {oracles.stars(4)} SELECT v1, v2, v3, v4, star, center FROM st")
def star_all(spark, sf_dir):
    _, q = brands(spark, sf_dir, 4, 10_500)
    return star.all_setwise(star.reach_content(q.content, q.pairs), 4)


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(R)}, {oracles.stars(4)} SELECT row_number() OVER (ORDER BY star, v1, v2, v3, v4)::INTEGER AS rank, v1, v2, v3, v4, star, center FROM st ORDER BY star, v1, v2, v3, v4 LIMIT 50")
def star_topk_50(spark, sf_dir):
    return star_topk(spark, sf_dir, 50)


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(R)}, x AS ({oracles.exact(3)}) SELECT v1, v2, v3, weight, max_pair FROM x")
def star_all_strict(spark, sf_dir):
    _, q = brands(spark, sf_dir, 3)
    return star.close_only(star.all_setwise(star.reach_content(q.content, q.pairs), 3), q.pairs, 3).select("v1", "v2", "v3", "weight", "max_pair")


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(R)}, {oracles.stars(4)} SELECT row_number() OVER (ORDER BY star, v1, v2, v3, v4)::INTEGER AS rank, v1, v2, v3, v4, star, center FROM st ORDER BY star, v1, v2, v3, v4 LIMIT 25")
def star_loop_star(spark, sf_dir):
    g, q = brands(spark, sf_dir)
    return g.loop(q, 25, "star").drop("key")


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(10_000)}, {oracles.stars(3)} SELECT row_number() OVER (ORDER BY star, v1, v2, v3)::INTEGER AS rank, v1, v2, v3, star, center FROM st ORDER BY star, v1, v2, v3 LIMIT 6")
def star_loop_batched(spark, sf_dir):
    g, q = brands(spark, sf_dir, 3, 10_000)
    return g.loop(q, 6, "star", "batched", batch=4).drop("key")


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(10_500)}, {oracles.stars(3)}, {oracles.wide(10_500)}, {oracles.pair_order(3, 20)} SELECT * FROM popped")
def star_loop_pair(spark, sf_dir):
    """The answer-by-answer search whose queue is ordered by pair weight."""
    g, q = near_brands(spark, sf_dir, 3, 10_500)
    return g.loop(q, 20, "pair").drop("center")


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, wd AS (SELECT a.id AS u, b.id AS v, 1000*abs(a.turn-b.turn) AS d FROM tn a JOIN tn b ON a.conv_id=b.conv_id), {oracles.pair_order(3, 20)} SELECT * FROM popped")
def star_loop_pair_turns(spark, sf_dir):
    """The same over overlapping node sets."""
    g, q = turns(spark, sf_dir)
    return g.loop(q, 20, "pair").drop("center")


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(10_000)}, {oracles.communities(3)} SELECT row_number() OVER (ORDER BY cost, v1, v2, v3)::INTEGER AS rank, v1, v2, v3, cost AS star FROM com ORDER BY cost, v1, v2, v3 LIMIT 20")
def community_loop(spark, sf_dir):
    """Communities one by one: the same loop over centres that are any node."""
    g, q = near_brands(spark, sf_dir, 3, 10_000)
    return g.loop(q, 20, "star", every_node=True).drop("center", "key")


@query(f"WITH {oracles.TRADE}, {oracles.content(4)}, {oracles.pairs(R)}, {oracles.stars(4)}, a AS (SELECT * FROM st ORDER BY star, v1, v2, v3, v4 LIMIT 1) {oracles.SPLIT}")
def split_subspaces(spark, sf_dir):
    """Nodes of each position in each space that is left after the best star."""
    _, q = near_brands(spark, sf_dir)
    best = star.best_batch(star.reach_content(q.content, q.pairs), [spaces.whole(4)], 4).first()
    parts = spaces.split(spaces.whole(4), tuple(best[f"v{p}"] for p in range(1, 5))) if best else []
    rules = spark.createDataFrame([r for n, s in enumerate(parts, 1) for r in s.rows(n)], "space_id int, pos int, fixed long, banned array<long>")
    ok = F.when(F.col("fixed").isNotNull(), F.col("fixed") == F.col("node_id")).otherwise(~F.array_contains("banned", F.col("node_id")))
    return q.content.join(F.broadcast(rules), "pos").where(ok).groupBy("space_id", "pos").agg(F.count(F.lit(1)).alias("n"), F.min("node_id").alias("lo"))


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)} {oracles.DEDUPE}")
def dedupe_node_sets(spark, sf_dir):
    _, q = turns(spark, sf_dir)
    return star.dedupe(star.topk_setwise(star.reach_content(q.content, q.pairs), 3, 40), 3).select("rank", "v1", "v2", "v3", "star")


@query(oracles.partial_cover(R))
def partial_cover(spark, sf_dir):
    return trade_index(spark, sf_dir).search(BRANDS[:3], R, 5, "exact", min_cover=2).select("cover", "v1", "v2", "v3", "rank", "weight")


@query(f"WITH {oracles.DIRECTED}, {oracles.content(2)}, {oracles.directed_balls(DIRECTED_R)}, dd AS (SELECT x.s AS u, x.t AS v, greatest(x.d, y.d) AS d FROM dball x JOIN dball y ON x.s=y.t AND x.t=y.s), {oracles.pairs_from('dd')} {oracles.exact(2)}")
def directed_close_sets(spark, sf_dir):
    g = KeywordGraph(graphs.directed(spark, sf_dir), directed=True)
    q = g.query(BRANDS[:2], DIRECTED_R)
    return exact.enumerate_sets(q.content, q.pairs, 2)


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()}, opt AS (SELECT min(weight) AS w FROM ({oracles.exact(3)})) SELECT rank, max_pair <= 4000 AS pair_bound, CASE WHEN rank=1 THEN 3*weight <= 4*w END AS weight_bound FROM tw, opt")
def bounds_report(spark, sf_dir):
    g, q = turns(spark, sf_dir)
    top = star.with_weights(star.topk_setwise(star.reach_content(q.content, q.pairs), 3, 20), cut(g.wide(q), "wide"), 3)
    best = exact.best(q.content, q.pairs, 3).first()
    return measures.bounds(top, best["weight"] if best else None, 3, 2000)


# Communities


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(10_000)}, {oracles.communities(3)} SELECT row_number() OVER (ORDER BY cost, v1, v2, v3)::INTEGER AS rank, v1, v2, v3, cost, best_center FROM com ORDER BY cost, v1, v2, v3 LIMIT 50")
def community_topk(spark, sf_dir):
    g, q = near_brands(spark, sf_dir, 3, 10_000)
    return g.top_communities(q, 50)[0]


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(9000)}, {oracles.communities(3)} SELECT v1, v2, v3, cost, best_center FROM com")
def community_all(spark, sf_dir):
    g, q = brands(spark, sf_dir, 3, 9000)
    return community.every(q.content, g.reach(q), 3, 9000)


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(10_000)}, {oracles.communities(3)}, {oracles.pairs(10_000)}, {oracles.stars(3)} SELECT v1, v2, v3, cost, best_center FROM com ORDER BY cost, v1, v2, v3 LIMIT (SELECT count(*) FROM st)")
def community_all_stopped(spark, sf_dir):
    """As many communities as there are star sets."""
    g, q = brands(spark, sf_dir, 3, 10_000)
    n = star.all_setwise(star.reach_content(q.content, q.pairs), 3).count()
    return community.every(q.content, g.reach(q), 3, 10_000, stop_at=n)


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(10_000)}, {oracles.communities(3)}, {oracles.core_members(10)} SELECT rank, node_id, is_core FROM mem")
def community_members(spark, sf_dir):
    g, q = brands(spark, sf_dir, 3, 10_000)
    dist = g.reach(q)
    return community.members(community.topk(q.content, dist, 3, 10_000, 10), dist, 3, 10_000)


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.balls(10_500)}, {oracles.communities(3)}, {oracles.pairs(10_500)}, x AS ({oracles.exact(3)}) SELECT v1, v2, v3, cost, row_number() OVER (ORDER BY cost, v1, v2, v3)::INTEGER AS rank FROM x JOIN com USING (v1, v2, v3)")
def community_rank(spark, sf_dir):
    g, q = brands(spark, sf_dir, 3, 10_500)
    return community.rank_by_center(exact.enumerate_sets(q.content, q.pairs, 3), q.content, g.reach(q), 3, 10_500)


# Trees


def _turn_trees(spark, sf_dir, k: int = 20):
    g, q = turns(spark, sf_dir)
    top = cut(star.topk_setwise(star.reach_content(q.content, q.pairs), 3, k), "top")
    return g, q, top, *g.trees(top, 3, 2000)


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()} SELECT rank, (greatest(v1,v2,v3)-least(v1,v2,v3))*1000 AS tree_cost FROM tw")
def tree_cost_turn(spark, sf_dir):
    _, _, top, trees, _ = _turn_trees(spark, sf_dir)
    return present.tree_costs(top, trees)


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()} SELECT rank, id AS node_id, CASE WHEN id IN (v1, v2, v3) THEN 'content' ELSE 'mediator' END AS role FROM tw JOIN tn ON id BETWEEN least(v1,v2,v3) AND greatest(v1,v2,v3)")
def tree_nodes_turn(spark, sf_dir):
    return _turn_trees(spark, sf_dir)[4]


@query()
def tree_edges(spark, sf_dir):
    g, q = brands(spark, sf_dir, 3)
    top = cut(star.topk_setwise(star.reach_content(q.content, q.pairs), 3, 5), "top")
    return g.trees(top, 3, R)[0]


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()}, c AS (SELECT *, (greatest(v1,v2,v3)-least(v1,v2,v3))*1000 AS tree_cost FROM tw) SELECT rank, tree_cost, row_number() OVER (ORDER BY tree_cost, v1, v2, v3)::INTEGER AS tree_rank FROM c")
def tree_rank_turn(spark, sf_dir):
    _, _, top, trees, _ = _turn_trees(spark, sf_dir)
    return present.rank_by_tree(top, trees, 3).select("rank", "tree_cost", "tree_rank")


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)} SELECT min(1000*(greatest(a.turn, b.turn, c.turn)-least(a.turn, b.turn, c.turn)))::BIGINT AS tree_cost FROM content x JOIN tn a ON x.n=a.id JOIN tn b ON b.conv_id=a.conv_id JOIN content y ON y.n=b.id JOIN tn c ON c.conv_id=a.conv_id JOIN content z ON z.n=c.id WHERE x.pos=1 AND y.pos=2 AND z.pos=3")
def direct_tree(spark, sf_dir):
    """The cheapest tree for the keywords, searched for in the graph itself."""
    return turn_index(spark, sf_dir).direct_tree(TURN_TERMS)


# Measures


def _turn_answers(spark, sf_dir, k: int = 20):
    g, q = turns(spark, sf_dir)
    top = star.with_weights(star.topk_setwise(star.reach_content(q.content, q.pairs), 3, k), cut(g.wide(q), "wide"), 3)
    return g, q, cut(top.withColumn("is_close", F.col("max_pair") <= 2000), "answers")


_TW = f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()}"


@query(f"{_TW} SELECT count(*) AS n_answers, round(100.0*avg((max_pair <= 2000)::INTEGER), 6) AS pct_close FROM tw")
def pct_close(spark, sf_dir):
    return measures.pct_close(_turn_answers(spark, sf_dir)[2])


@query(f"{_TW} SELECT rank, round(avg(weight) OVER (ORDER BY rank), 6) AS avg_weight FROM tw")
def avg_weight_by_k(spark, sf_dir):
    return measures.average_weight_by_k(_turn_answers(spark, sf_dir)[2])


@query(f"{_TW}, ex AS (SELECT weight, row_number() OVER (ORDER BY weight, v1, v2, v3) AS rank FROM ({oracles.exact(3)})), e AS (SELECT rank, avg(weight) OVER (ORDER BY rank) AS aw FROM ex), s AS (SELECT rank, avg(weight) OVER (ORDER BY rank) AS aw FROM tw) SELECT s.rank::INTEGER AS rank, round(round(s.aw, 6)/round(e.aw, 6), 6) AS ratio FROM s JOIN e USING (rank) WHERE e.aw > 0")
def weight_ratio_by_k(spark, sf_dir):
    _, q, top = _turn_answers(spark, sf_dir)
    ours = measures.average_weight_by_k(top)
    best = measures.average_weight_by_k(exact.rank(exact.enumerate_sets(q.content, q.pairs, 3), 3, 20)).withColumnRenamed("avg_weight", "least")
    return ours.join(best, "rank").where("least > 0").select("rank", F.round(F.col("avg_weight") / F.col("least"), 6).alias("ratio"))


@query(f"{_TW}, com0 AS ({oracles.TURN_COMMUNITY}) SELECT 'star' AS method, rank, (greatest(v1,v2,v3)-least(v1,v2,v3))*1000 AS diameter FROM tw UNION ALL SELECT 'community', rank, 1000*(max(turn)-min(turn)) FROM com0 GROUP BY rank")
def diameter_by_method(spark, sf_dir):
    g, q, top, _, nodes = _turn_trees(spark, sf_dir)
    com = cut(community.members(community.topk(q.content, g.reach(q), 3, 2000, 20), g.reach(q), 3, 2000), "members")
    one = lambda m, name: measures.diameters(m, measures.member_distances(g.edges, m, 8000)).select(F.lit(name).alias("method"), "rank", "diameter")
    return one(cut(nodes, "nodes"), "star").unionByName(one(com, "community"))


@query(f"{_TW} SELECT rank, (greatest(v1,v2,v3)-least(v1,v2,v3))*1000 AS diameter FROM tw")
def diameter_within_tree(spark, sf_dir):
    _, _, _, trees, nodes = _turn_trees(spark, sf_dir)
    return measures.diameters_within(trees, nodes)


@query(f"{_TW}, com0 AS ({oracles.TURN_COMMUNITY}) SELECT 'star' AS method, rank, greatest(v1,v2,v3)-least(v1,v2,v3)+1 AS n_nodes FROM tw UNION ALL SELECT 'community', rank, count(*) FROM com0 GROUP BY rank")
def nodes_by_method(spark, sf_dir):
    g, q, _, _, nodes = _turn_trees(spark, sf_dir)
    com = community.members(community.topk(q.content, g.reach(q), 3, 2000, 20), g.reach(q), 3, 2000)
    one = lambda m, name: measures.node_counts(m).select(F.lit(name).alias("method"), "rank", "n_nodes")
    return one(nodes, "star").unionByName(one(com, "community"))


DOC_TERMS = ["thon.", "lyea", "erwh"]


def judgements(spark, sf_dir) -> DataFrame:
    """Two raters from labels: quality, and not toxic."""
    lab = load(spark, sf_dir, "labels").select(node_id("document", "doc_id").alias("node_id"), "quality", "toxic")
    return lab.select("node_id", F.explode(F.map_from_arrays(F.array(F.lit("quality"), F.lit("clean")), F.array(F.col("quality").cast("double"), 1.0 - F.col("toxic")))).alias("rater", "score"))


def doc_index(spark: SparkSession, sf_dir: str) -> KeywordGraph:
    return KeywordGraph(index.stored(spark, "doc", sf_dir, 6000, graphs.doc, ("document",)))


def doc_answers(spark, sf_dir, terms=DOC_TERMS, r: int = DOC_R, k: int = 10):
    g = doc_index(spark, sf_dir)
    q = g.query(list(terms), r)
    top = cut(star.topk_setwise(star.reach_content(q.content, q.pairs), len(terms), k), "top")
    return g, q, top


_DA = oracles.doc_answers(DOC_TERMS, 10, DOC_R)


@query(oracles.precision(DOC_TERMS, 10, DOC_R))
def precision_nodes(spark, sf_dir):
    _, _, top = doc_answers(spark, sf_dir)
    return measures.precision_nodes(present.terminals(top, 3), judgements(spark, sf_dir))


@query(oracles.precision_whole(DOC_TERMS, 10, DOC_R))
def precision_answer(spark, sf_dir):
    _, _, top = doc_answers(spark, sf_dir)
    return measures.precision_answers(measures.whole_answer_scores(present.terminals(top, 3), judgements(spark, sf_dir)))


@query(f"{_DA}, best AS (SELECT rank, node_id, max(score) AS s FROM dmem JOIN jud USING (node_id) GROUP BY rank, node_id) SELECT rank, round(avg((s = 0)::INTEGER), 6) AS irrelevant FROM best GROUP BY rank")
def irrelevant_share(spark, sf_dir):
    _, _, top = doc_answers(spark, sf_dir)
    return measures.irrelevant_share(present.terminals(top, 3), judgements(spark, sf_dir))


@query(f"WITH {oracles.TURN}, {oracles.turn_content(TURN_TERMS)}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, s AS (SELECT list_sort(list_distinct([v1, v2, v3])) AS x FROM st) SELECT count(*) AS n_answers, count(DISTINCT x) AS n_sets, count(*) - count(DISTINCT x) AS n_repeats FROM s")
def duplicates(spark, sf_dir):
    _, q = turns(spark, sf_dir)
    return measures.duplicates(star.all_setwise(star.reach_content(q.content, q.pairs), 3), 3)


@query(f"WITH {oracles.content()} SELECT count(DISTINCT n) AS n_content, (SELECT count(*) FROM ({oracles.TRADE_NODES})) AS n_nodes, round(count(DISTINCT n)/(SELECT count(*) FROM ({oracles.TRADE_NODES})), 6) AS share FROM content")
def search_space_reduction(spark, sf_dir):
    nodes = graphs.trade(spark, sf_dir).nodes
    return measures.reduction(keywords.search(nodes, BRANDS), nodes)


@query(f"WITH {oracles.TRADE}, {oracles.content()}, {oracles.pairs(R)} SELECT count(*) AS candidates, count(DISTINCT (i, u)) AS centres FROM pr")
def work_counters(spark, sf_dir):
    """What a search looks at: pairs within r, and centres that have any."""
    _, q = brands(spark, sf_dir)
    return q.pairs.agg(F.count(F.lit(1)).alias("candidates"), F.count_distinct("i", "u").alias("centres"))


@query()
def delays(spark, sf_dir):
    """Answers one by one: how many, spaces searched, longest queue, mean and longest seconds from one to the next."""
    g = KeywordGraph(graphs.trade_relations(spark, sf_dir))
    q, near = g.halved(BRANDS[:3], 10_500)
    rows = []
    for method, rank_by, every_node in (("star", "pair", False), ("community", "star", True)):
        work: dict = {}
        waits = measures.delays(g.answers(q, 50, rank_by, every_node=every_node, work=work, near=near))
        rows.append((method, len(waits), work["calls"], work["queue"], measures.average_delay(waits), max(waits, default=0.0)))
    return spark.createDataFrame(rows, "method string, answers int, calls int, queue int, mean_s double, longest_s double")


@query(oracles.rollup_report())
def report_rollup(spark, sf_dir):
    """Close sets by number of keywords and radius, with totals."""
    g = trade_index(spark, sf_dir)
    out = None
    for l in (2, 3):  # noqa: E741
        q = g.query(BRANDS[:l], R)
        for r in (10_000, 10_500, R):
            n = exact.enumerate_sets(q.content, q.pairs.where(F.col("d") <= r), l).select(F.lit(l).alias("l"), F.lit(r).alias("r"), "weight")
            out = n if out is None else out.unionByName(n)
    return out.rollup("l", "r").agg(F.count(F.lit(1)).alias("n"), F.min("weight").alias("lightest"))


@query(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(R)}, {oracles.stars(3)}, x AS ({oracles.exact(3)}) SELECT v1, v2, v3, st.star IS NOT NULL AS is_star, x.weight IS NOT NULL AS is_exact FROM st FULL JOIN x USING (v1, v2, v3)")
def outer_exact_vs_star(spark, sf_dir):
    _, q = near_brands(spark, sf_dir, 3)
    a = star.all_setwise(star.reach_content(q.content, q.pairs), 3).select("v1", "v2", "v3", F.lit(True).alias("s"))
    b = exact.enumerate_sets(q.content, q.pairs, 3).select("v1", "v2", "v3", F.lit(True).alias("e"))
    return a.join(b, ["v1", "v2", "v3"], "full").select("v1", "v2", "v3", F.coalesce("s", F.lit(False)).alias("is_star"), F.coalesce("e", F.lit(False)).alias("is_exact"))


def _also() -> None:
    from closeset import operator_queries, workloads

    operator_queries.add(query)
    workloads.add(query)


_also()
