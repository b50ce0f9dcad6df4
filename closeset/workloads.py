"""The experiments: sweeps over radius, number of keywords and keyword frequency, quality, compactness, precision."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from closeset import graphs, oracles
from closeset.api import KeywordGraph, Query
from closeset.model import answer_columns
from closeset.operators import community, counting, exact, measures, present, star
from closeset.plans.stages import cut, passing
from closeset.sources.tables import load

#: Fixed: the radii and keyword numbers of the sweeps, the keywords by frequency (share of parts: 0.007, 0.02, 0.04 and
#: 0.13), those of the second graph, and the four study queries.
RADII, NUMBERS, MIDDLE = (9_000, 10_000, 10_500, 11_000, 12_000), (2, 3, 4, 5, 6), 10_500
DENSE, DENSE_R = tuple(f"Brand#{i}+economy" for i in range(1, 6)), 19_500
LADDER = {
    "brand and type": ("Brand#1+economy", "Brand#2+economy", "Brand#3+economy", "Brand#4+economy"),
    "full name": ("red+plate", "small+widget", "hot+ring", "old+rod"),
    "brand": ("Brand#1", "Brand#2", "Brand#3", "Brand#4"),
    "word of a name": ("gear", "bolt", "anvil", "gizmo"),
}
LADDER_R = 10_000
SECOND, SECOND_RADII = ("erat", "anon", "ered", "it."), (3_000, 4_000, 5_000, 6_000)
STUDY, STUDY_R = (("thon.", "lyea", "erwh", "onea"), ("thwhanin,", "ator", "onhe", "and,"), ("un.", "tion,", "elle.", "par"), ("licensed", "onea", "and,", "onth")), 4_000


#: Two words of one part's name and two of another's.
ANECDOTE = ("red", "plate", "hot", "ring")


def trade_index(spark, sf_dir: str) -> KeywordGraph:
    from closeset.queries import trade_index as found

    return found(spark, sf_dir)


def near_index(spark, sf_dir: str) -> KeywordGraph:
    """trade_index() without the stored index of all parts: edges are made where the search goes."""
    return KeywordGraph(graphs.trade_relations(spark, sf_dir))


def doc_index(spark, sf_dir: str) -> KeywordGraph:
    from closeset.queries import doc_index as found

    return found(spark, sf_dir)


def near_doc(spark, sf_dir: str) -> KeywordGraph:
    """doc_index() without the stored index of all words and documents: balls around a query's own nodes."""
    return KeywordGraph(graphs.doc(spark, sf_dir))


def dense_index(spark, sf_dir: str) -> KeywordGraph:
    """Four-hop radii reach most of the graph: half balls around a query's own nodes, no stored index."""
    return near_index(spark, sf_dir)


def brands_of(l: int) -> list[str]:  # noqa: E741
    return [f"Brand#{i}" for i in range(1, l + 1)]


def within(q: Query, l: int, r: int) -> Query:  # noqa: E741
    """The query of q's first l words at a radius up to its own: part of what q has found."""
    return Query(q.terms[:l], r, q.content.where(F.col("pos") <= l), q.pairs.where((F.col("d") <= r) & (F.col("i") <= l) & (F.col("j") <= l)))


def counted(g: KeywordGraph, settings: list[tuple], what: tuple[str, ...]):
    """l, r, what, n of each (terms, r): the pairs that a search looks at, and how many answers each method gives. Answers
    are counted from pairs and cliques, and not listed; a query that others begin with is found once, at the largest radius, and
    radii are counted together."""
    asked = [(tuple(terms), r) for terms, r in settings]
    whole = [t for t in dict.fromkeys(t for t, _ in asked) if not any(o != t and o[: len(t)] == t for o, _ in asked)]
    rows = {}
    for t in whole:
        own = [n for n, (some, _) in enumerate(asked) if some == t[: len(some)] and n not in rows]
        most = max(asked[n][1] for n in own)
        q, dist = g.reached(list(t), most) if "communities" in what else (g.query(list(t), most), None)
        for l in dict.fromkeys(len(asked[n][0]) for n in own):  # noqa: E741
            same = [n for n in own if len(asked[n][0]) == l]
            radii = sorted({asked[n][1] for n in same})
            x = within(q, l, most)
            got = {"candidates": x.pairs.agg(*[F.count(F.when(F.col("d") <= r, 1)).alias(str(r)) for r in radii]).first().asDict()}
            both = counting.star_and_close_by_radius(x.content, x.pairs, l, radii)
            got["star_sets"], got["close_sets"] = ({str(r): n[k] for r, n in both.items()} for k in (0, 1))
            if dist is not None:
                got["communities"] = {str(r): n for r, n in counting.communities_by_radius(star.reach_all(x.content, dist, most), l, radii).items()}
            for n in same:
                rows[n] = [(l, asked[n][1], w, got[w][str(asked[n][1])]) for w in what]
    return g.nodes.sparkSession.createDataFrame([x for n in sorted(rows) for x in rows[n]], "l int, r int, what string, n long")


def tops(g: KeywordGraph, settings: list[tuple], k: int = 50):
    """l, r, method, n, total: answers among the first k of star search and of communities, and their summed cost."""
    out = None
    for terms, r in settings:
        q, l = g.query(list(terms), r), len(terms)  # noqa: E741
        found = {"star": star.topk_setwise(g.centres(q), l, k).select("star"), "community": community.topk(q.content, g.reach(q), l, r, k).select(F.col("cost").alias("star"))}
        for name, df in found.items():
            row = df.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("star"), F.lit(0)).alias("total")).select(F.lit(l).alias("l"), F.lit(r).alias("r"), F.lit(name).alias("method"), "n", "total")
            out = row if out is None else out.unionByName(row)
    return out


def quality(g: KeywordGraph, terms: list[str], radii, k: int):
    """r, rank, avg_weight, least (the exact average), ratio, pct_close of the first `rank` answers in pair order.

    A close set is one at every larger radius too, so the k-th lightest of a radius bounds the weights of the next.
    """
    l, spark, rows, bound = len(terms), g.nodes.sparkSession, [], None  # noqa: E741
    v = answer_columns(l)
    whole = g.query(terms, max(radii))
    with passing(spark) as stay:
        for r, found in g.by_radius(whole, sorted(radii), k):
            q = within(whole, l, r)
            best = [x["weight"] for x in exact.rank(exact.enumerate_sets(q.content, q.pairs, l, order="size", bound=bound), l, k).orderBy("rank").collect()]
            bound = best[-1] if len(best) == k else None
            rows += [(r, n, key, best[n - 1] if n <= len(best) else None, *answer) for n, (key, _, answer, _) in enumerate(found, 1)]
        top = spark.createDataFrame(rows, "r int, rank int, key long, light long, " + ", ".join(f"{c} long" for c in v))
        near = whole.pairs.groupBy(F.col("u").alias("src"), F.col("v").alias("dst")).agg(F.min("d").alias("d"))
        is_close = F.coalesce((F.col("max_pair") <= F.col("r")).cast("int"), F.lit(0))
        top = star.with_weights(top, near, l).select("r", "rank", "key", "light", is_close.alias("is_close"))
        so_far = Window.partitionBy("r").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)  # over at most k rows
        out = top.select("r", "rank", F.round(F.avg("key").over(so_far), 6).alias("avg_weight"), F.when(F.col("light").isNotNull(), F.round(F.avg("light").over(so_far), 6)).alias("least"), F.round(100 * F.avg("is_close").over(so_far), 6).alias("pct_close"))
        return stay(out.select("r", "rank", "avg_weight", "least", F.round(F.col("avg_weight") / F.col("least"), 6).alias("ratio"), "pct_close"), "quality")


def compactness_of(g: KeywordGraph, settings: list[tuple], k: int):
    """l, r, method, rank, diameter, n_nodes of the k best star sets' trees and of the k best communities."""
    out = None
    for terms, r in settings:
        q, l = g.query(list(terms), r), len(terms)  # noqa: E741
        dist = g.reach(q)
        _, nodes = g.trees(cut(star.topk_setwise(g.centres(q), l, k), "top"), l, r)
        groups = {"star": nodes.select("rank", "node_id"), "community": community.members(cut(community.topk(q.content, dist, l, r, k), "com"), dist, l, r).select("rank", "node_id")}
        for name, m in groups.items():
            m = cut(m, "members")
            far = measures.diameters(m, measures.member_distances(g.edges, m, 2 * r))
            row = far.join(measures.node_counts(m), "rank").select(F.lit(l).alias("l"), F.lit(r).alias("r"), F.lit(name).alias("method"), "rank", "diameter", "n_nodes")
            out = row if out is None else out.unionByName(row)
    return cut(out, "compactness")


def compactness_near(g: KeywordGraph, terms: list[str], numbers, r: int, k: int):
    """compactness_of() for the first l of terms, l of numbers, over relations: one search for the longest query, and one each
    for the trees and communities, and for the distances between members, of all."""
    relations, spark = g.relations, g.nodes.sparkSession
    whole, tops = g.query(terms, r), {}
    with passing(spark) as stay:
        near = g.near_reach(whole)
        for l in sorted(numbers, reverse=True):  # noqa: E741
            q = whole if l == len(terms) else within(whole, l, r)
            top = stay(star.topk_setwise(star.first_centres(g.centres(q), l, k), l, k), "top")
            com, more = g.first_communities(q, k, near)
            near = more if l == len(terms) else near  # balls around all nodes serve fewer keywords too
            tops[l] = top, stay(com, "com")
    ends = None
    for l, pair in tops.items():
        for answers in pair:
            own = present.terminals(answers, l).select("node_id")
            ends = own if ends is None else ends.unionByName(own)
    with passing(spark) as stay:
        dist, used = relations.index(ends, r, keep=True)
        edges = relations.two_ways(used)
        dist, out, members = dist.select("src", "dst", "d"), [], None
        for l, (top, com) in sorted(tops.items()):
            nodes = present.tree_nodes(top, cut(present.tree(top, edges, l, r), "trees"), l)
            for name, m in (("star", nodes), ("community", community.members(com, dist, l, r))):
                out.append(m.select(F.lit(l).alias("l"), F.lit(name).alias("method"), "rank", "node_id"))
        for m in out:
            members = m if members is None else members.unionByName(m)
        members = stay(members, "members")
    with passing(spark) as stay:
        far = stay(relations.between(members.select("node_id").distinct(), 2 * r), "far")
    out = None
    for l in sorted(tops):
        for name in ("star", "community"):
            m = members.where((F.col("l") == l) & (F.col("method") == name)).select("rank", "node_id")
            row = measures.diameters(m, far).join(measures.node_counts(m), "rank").select(F.lit(l).alias("l"), F.lit(r).alias("r"), F.lit(name).alias("method"), "rank", "diameter", "n_nodes")
            out = row if out is None else out.unionByName(row)
    return cut(out, "compactness")


def add(query) -> None:
    kinds = ("candidates", "close_sets", "star_sets")

    def counts(l: int, r: int, more: bool = False) -> str:  # noqa: E741
        out = f"SELECT {l} AS l, {r} AS r, 'candidates' AS what, (SELECT count(*) FROM pr) AS n UNION ALL SELECT {l}, {r}, 'close_sets', (SELECT count(*) FROM ({oracles.exact(l)})) UNION ALL SELECT {l}, {r}, 'star_sets', (SELECT count(*) FROM st)"
        return out + (f" UNION ALL SELECT {l}, {r}, 'communities', (SELECT count(*) FROM com)" if more else "")

    def best(l: int, r: int, k: int = 50) -> str:  # noqa: E741
        order = ", ".join(f"v{p}" for p in range(1, l + 1))
        one = lambda name, table, cost: f"SELECT {l} AS l, {r} AS r, '{name}' AS method, count(*) AS n, coalesce(sum(c), 0)::BIGINT AS total FROM (SELECT {cost} AS c FROM {table} ORDER BY {cost}, {order} LIMIT {k})"
        return f"{one('star', 'st', 'star')} UNION ALL {one('community', 'com', 'cost')}"

    def near(content: str, l: int, r: int, hops: int = 0) -> str:  # noqa: E741
        """The relational graph's pairs, star sets and communities: pairs by two hops, or by balls."""
        found = f"{oracles.ball_pairs(r, hops)}" if hops else f"{oracles.pairs(r)}, {oracles.balls(r)}"
        return f"WITH {oracles.TRADE}, {content}, {found}, {oracles.stars(l)}, {oracles.communities(l)}"

    def second(terms, r: int) -> str:
        return f"WITH {oracles.doc_search(terms, r)}, {oracles.communities(len(terms))}"

    def all_of(parts) -> str:
        return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)

    few = lambda l, r: f"WITH {oracles.TRADE}, {oracles.content(l)}, {oracles.pairs(r)}, {oracles.stars(l)} {counts(l, r)}"

    @query(all_of(f"{near(oracles.content(3), 3, r)} {counts(3, r, True)}" for r in RADII))
    def work_by_radius(spark, sf_dir):
        """All answers, three keywords: how the work of each method moves with the radius."""
        return counted(trade_index(spark, sf_dir), [(brands_of(3), r) for r in RADII], (*kinds, "communities"))

    @query(all_of(few(l, MIDDLE) for l in NUMBERS))
    def work_by_keywords(spark, sf_dir):
        """All answers at one radius: how the work moves with the number of keywords."""
        return counted(trade_index(spark, sf_dir), [(brands_of(l), MIDDLE) for l in NUMBERS], kinds)

    @query(all_of(f"WITH {oracles.TRADE}, {oracles.part_content(DENSE[:l])}, {oracles.ball_pairs(DENSE_R, 5)}, {oracles.stars(l)} {counts(l, DENSE_R)}" for l in NUMBERS[:4]))
    def work_by_keywords_dense(spark, sf_dir):
        """The same where nearly all nodes are near each other: close sets grow with the number of keywords."""
        return counted(dense_index(spark, sf_dir), [(DENSE[:l], DENSE_R) for l in NUMBERS[:4]], kinds)

    @query(all_of(f"SELECT '{name}' AS keywords, * FROM (WITH {oracles.TRADE}, {oracles.part_content(terms)}, {oracles.pairs(LADDER_R)}, {oracles.stars(4)} {counts(4, LADDER_R)})" for name, terms in LADDER.items()))
    def work_by_frequency(spark, sf_dir):
        """All answers for four keywords of four frequencies."""
        g, out = near_index(spark, sf_dir), None
        for name, terms in LADDER.items():
            n = counted(g, [(terms, LADDER_R)], kinds).withColumn("keywords", F.lit(name))
            out = n if out is None else out.unionByName(n)
        return out

    @query(all_of(f"{second(SECOND, r)} {counts(4, r, True)}" for r in SECOND_RADII))
    def work_second_graph(spark, sf_dir):
        """All answers on the second data set: documents tied by the lines they share."""
        return counted(near_doc(spark, sf_dir), [(SECOND, r) for r in SECOND_RADII], (*kinds, "communities"))

    @query(all_of(f"{near(oracles.content(4), 4, r)} {best(4, r)}" for r in RADII))
    def top50_by_radius(spark, sf_dir):
        """The first fifty answers of both ranked methods by radius, four keywords."""
        return tops(trade_index(spark, sf_dir), [(brands_of(4), r) for r in RADII])

    @query(all_of(f"{near(oracles.content(l), l, MIDDLE)} {best(l, MIDDLE)}" for l in NUMBERS))
    def top50_by_keywords(spark, sf_dir):
        """The same by number of keywords."""
        return tops(trade_index(spark, sf_dir), [(brands_of(l), MIDDLE) for l in NUMBERS])

    @query(all_of(f"SELECT '{name}' AS keywords, * FROM ({near(oracles.part_content(terms), 4, LADDER_R)} {best(4, LADDER_R)})" for name, terms in LADDER.items()))
    def top50_by_frequency(spark, sf_dir):
        """The same for four keywords of four frequencies."""
        g, out = trade_index(spark, sf_dir), None
        for name, terms in LADDER.items():
            n = tops(g, [(terms, LADDER_R)]).withColumn("keywords", F.lit(name))
            out = n if out is None else out.unionByName(n)
        return out

    @query(all_of(f"{second(SECOND, r)} {best(4, r)}" for r in SECOND_RADII))
    def top50_second_graph(spark, sf_dir):
        """The same on the second data set, by radius."""
        return tops(doc_index(spark, sf_dir), [(SECOND, r) for r in SECOND_RADII])

    def ratio(r: int, k: int) -> str:
        """Pair-ordered star sets against the exact ones, by rank."""
        far = " , ".join(f"(SELECT d FROM wd WHERE u=v{i} AND v=v{j}) <= {r}" for i, j in ((1, 2), (1, 3), (2, 3))).replace(" , ", " AND ")
        return f"""WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(r)}, {oracles.stars(3)}, {oracles.wide(r)}, {oracles.pair_order(3, k)},
ours AS (SELECT rank, round(avg(key) OVER (ORDER BY rank), 6) AS avg_weight, round(100 * avg(({far})::INTEGER) OVER (ORDER BY rank), 6) AS pct_close FROM popped),
ex AS (SELECT row_number() OVER (ORDER BY weight, v1, v2, v3) AS rank, weight FROM ({oracles.exact(3)})), least AS (SELECT rank, round(avg(weight) OVER (ORDER BY rank), 6) AS least FROM ex)
SELECT {r} AS r, rank, avg_weight, least, round(avg_weight/least, 6) AS ratio, pct_close FROM ours LEFT JOIN least USING (rank)"""

    @query(all_of(ratio(r, 10) for r in (10_500, 11_000, 12_000)))
    def quality_by_radius(spark, sf_dir):
        """Share of close sets and weight against the exact optimum, by radius, for the answer-by-answer search: two-hop radii, where close sets are rare."""
        return quality(near_index(spark, sf_dir), brands_of(3), (10_500, 11_000, 12_000), 10)

    @query()
    def quality_dense(spark, sf_dir):
        """The same over four rarer keywords at four-hop radii, where the share of close sets sweeps up."""
        return quality(dense_index(spark, sf_dir), list(DENSE[:4]), (18_000, 19_000, 19_500, 20_000), 50)

    @query()
    def compactness(spark, sf_dir):
        """Mean diameter and number of nodes of the first k answers, trees and communities, for 2 to 4 keywords and every k up to 10."""
        rows = compactness_near(near_index(spark, sf_dir), brands_of(4), (2, 3, 4), 10_000, 10)
        so_far = Window.partitionBy("l", "method").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
        return rows.select("l", "method", F.col("rank").alias("k"), F.round(F.avg("diameter").over(so_far), 3).alias("diameter"), F.round(F.avg("n_nodes").over(so_far), 3).alias("n_nodes"))

    @query()
    def compactness_by_radius(spark, sf_dir):
        """The same means of the first ten answers by radius, three keywords."""
        rows = compactness_of(trade_index(spark, sf_dir), [(brands_of(3), r) for r in RADII[1:]], 10)
        return rows.groupBy("r", "method").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("diameter"), 3).alias("diameter"), F.round(F.avg("n_nodes"), 3).alias("nodes"))

    def judged(whole: bool) -> str:
        of = oracles.precision_whole if whole else oracles.precision
        return all_of(f"SELECT {n} AS query, '{m}' AS method, * FROM ({of(terms, 10, STUDY_R, m)})" for n, terms in enumerate(STUDY, 1) for m in ("star", "community"))

    def study(spark, sf_dir, whole: bool):
        from closeset.queries import judgements

        g, said, out = doc_index(spark, sf_dir), cut(judgements(spark, sf_dir), "said"), None
        for n, terms in enumerate(STUDY, 1):
            q, l = g.query(list(terms), STUDY_R), len(terms)  # noqa: E741
            dist = g.reach(q)
            groups = {"star": present.terminals(star.topk_setwise(g.centres(q), l, 10), l), "community": community.members(cut(community.topk(q.content, dist, l, STUDY_R, 10), "com"), dist, l, STUDY_R)}
            for name, m in groups.items():
                m = cut(m.select("rank", "node_id"), "members")
                found = measures.precision_answers(measures.whole_answer_scores(m, said)) if whole else measures.precision_nodes(m, said)
                row = found.select(F.lit(n).alias("query"), F.lit(name).alias("method"), "rank", "precision")
                out = row if out is None else out.unionByName(row)
        return out

    @query(judged(False))
    def precision_by_method(spark, sf_dir):
        """Precision of the ten best answers to four queries of four words over labelled documents, star sets and communities, by the scores of nodes."""
        return study(spark, sf_dir, False)

    @query(judged(True))
    def precision_by_method_whole(spark, sf_dir):
        """The same by one score for the whole answer."""
        return study(spark, sf_dir, True)

    @query()
    def best_answer_rendered(spark, sf_dir):
        """The best star set's tree for four words that two nodes hold, with the nodes' texts: content nodes and their mediators."""
        g = trade_index(spark, sf_dir)
        q = g.query(list(ANECDOTE), 12_000)
        top = cut(star.topk_setwise(g.centres(q), 4, 1), "top")
        return g.render(top, 4, 12_000)

    @query()
    def best_community_rendered(spark, sf_dir):
        """The best community of the same query, with texts."""
        g = trade_index(spark, sf_dir)
        q = g.query(list(ANECDOTE), 12_000)
        dist = g.reach(q)
        found = community.members(cut(community.topk(q.content, dist, 4, 12_000, 1), "com"), dist, 4, 12_000)
        return found.join(g.nodes, "node_id").select("rank", "node_id", "is_core", "kind", "text")

    @query("SELECT 'a' AS answer, 12000::BIGINT AS pair_weight, 8000::BIGINT AS tree_cost, 8000::BIGINT AS center_sum UNION ALL SELECT 'c', 14000, 7000, 7000")
    def worked_example(spark, sf_dir):
        """Three names: pair weights rank the answers one way, tree costs and centre sums the other."""
        return example_report(spark)

    @query("SELECT event_type, count(*) AS df, round(count(*)/(SELECT count(*) FROM events), 6) AS share FROM events GROUP BY event_type")
    def temporal_window_freq(spark, sf_dir):
        e = load(spark, sf_dir, "events")
        return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("df")).crossJoin(e.agg(F.count(F.lit(1)).alias("n"))).select("event_type", "df", F.round(F.col("df") / F.col("n"), 6).alias("share"))


def example_graph(spark):
    """One James; answer a: John 1 and Jack 1, all three 4 apart by private paths; answer c: John 2 at 3, Jack 2 at 4, only through James."""
    texts = {1: "james", 2: "john", 3: "jack", 4: "john", 5: "jack"}
    pairs, fresh = [], iter(range(100, 1000))

    def path(a, b, n):
        at = a
        for _ in range(n - 1):
            nxt = next(fresh)
            texts[nxt] = "page"
            pairs.append((at, nxt, 1000))
            at = nxt
        pairs.append((at, b, 1000))

    for a, b, n in ((1, 2, 4), (1, 3, 4), (2, 3, 4), (1, 4, 3), (1, 5, 4)):
        path(a, b, n)
    return graphs.from_pairs(spark, pairs, texts)


def example_report(spark):
    """answer, pair_weight, tree_cost, center_sum of the example's two answers."""
    g = KeywordGraph(example_graph(spark))
    q = g.query(["james", "john", "jack"], 10_000)
    two = cut(exact.enumerate_sets(q.content, q.pairs, 3).where("(v2 = 2 AND v3 = 3) OR (v2 = 4 AND v3 = 5)").withColumn("rank", F.when(F.col("v2") == 2, 1).otherwise(2)), "two")
    trees, _ = g.trees(two, 3, 10_000)
    sums = star.all_setwise(star.reach_content(q.content, q.pairs), 3).select("v2", "v3", F.col("star").alias("center_sum"))
    return two.join(present.tree_costs(two, trees), "rank").join(sums, ["v2", "v3"]).select(F.when(F.col("rank") == 1, "a").otherwise("c").alias("answer"), F.col("weight").alias("pair_weight"), "tree_cost", "center_sum")
