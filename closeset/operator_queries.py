"""Queries of the operators around the engine: scans, joins, aggregates, windows, functions, streams, UDFs."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from closeset import graphs, oracles
from closeset.functions import columns
from closeset.model import SPAN, node_id
from closeset.plans.stages import stage_dir
from closeset.sources.tables import load, read_banded, read_edges, save_bucketed, write_banded, write_edges
from closeset.streaming import stream

K = SPAN


def add(query) -> None:
    q = query

    # Scans, sources and sinks

    @q("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01'")
    def scan_prune(spark, sf_dir):
        return load(spark, sf_dir, "lineitem").where(F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp")).select("l_orderkey", "l_quantity")

    @q(f"SELECT keyword, node_id FROM ({oracles.POSTINGS}) WHERE keyword = 'brand#7'")
    def roundtrip_bucketed(spark, sf_dir):
        from closeset.operators.keywords import build_postings

        rows = build_postings(graphs.trade(spark, sf_dir).nodes.where("kind = 'part'"))
        return save_bucketed(rows, f"closeset_postings_{uuid.uuid4().hex}", "keyword", 8).where("keyword = 'brand#7'")

    @q(f"WITH {oracles.TURN} SELECT src, dst, w, 'next' AS etype FROM tways")
    def roundtrip_csv_edges(spark, sf_dir):
        path = f"{stage_dir(spark)}/closeset/csv-{uuid.uuid4().hex}"
        write_edges(graphs.turn(spark, sf_dir).edges, path, "csv")
        return read_edges(spark, path, "csv")

    @q(f"WITH {oracles.TURN} SELECT src, dst, w, 'next' AS etype FROM tways")
    def roundtrip_text_edges(spark, sf_dir):
        path = f"{stage_dir(spark)}/closeset/text-{uuid.uuid4().hex}"
        write_edges(graphs.turn(spark, sf_dir).edges, path, "text")
        return read_edges(spark, path, "text")

    @q(f"WITH {oracles.TURN} SELECT src, dst, w, 'next' AS etype FROM tways")
    def roundtrip_json_edges(spark, sf_dir):
        path = f"{stage_dir(spark)}/closeset/json-{uuid.uuid4().hex}"
        write_edges(graphs.turn(spark, sf_dir).edges, path, "json")
        return read_edges(spark, path, "json")

    @q(f"WITH {oracles.TURN} SELECT a.id AS src, b.id AS dst, 1000*abs(a.turn-b.turn) AS d FROM tn a JOIN tn b ON a.conv_id=b.conv_id WHERE abs(a.turn-b.turn) <= 1")
    def roundtrip_banded(spark, sf_dir):
        from closeset.operators.distance import bounded_index
        from closeset.plans.stages import cut

        path = f"{stage_dir(spark)}/closeset/bands-{uuid.uuid4().hex}"
        write_banded(bounded_index(cut(graphs.turn(spark, sf_dir).edges, "edges"), None, 3000), path)
        return read_banded(spark, path, 1000).select("src", "dst", "d")

    @q("WITH o AS (SELECT o_orderkey AS k, row_number() OVER (ORDER BY o_orderkey)-1 AS n, count(*) OVER () AS size FROM orders), e AS (SELECT a.k AS a, b.k AS b FROM o a JOIN o b ON b.n = (a.n + 1) % a.size) SELECT a AS src, b AS dst, 1000::BIGINT AS w, 'ring' AS etype FROM e UNION ALL SELECT b, a, 1000, 'ring' FROM e")
    def source_generated(spark, sf_dir):
        """The generated source over a table: a ring of as many nodes as there are orders, each named by the order of its number."""
        from closeset.operators.exact import rank
        from closeset.sources.tables import RingSource

        spark.dataSource.register(RingSource)
        keys = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("v1"))
        order = rank(keys, 1, by="v1").select("v1", (F.col("rank") - 1).cast("long").alias("n"))
        n = order.count()
        ring = spark.read.format("closeset_ring").option("size", n).option("parts", max(3, n // 500_000)).load()
        named = lambda end: order.select(F.col("v1").alias(f"{end}_key"), F.col("n").alias(end))
        return ring.join(named("src"), "src").join(named("dst"), "dst").select(F.col("src_key").alias("src"), F.col("dst_key").alias("dst"), "w", "etype")

    # Projections and filters

    @q("SELECT p_partkey, p_brand, p_brand IS NOT DISTINCT FROM 'Brand#1' AS first FROM part WHERE p_brand IN ('Brand#1', 'Brand#2') AND regexp_matches(p_name, 'a') AND p_retailprice BETWEEN 900 AND 1500")
    def filter_keywords(spark, sf_dir):
        p = load(spark, sf_dir, "part")
        return p.where(F.col("p_brand").isin("Brand#1", "Brand#2") & F.col("p_name").rlike("a") & F.col("p_retailprice").between(900, 1500)).select("p_partkey", "p_brand", F.col("p_brand").eqNullSafe("Brand#1").alias("first"))

    # Joins

    @q(f"SELECT i AS pos, keyword, node_id FROM ({oracles.POSTINGS}) JOIN (VALUES (1, 'brand#1'), (2, 'economy')) t(i, k) ON k = keyword")
    def join_terms_postings(spark, sf_dir):
        from closeset.operators.keywords import build_postings

        asked = spark.createDataFrame([(1, "brand#1"), (2, "economy")], "pos int, keyword string")
        return build_postings(graphs.trade(spark, sf_dir).nodes.where("kind = 'part'")).join(F.broadcast(asked), "keyword").select("pos", "keyword", "node_id")

    @q("SELECT p_brand, o_orderpriority, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
    def join_part_order(spark, sf_dir):
        line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
        part, orders = load(spark, sf_dir, "part").select("p_partkey", "p_brand"), load(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
        both = line.join(part.hint("merge"), line["l_partkey"] == part["p_partkey"]).join(orders.hint("shuffle_hash"), line["l_orderkey"] == orders["o_orderkey"])
        return both.groupBy("p_brand", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))

    @q("SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand IN ('Brand#1', 'Brand#2') GROUP BY l_orderkey HAVING count(DISTINCT p_brand) = 2)")
    def semi_full_cover(spark, sf_dir):
        line, part = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "part").where(F.col("p_brand").isin("Brand#1", "Brand#2"))
        full = line.join(part, line["l_partkey"] == part["p_partkey"]).groupBy("l_orderkey").agg(F.count_distinct("p_brand").alias("n")).where("n = 2")
        orders = load(spark, sf_dir, "orders").select("o_orderkey")
        return orders.join(full, orders["o_orderkey"] == full["l_orderkey"], "left_semi")

    @q(f"WITH {oracles.content(2)} SELECT pos, n AS node_id FROM content WHERE n <> (SELECT min(n) FROM content)")
    def anti_banned(spark, sf_dir):
        from closeset.operators.keywords import search

        c = search(graphs.trade(spark, sf_dir).nodes, ["Brand#1", "Brand#2"])
        banned = c.agg(F.min("node_id").alias("node_id"))
        return c.join(F.broadcast(banned), "node_id", "left_anti").select("pos", "node_id")

    @q(f"WITH {oracles.DOC}, o AS (SELECT a, b, row_number() OVER (PARTITION BY b ORDER BY a) AS n FROM tie) SELECT DISTINCT x.a AS a, y.a AS b FROM o x JOIN o y ON x.b=y.b AND y.n=x.n+1")
    def self_shared_lines(spark, sf_dir):
        """Each document with the next one that has the same line: a chain a line, however many share it."""
        ties = graphs.shared_lines(load(spark, sf_dir, "documents"))
        at = ties.withColumn("n", F.row_number().over(Window.partitionBy("key").orderBy("doc_id")))
        after = at.select("key", (F.col("n") - 1).alias("n"), F.col("doc_id").alias("next"))
        return at.join(after, ["key", "n"]).select(node_id("document", "doc_id").alias("a"), node_id("document", "next").alias("b")).distinct()

    @q("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 5")
    def range_price_band(spark, sf_dir):
        """Equal brands, prices within 5: cells of width 5 turn the range into equi joins with the same and the next cell."""
        p = load(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_retailprice", F.floor(F.col("p_retailprice") / 5).alias("cell"))
        x = p.select(F.col("p_partkey").alias("x"), "p_brand", F.col("p_retailprice").alias("px"), F.explode(F.array(F.col("cell"), F.col("cell") + 1)).alias("cell"), F.col("cell").alias("own"))
        y = p.select(F.col("p_partkey").alias("y"), "p_brand", F.col("p_retailprice").alias("py"), "cell")
        met = x.join(y, ["p_brand", "cell"]).where((F.abs(F.col("px") - F.col("py")) <= 5) & ((F.col("cell") > F.col("own")) | (F.col("x") < F.col("y"))) & (F.col("x") != F.col("y")))
        return met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))  # a pair meets in one cell only: nothing to make distinct

    @q("SELECT a.user_id, a.event_id AS error, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error' AND b.event_type = 'purchase'")
    def interval_events(spark, sf_dir):
        e = load(spark, sf_dir, "events")
        a = e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error"), F.col("ts").alias("ta"))
        b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("tb"))
        return a.join(b, "user_id").where("tb >= ta AND tb <= ta + INTERVAL 1 HOUR").select("user_id", "error", "purchase")

    @q("SELECT event_id, coalesce(max(CASE WHEN event_type = 'error' THEN epoch_us(ts) END) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), -1) AS last_error FROM events QUALIFY event_type = 'purchase'")
    def asof_last_error(spark, sf_dir):
        before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
        e = load(spark, sf_dir, "events").where(F.col("event_type").isin("error", "purchase"))
        return e.withColumn("last_error", F.coalesce(F.max(F.when(F.col("event_type") == "error", F.unix_micros("ts"))).over(before), F.lit(-1))).where("event_type = 'purchase'").select("event_id", "last_error")

    @q("SELECT r_name, event_type FROM region, (SELECT DISTINCT event_type FROM events)")
    def cross_small(spark, sf_dir):
        return load(spark, sf_dir, "region").select("r_name").crossJoin(load(spark, sf_dir, "events").select("event_type").distinct())

    @q("SELECT n_name, s_name, s_acctbal FROM nation JOIN LATERAL (SELECT s_name, s_acctbal FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_name LIMIT 2) ON true")
    def lateral_top(spark, sf_dir):
        load(spark, sf_dir, "nation").createOrReplaceTempView("closeset_nation")
        load(spark, sf_dir, "supplier").createOrReplaceTempView("closeset_supplier")
        return spark.sql("SELECT n_name, s_name, s_acctbal FROM closeset_nation, LATERAL (SELECT s_name, s_acctbal FROM closeset_supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_name LIMIT 2)")

    # Aggregates

    @q(f"WITH {oracles.TRADE} SELECT n AS node_id, deg FROM deg")
    def agg_degree(spark, sf_dir):
        return graphs.trade(spark, sf_dir, "unit").edges.groupBy(F.col("src").alias("node_id")).agg(F.count(F.lit(1)).alias("deg"))

    @q(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(11_000)} SELECT i, u, j, min(d) AS d, arg_min(v, d*1000000000 + (v % 1000000000)) AS v FROM pr GROUP BY i, u, j")
    def agg_min_struct(spark, sf_dir):
        from closeset.queries import brands

        _, b = brands(spark, sf_dir, 3)
        return b.pairs.groupBy("i", "u", "j").agg(F.min(F.struct("d", "v")).alias("n")).select("i", "u", "j", "n.d", "n.v")

    @q("SELECT p_brand, count(DISTINCT l_partkey) AS parts FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
    def agg_distinct_parts(spark, sf_dir):
        line, part = load(spark, sf_dir, "lineitem").select("l_partkey"), load(spark, sf_dir, "part").select("p_partkey", "p_brand")
        return line.join(part, line["l_partkey"] == part["p_partkey"]).groupBy("p_brand").agg(F.count_distinct("l_partkey").alias("parts"))

    @q(f"SELECT DISTINCT keyword, true AS near FROM ({oracles.POSTINGS})")
    def approx_keyword_df(spark, sf_dir):
        """Whether the sketch of each keyword's nodes is within a tenth (and one) of their exact number."""
        from closeset.operators.keywords import build_postings

        rows = build_postings(graphs.trade(spark, sf_dir).nodes.where("kind = 'part'"))
        both = rows.groupBy("keyword").agg(F.approx_count_distinct("node_id", 0.02).alias("about"), F.count_distinct("node_id").alias("df"))
        return both.select("keyword", (F.abs(F.col("about") - F.col("df")) <= 1 + 0.1 * F.col("df")).alias("near"))

    @q()
    def approx_degree_stats(spark, sf_dir):
        """Degree quantiles of each kind of edge, from a sketch, and from a tenth of the nodes: what a planner looks at."""
        e = graphs.trade(spark, sf_dir, "unit").edges
        deg = e.groupBy("etype", "src").agg(F.count(F.lit(1)).alias("deg"))
        at = lambda df, name: df.groupBy("etype").agg(F.percentile_approx("deg", F.array(F.lit(0.5), F.lit(0.9), F.lit(1.0)), 1000).alias("q")).select(F.lit(name).alias("over"), "etype", "q")
        return at(deg, "all").unionByName(at(deg.sample(0.1, seed=1), "sample"))

    @q("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ROLLUP (p_brand, p_type)")
    def rollup_frequency(spark, sf_dir):
        return load(spark, sf_dir, "part").rollup("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"))

    @q("SELECT p_brand, p_type, grouping(p_brand)::INTEGER AS g1, grouping(p_type)::INTEGER AS g2, sum(p_size)::BIGINT AS size FROM part GROUP BY CUBE (p_brand, p_type)")
    def cube_brand_type(spark, sf_dir):
        return load(spark, sf_dir, "part").cube("p_brand", "p_type").agg(F.grouping("p_brand").cast("int").alias("g1"), F.grouping("p_type").cast("int").alias("g2"), F.sum("p_size").alias("size"))

    @q("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), (lang, source))")
    def gsets_lang_source(spark, sf_dir):
        return load(spark, sf_dir, "documents").groupingSets([["lang"], ["source"], ["lang", "source"]], "lang", "source").agg(F.count(F.lit(1)).alias("n"))

    @q("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
    def pivot_events(spark, sf_dir):
        kinds = ["click", "error", "purchase"]
        return load(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", kinds).agg(F.count(F.lit(1))).na.fill(0, kinds)

    # Windows

    @q(f"WITH {oracles.TRADE}, {oracles.content(2)}, {oracles.pairs(11_000)} SELECT i, u, j, v, d, n FROM (SELECT *, row_number() OVER (PARTITION BY i, u, j ORDER BY d, v)::INTEGER AS n FROM pr) WHERE n <= 3")
    def win_k_nearest(spark, sf_dir):
        from closeset.queries import brands

        near = Window.partitionBy("i", "u", "j").orderBy("d", "v")
        return brands(spark, sf_dir, 2)[1].pairs.withColumn("n", F.row_number().over(near)).where("n <= 3")

    @q("SELECT p_brand, n, rank() OVER (ORDER BY n DESC)::INTEGER AS r, dense_rank() OVER (ORDER BY n DESC)::INTEGER AS dr, ntile(4) OVER (ORDER BY n DESC, p_brand)::INTEGER AS band FROM (SELECT p_brand, count(*) AS n FROM part GROUP BY p_brand)")
    def win_rank_ties(spark, sf_dir):
        w = Window.orderBy(F.desc("n"))
        n = load(spark, sf_dir, "part").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))
        return n.select("p_brand", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.orderBy(F.desc("n"), "p_brand")).alias("band"))

    @q(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(11_000)}, x AS (SELECT row_number() OVER (ORDER BY weight, v1, v2, v3)::INTEGER AS rank, weight FROM ({oracles.exact(3)})) SELECT rank, weight, round(avg(weight) OVER (ORDER BY rank), 6) AS mean FROM x")
    def win_running_weight(spark, sf_dir):
        from closeset.operators import exact, measures
        from closeset.queries import brands

        _, b = brands(spark, sf_dir, 3)
        ranked = exact.rank(exact.enumerate_sets(b.content, b.pairs, 3), 3)
        return ranked.join(measures.average_weight_by_k(ranked), "rank").select("rank", "weight", F.col("avg_weight").alias("mean"))

    @q(f"WITH {oracles.JUDGED}, r AS (SELECT row_number() OVER (ORDER BY doc_id) AS rank, 8*{oracles.K}+doc_id AS node_id FROM labels), m AS (SELECT rank, avg(score) AS s FROM r JOIN jud USING (node_id) GROUP BY rank) SELECT rank::INTEGER AS rank, round(sum(s) OVER (ORDER BY rank)/rank, 6) AS precision FROM m WHERE rank <= 50")
    def win_precision(spark, sf_dir):
        """Running precision of the first fifty labelled documents, each an answer of one node."""
        from closeset.operators import measures
        from closeset.queries import judgements

        first = load(spark, sf_dir, "labels").select("doc_id").orderBy("doc_id").limit(50)
        some = first.withColumn("rank", F.row_number().over(Window.orderBy("doc_id")).cast("int")).select("rank", node_id("document", "doc_id").alias("node_id"))
        return measures.precision_nodes(some, judgements(spark, sf_dir))

    @q("SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS after, first_value(role) OVER (PARTITION BY conv_id ORDER BY turn) AS opened FROM conversations")
    def win_turn_edges(spark, sf_dir):
        w = Window.partitionBy("conv_id").orderBy("turn")
        return load(spark, sf_dir, "conversations").select("conv_id", "turn", F.lead("turn").over(w).alias("after"), F.first("role").over(w).alias("opened"))

    @q("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS in_day FROM events")
    def win_range_seconds(spark, sf_dir):
        w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)
        return load(spark, sf_dir, "events").withColumn("s", F.round(F.unix_micros("ts") / 1_000_000).cast("long")).select("event_id", F.count(F.lit(1)).over(w).alias("in_day"))

    # Sorts, limits, sets

    @q("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
    def topk_global(spark, sf_dir):
        return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")

    @q("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
    def topk_per_group(spark, sf_dir):
        w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
        return load(spark, sf_dir, "orders").withColumn("n", F.row_number().over(w)).where("n <= 2").select("o_custkey", "o_orderkey")

    @q("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice, p_partkey LIMIT 10 OFFSET 30")
    def offset_page(spark, sf_dir):
        return load(spark, sf_dir, "part").orderBy("p_retailprice", "p_partkey").offset(30).limit(10).select("p_partkey", "p_retailprice")

    @q(f"WITH {oracles.TURN} SELECT src, dst FROM tways UNION SELECT 14*{K}+event_id, 13*{K}+user_id FROM events")
    def set_union_edges(spark, sf_dir):
        e = load(spark, sf_dir, "events").select((F.lit(14 * K) + F.col("event_id")).alias("src"), (F.lit(13 * K) + F.col("user_id")).alias("dst"))
        return graphs.turn(spark, sf_dir).edges.select("src", "dst").union(e).distinct()

    @q("SELECT l_orderkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand = 'Brand#1' INTERSECT SELECT l_orderkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand = 'Brand#2'")
    def set_intersect_cover(spark, sf_dir):
        both = load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
        return both.where("p_brand = 'Brand#1'").select("l_orderkey").intersect(both.where("p_brand = 'Brand#2'").select("l_orderkey"))

    @q(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(11_000)}, {oracles.stars(3)} SELECT v1, v2, v3 FROM st EXCEPT ALL SELECT v1, v2, v3 FROM ({oracles.exact(3)})")
    def set_except_star_exact(spark, sf_dir):
        from closeset.operators import exact, star
        from closeset.queries import brands

        _, b = brands(spark, sf_dir, 3)
        return star.all_setwise(star.reach_content(b.content, b.pairs), 3).select("v1", "v2", "v3").exceptAll(exact.enumerate_sets(b.content, b.pairs, 3).select("v1", "v2", "v3"))

    # Scalar functions

    @q("SELECT doc_id, len([x for x in string_split_regex(lower(text), '\\s+') if x <> '']) AS n, concat_ws('-', substring(text, 1, 3), length(text)) AS tag FROM documents")
    def str_tokens(spark, sf_dir):
        return load(spark, sf_dir, "documents").select("doc_id", F.size(F.filter(F.split(F.lower("text"), "\\s+"), lambda x: x != "")).cast("long").alias("n"), F.concat_ws("-", F.substring("text", 1, 3), F.char_length("text").cast("string")).alias("tag"))

    @q("SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")
    def str_href(spark, sf_dir):
        return load(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("href"))

    @q("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
    def str_host(spark, sf_dir):
        return load(spark, sf_dir, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count(F.lit(1)).alias("n"))

    @q("SELECT year(o_orderdate)*100+month(o_orderdate) AS month, count(*) AS n FROM orders GROUP BY 1")
    def date_buckets(spark, sf_dir):
        return load(spark, sf_dir, "orders").groupBy((F.year("o_orderdate").cast("long") * 100 + F.month("o_orderdate")).alias("month")).agg(F.count(F.lit(1)).alias("n"))

    @q("SELECT l_partkey AS part, count(*) AS deg, round(1000*log2(1+count(*)))::BIGINT AS w, ceil(sqrt(count(*)))::BIGINT AS root FROM lineitem GROUP BY l_partkey")
    def math_log_weight(spark, sf_dir):
        """The weight of each part's degree, which is its number of lines."""
        deg = load(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(F.count(F.lit(1)).alias("deg"))
        return deg.select("part", "deg", F.round(1000 * F.log2(1 + F.col("deg"))).cast("long").alias("w"), F.ceil(F.sqrt("deg")).cast("long").alias("root"))

    @q("SELECT vec_id, round(1000*sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])))::BIGINT AS norm FROM embeddings")
    def math_l2_int(spark, sf_dir):
        v = load(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
        return v.select("vec_id", F.round(1000 * F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, y: s + y * y))).cast("long").alias("norm"))

    @q("SELECT conv_id, list_sort(list(DISTINCT role)) AS roles, count(*) AS n FROM conversations GROUP BY conv_id")
    def arr_node_sets(spark, sf_dir):
        return load(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_set("role")).alias("roles"), F.count(F.lit(1)).alias("n"))

    @q(f"WITH {oracles.TURN}, {oracles.turn_content(['user', 'assistant', 'ther'])}, {oracles.turn_pairs(2)}, {oracles.stars(3)}, {oracles.turn_weighted()} SELECT rank, max_pair <= 2000 AS close FROM tw")
    def arr_forall_pairs(spark, sf_dir):
        from closeset.operators import star
        from closeset.queries import turns

        g, t = turns(spark, sf_dir)
        top = star.topk_setwise(star.reach_content(t.content, t.pairs), 3, 20)
        v = top.select("rank", F.array("v1", "v2", "v3").alias("nodes"), F.explode(columns.all_pairs(F.array("v1", "v2", "v3"))).alias("p"))
        near = t.pairs.groupBy(F.col("u").alias("x"), F.col("v").alias("y")).agg(F.min("d").alias("d"))
        key = F.concat_ws("-", F.least("p.a", "p.b"), F.greatest("p.a", "p.b"))
        known = v.join(near, (F.least("p.a", "p.b") == F.col("x")) & (F.greatest("p.a", "p.b") == F.col("y"))).groupBy("rank").agg(F.map_from_entries(F.collect_set(F.struct(key, "d"))).alias("known"))
        return top.join(known, "rank", "left").select("rank", columns.is_close(F.array("v1", "v2", "v3"), F.coalesce("known", F.create_map().cast("map<string,bigint>")), 2000).alias("close"))

    @q("SELECT p_partkey, p_brand AS brand, p_size::VARCHAR AS size FROM part")
    def map_attrs(spark, sf_dir):
        p = load(spark, sf_dir, "part").select("p_partkey", F.create_map(F.lit("brand"), "p_brand", F.lit("size"), F.col("p_size").cast("string")).alias("attrs"))
        return p.select("p_partkey", F.element_at("attrs", "brand").alias("brand"), F.element_at("attrs", "size").alias("size"))

    @q("SELECT event_type, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events GROUP BY event_type")
    def json_props(spark, sf_dir):
        return load(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k bigint")["k"]).alias("k"))

    # Streams

    @q("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
    def st_tumbling(spark, sf_dir):
        return stream.run_once(stream.tumbling(stream.events(spark, sf_dir)), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")

    @q("SELECT date_trunc('day', ts) - to_days(i::INTEGER) AS start, event_type, count(*) AS n FROM events, range(2) t(i) GROUP BY ALL")
    def st_sliding(spark, sf_dir):
        return stream.run_once(stream.sliding(stream.events(spark, sf_dir)), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")

    @q("""WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g)
        SELECT user_id, epoch_us(min(ts)) AS start_us, epoch_us(max(ts) + INTERVAL 6 HOUR) AS end_us, count(*) AS n FROM s GROUP BY user_id, k""")
    def st_session(spark, sf_dir):
        return stream.run_once(stream.sessions(stream.events(spark, sf_dir)), "complete").select("user_id", F.unix_micros("start").alias("start_us"), F.unix_micros("end").alias("end_us"), "n")

    @q("SELECT epoch_us(date_trunc('day', ts)) AS start_us, event_type, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE GROUP BY 1, 2")
    def st_watermark(spark, sf_dir):
        """Days that the watermark has closed."""
        return stream.run_once(stream.tumbling(stream.events(spark, sf_dir)), "append").select(F.unix_micros("start").alias("start_us"), "event_type", "n")

    @q("SELECT event_id, event_type FROM events")
    def st_dedup(spark, sf_dir):
        e = stream.events(spark, sf_dir)
        return stream.run_once(stream.deduplicated(e.unionByName(stream.events(spark, sf_dir)))).select("event_id", "event_type")

    close = "abs(epoch_us(a.ts)-epoch_us(b.ts)) <= 21600000000 AND abs(epoch_us(a.ts)-epoch_us(c.ts)) <= 21600000000 AND abs(epoch_us(b.ts)-epoch_us(c.ts)) <= 21600000000"
    triples = f"SELECT a.user_id, a.event_id AS v1, b.event_id AS v2, c.event_id AS v3, greatest(epoch_us(a.ts), epoch_us(b.ts), epoch_us(c.ts))-least(epoch_us(a.ts), epoch_us(b.ts), epoch_us(c.ts)) AS span_us FROM events a JOIN events b USING (user_id) JOIN events c USING (user_id) WHERE a.event_type='error' AND b.event_type='click' AND c.event_type='purchase' AND {close}"

    @q(triples)
    def st_close_sets(spark, sf_dir):
        return stream.run_once(stream.close_sets(stream.events(spark, sf_dir), ("error", "click", "purchase"), 21_600_000_000))

    @q(triples)
    def temporal_close_sets(spark, sf_dir):
        return stream.close_sets_batch(load(spark, sf_dir, "events"), ("error", "click", "purchase"), 21_600_000_000)

    @q("SELECT a.user_id, a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error' AND b.event_type = 'purchase'")
    def st_join(spark, sf_dir):
        return stream.run_once(stream.interval_join(stream.events(spark, sf_dir), "error", "purchase", "1 HOUR"))

    # User-defined functions

    @q("SELECT conv_id, turn, list_sort(list_distinct([x for x in string_split_regex(lower(text), '\\s+') if x <> ''])) AS words FROM conversations")
    def udf_tokenize(spark, sf_dir):
        return load(spark, sf_dir, "conversations").select("conv_id", "turn", columns.tokenize_udf()("text").alias("words"))

    @q("SELECT toxic, round(avg(quality::DOUBLE), 6) AS mean FROM labels GROUP BY toxic")
    def udaf_mean_score(spark, sf_dir):
        return load(spark, sf_dir, "labels").groupBy("toxic").agg(columns.mean_score_udaf()(F.col("quality").cast("double")).alias("mean"))

    @q(f"WITH {oracles.TRADE}, {oracles.content(3)}, {oracles.pairs(10_500)} SELECT v1, v2, v3, weight FROM ({oracles.exact(3)})")
    def udtf_close_sets(spark, sf_dir):
        """A row for each node of the first keyword, with the pairs among the nodes around it: no row holds all pairs."""
        from closeset.queries import brands

        columns.register(spark)
        pairs = brands(spark, sf_dir, 3, 10_500)[1].pairs
        first = pairs.where("i = 1")
        around = first.select("u", F.col("j").alias("i"), F.col("v").alias("x"))
        inner = pairs.where("i = 2 and j = 3").select("i", F.col("u").alias("x"), "j", F.col("v").alias("y"), "d")
        both = inner.join(around, ["i", "x"]).join(around.select("u", F.col("i").alias("j"), F.col("x").alias("y")), ["u", "j", "y"])
        near = both.select(F.col("u").alias("v0"), "i", F.col("x").alias("u"), "j", F.col("y").alias("v"), "d").unionByName(first.select(F.col("u").alias("v0"), "i", "u", "j", "v", "d"))
        near.groupBy("v0").agg(F.collect_list(F.struct("i", "u", "j", "v", "d")).alias("p")).createOrReplaceTempView("closeset_pairs")
        return spark.sql("SELECT t.* FROM closeset_pairs, LATERAL close_sets_3(p, 10500) t")

    @q("SELECT c_custkey AS id, i::INTEGER AS space_id, p::INTEGER AS pos, CASE WHEN p < i + 1 THEN v[p] ELSE -1 END AS fixed, CASE WHEN p = i + 1 THEN v[p]::VARCHAR ELSE '' END AS banned FROM (SELECT c_custkey, [c_custkey, c_nationkey::BIGINT, length(c_name)] AS v FROM customer), range(3) s(i), range(1, 4) t(p)")
    def udtf_split_space(spark, sf_dir):
        """The spaces that are left after each row of a table, taken as an answer of three nodes."""
        columns.register(spark)
        load(spark, sf_dir, "customer").selectExpr("c_custkey AS id", "array(c_custkey, cast(c_nationkey AS long), cast(length(c_name) AS long)) AS answer").createOrReplaceTempView("closeset_answers")
        return spark.sql("SELECT id, space_id, pos, coalesce(fixed, -1L) AS fixed, array_join(cast(banned AS array<string>), ',') AS banned FROM closeset_answers, LATERAL split_space(answer)")
