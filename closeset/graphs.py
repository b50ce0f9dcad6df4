"""Graphs over the given tables. Every builder returns nodes and edges as plans; nothing is computed until used."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from closeset.model import KINDS, SPAN, Graph, node_id
from closeset.plans.stages import passing
from closeset.relations import Relation, Relations
from closeset.sources.tables import load

UNIT = 1000
#: Ids of all kinds of node lie below this.
WIDE = 20 * SPAN
#: Lines beyond so many are counted in PASSES by order, one after another, so that their shuffles do not lie side by side.
LINES, PASSES = 4_000_000, 6


def _nodes(df: DataFrame, kind: str, key: str, *words) -> DataFrame:
    text = F.concat_ws(" ", *[F.col(w) if isinstance(w, str) else w for w in words]) if words else F.lit("")
    return df.select(node_id(kind, key).alias("node_id"), F.lit(kind).alias("kind"), F.col(key).cast("long").alias("key"), text.alias("text"))


def member_key(group: Column, member: Column) -> Column:
    """A key of a member of a group: group * 1000 + member up to member 999; each further thousand lies beyond all ids below
    it, so that no two members ever share a key (an id over 64 bits is an error)."""
    return group.cast("long") * 1000 + F.pmod(member.cast("long"), F.lit(1000)) + F.floor(member / 1000).cast("long") * F.lit(WIDE)


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def degrees(pairs: DataFrame) -> DataFrame:
    """node_id, deg over undirected pairs(a, b), each listed once."""
    return pairs.select(F.explode(F.array("a", "b")).alias("node_id")).groupBy("node_id").agg(F.count(F.lit(1)).alias("deg"))


def both_ways(pairs: DataFrame) -> DataFrame:
    """edges from pairs(a, b, w, etype); of parallel edges the lightest stays."""
    two = pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w", "etype").unionByName(pairs.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w", "etype"))
    return two.where("src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w"), F.min("etype").alias("etype"))


def weighted(pairs: DataFrame, weight: str) -> DataFrame:
    """pairs(a, b, etype[, column]) with w: 'unit', 'log_degree', or the name of a column."""
    if weight == "unit":
        return pairs.withColumn("w", F.lit(UNIT).cast("long"))
    if weight != "log_degree":
        return pairs.withColumn("w", F.col(weight).cast("long"))
    deg = degrees(pairs)
    out = pairs.join(deg.select(F.col("node_id").alias("a"), F.col("deg").alias("da")), "a").join(deg.select(F.col("node_id").alias("b"), F.col("deg").alias("db")), "b")
    return out.withColumn("w", F.round(UNIT * F.log2(F.lit(1) + F.greatest("da", "db"))).cast("long")).drop("da", "db")


def _trade_tables(spark: SparkSession, sf_dir: str, lineitems: bool) -> tuple[list[DataFrame], list[DataFrame]]:
    t = {n: load(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    nodes = [
        _nodes(t["region"], "region", "r_regionkey", "r_name"),
        _nodes(t["nation"], "nation", "n_nationkey", "n_name"),
        _nodes(t["customer"], "customer", "c_custkey", "c_name", "c_mktsegment"),
        _nodes(t["supplier"], "supplier", "s_suppkey", "s_name"),
        _nodes(t["part"], "part", "p_partkey", "p_name", "p_brand", "p_type"),
        _nodes(t["orders"], "order", "o_orderkey", "o_orderpriority"),
    ]
    tie = lambda df, ka, a, kb, b, name: df.select(node_id(ka, a).alias("a"), node_id(kb, b).alias("b"), F.lit(name).alias("etype"))
    pairs = [
        tie(t["orders"], "customer", "o_custkey", "order", "o_orderkey", "customer_order"),
        tie(t["customer"], "customer", "c_custkey", "nation", "c_nationkey", "customer_nation"),
        tie(t["supplier"], "supplier", "s_suppkey", "nation", "s_nationkey", "supplier_nation"),
        tie(t["nation"], "nation", "n_nationkey", "region", "n_regionkey", "nation_region"),
    ]
    line = t["lineitem"]
    if lineitems:  # a line has no key of its own: its key is the first of a numbering by content
        content = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
        line = line.withColumn("key", member_key(F.col("l_orderkey"), F.row_number().over(content)))
        nodes.append(_nodes(line, "lineitem", "key"))
        pairs += [tie(line, "lineitem", "key", "order", "l_orderkey", "line_order"), tie(line, "lineitem", "key", "part", "l_partkey", "line_part"), tie(line, "lineitem", "key", "supplier", "l_suppkey", "line_supplier")]
    else:
        pairs += [tie(line, "order", "l_orderkey", "part", "l_partkey", "order_part").distinct(), tie(line, "order", "l_orderkey", "supplier", "l_suppkey", "order_supplier").distinct()]
    return nodes, pairs


def trade(spark: SparkSession, sf_dir: str, weight: str = "log_degree", lineitems: bool = False) -> Graph:
    """The relational tables: tuples are nodes, references are edges; lines are edges, or nodes if asked for."""
    nodes, pairs = _trade_tables(spark, sf_dir, lineitems)
    return Graph(_union(nodes), both_ways(weighted(_union(pairs), weight)))


def trade_relations(spark: SparkSession, sf_dir: str) -> Relations:
    """trade() for searches of a few nodes in large tables: edges are made where a search goes. Degrees are counted over the
    distinct pairs of an order, which a shuffle of the lines by order brings together."""
    nodes, _ = _trade_tables(spark, sf_dir, False)
    line = load(spark, sf_dir, "lineitem").select(node_id("order", "l_orderkey").alias("order"), node_id("part", "l_partkey").alias("part"), node_id("supplier", "l_suppkey").alias("supplier"))
    one = lambda name, ka, a, kb, b: Relation(load(spark, sf_dir, name).select(node_id(ka, a).alias("a"), node_id(kb, b).alias("b")), ka, kb)
    own = [
        one("orders", "customer", "o_custkey", "order", "o_orderkey"),
        one("customer", "customer", "c_custkey", "nation", "c_nationkey"),
        one("supplier", "supplier", "s_suppkey", "nation", "s_nationkey"),
        one("nation", "nation", "n_nationkey", "region", "n_regionkey"),
    ]
    absent = [F.coalesce("part", F.lit(-1)), F.coalesce("supplier", F.lit(-2))]  # a missing key counts for its order
    ends = lambda p: p.select(F.explode(F.array("a", "b")).alias("node_id"))
    count = lambda n: n.where("node_id > 0").groupBy("node_id").agg(F.count(F.lit(1)).alias("deg"))
    of_lines = lambda some: some.repartition("order").select(F.col("order").alias("a"), F.explode(F.array(*absent)).alias("b")).distinct()
    with passing(spark) as keep:
        if line.count() <= LINES:
            deg, whole = [count(ends(x)) for x in (of_lines(line), *(x.pairs for x in own))], []
        else:  # a pass has all edges of its orders, so their degrees are whole and are not shuffled again
            deg, whole, (customer_order, *rest) = [], [], own
            for n in range(PASSES):
                mine = lambda df, order: df.where(F.pmod(F.xxhash64(order), F.lit(PASSES)) == n)  # noqa: B023, E731
                with passing(spark) as stay:
                    ids = ends(of_lines(mine(line, "order"))).unionByName(mine(customer_order.pairs, "b").select(F.col("b").alias("node_id")))
                    some = stay(count(ids), "counts")
                of_order = F.expr(f"node_id div {SPAN} = {KINDS['order']}")
                whole.append(some.where(of_order))
                deg.append(some.where(~of_order))
            deg += [count(customer_order.pairs.select(F.col("a").alias("node_id"))), *(count(ends(x.pairs)) for x in rest)]
        deg = keep(_union([_union(deg).groupBy("node_id").agg(F.sum("deg").alias("deg")), *whole]), "degrees")
    lines = [Relation(line.select(F.col("order").alias("a"), F.col(k).alias("b")), "order", k) for k in ("part", "supplier")]
    return Relations(_union(nodes), own + lines, deg)


def directed(spark: SparkSession, sf_dir: str) -> Graph:
    """The relational tables with direction: a reference costs 1000, its reverse log2(1 + references to the target)."""
    nodes, pairs = _trade_tables(spark, sf_dir, False)
    refs = _union([p if k != 0 else p.select(F.col("b").alias("a"), F.col("a").alias("b"), "etype") for k, p in enumerate(pairs)])  # orders refer to customers
    into = refs.groupBy(F.col("b").alias("t")).agg(F.count(F.lit(1)).alias("n"))
    back = refs.join(into, refs["b"] == into["t"]).select(F.col("b").alias("src"), F.col("a").alias("dst"), F.round(UNIT * F.log2(F.lit(1) + F.col("n"))).cast("long").alias("w"), "etype")
    there = refs.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(UNIT).cast("long").alias("w"), "etype")
    return Graph(_union(nodes), there.unionByName(back).groupBy("src", "dst").agg(F.min("w").alias("w"), F.min("etype").alias("etype")))


def web(spark: SparkSession, sf_dir: str, weight: str = "unit") -> Graph:
    """Pages, their hosts, and link targets (host and address; links are relative, so targets are nodes of their own)."""
    pages = load(spark, sf_dir, "pages")
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    p = pages.select("page_id", host.alias("host"), F.regexp_extract("html", "<title>([^<]*)", 1).alias("title"), F.posexplode_outer(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("pos", "href"))
    hosts = pages.select("page_id", host.alias("host")).groupBy("host").agg(F.min("page_id").alias("key"))
    links = p.where("href is not null").groupBy("host", "href").agg(F.min(member_key(F.col("page_id"), F.col("pos"))).alias("key"))
    page_host = pages.select("page_id", host.alias("host")).join(hosts, "host").select(node_id("page", "page_id").alias("a"), node_id("host", "key").alias("b"), F.lit("page_host").alias("etype"))
    page_link = p.join(links, ["host", "href"]).select(node_id("page", "page_id").alias("a"), node_id("link", "key").alias("b"), F.lit("page_link").alias("etype")).distinct()
    nodes = _union([_nodes(pages.select("page_id", F.regexp_extract("html", "<title>([^<]*)", 1).alias("title")), "page", "page_id", "title"), _nodes(hosts, "host", "key", "host"), _nodes(links, "link", "key", "href")])
    return Graph(nodes, both_ways(weighted(page_host.unionByName(page_link), weight)))


def shared_lines(docs: DataFrame, least: int = 20) -> DataFrame:
    """doc_id, key, n: which documents have a line of at least `least` characters that n >= 2 documents have; key is the
    line's, from where it first stands."""
    at = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("pos", "line")).where(F.char_length("line") >= least)
    lines = at.groupBy("doc_id", "line").agg(F.min("pos").alias("pos"))
    held = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n"), F.min(member_key(F.col("doc_id"), F.col("pos"))).alias("key")).where("n > 1")
    return lines.join(held, "line").select("doc_id", "key", "n")


def doc(spark: SparkSession, sf_dir: str, weight: str = "popularity") -> Graph:
    """Documents and the lines that several of them share: a line that n documents share is 500 * log2(n) away from each
    ('popularity'; 'unit' is half a unit for all). Lines are nodes, so that one of a third of all documents takes no pairs."""
    docs = load(spark, sf_dir, "documents")
    ties = shared_lines(docs)
    w = F.lit(UNIT // 2).cast("long") if weight == "unit" else F.round(UNIT // 2 * F.log2("n")).cast("long")
    pairs = ties.select(node_id("document", "doc_id").alias("a"), node_id("line", "key").alias("b"), F.lit("line").alias("etype"), w.alias("w"))
    nodes = _nodes(docs, "document", "doc_id", "text").unionByName(_nodes(ties.select("key").distinct(), "line", "key"))
    return Graph(nodes, both_ways(pairs))


def turn_key(conv: Column, turn: Column) -> Column:
    return member_key(conv, turn)


def turn(spark: SparkSession, sf_dir: str) -> Graph:
    """Turns of conversations, tied to the next turn: paths, where distance is the difference of turns."""
    t = load(spark, sf_dir, "conversations").withColumn("key", turn_key(F.col("conv_id"), F.col("turn")))
    after = F.lead("key").over(Window.partitionBy("conv_id").orderBy("turn"))
    pairs = t.select(node_id("turn", "key").alias("a"), node_id("turn", after).alias("b"), F.lit("next").alias("etype")).where("b is not null")
    return Graph(_nodes(t, "turn", "key", "role", "text"), both_ways(weighted(pairs, "unit")))


def event(spark: SparkSession, sf_dir: str, weight: str = "unit") -> Graph:
    """Users and their events."""
    e = load(spark, sf_dir, "events")
    pairs = e.select(node_id("event", "event_id").alias("a"), node_id("user", "user_id").alias("b"), F.lit("of_user").alias("etype"))
    return Graph(_nodes(e, "event", "event_id", "event_type").unionByName(_nodes(e.select("user_id").distinct(), "user", "user_id")), both_ways(weighted(pairs, weight)))


def near_vectors(v: DataFrame, tau: int, block: int = 2048) -> DataFrame:
    """a < b, l2 of v(id, x) whose Euclidean distance is at most tau thousandths, as rounded to thousandths.

    All vectors are compared, in tiles of two blocks of rows by matrix products: where vectors fill all directions alike, no
    exact filter spares any pair at useful distances, so this is for sets of which half the square is affordable.
    """
    blocks = max(1, -(-v.count() // block))
    own = v.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    dealt = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.select(F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "x")

    def near(key, pdf):
        i, j = int(key[0]), int(key[1])
        left, right = (pdf[pdf["own"] == k] for k in (i, j))
        if not len(left) or not len(right):
            return pd.DataFrame({"a": [], "b": [], "l2": []})
        x, y = (np.array(p["x"].tolist(), np.float64) for p in (left, right))
        p, q = left["id"].to_numpy(), right["id"].to_numpy()
        d2 = (x * x).sum(axis=1)[:, None] - 2 * x @ y.T + (y * y).sum(axis=1)[None, :]
        r, c = np.nonzero((d2 <= ((tau + 1) / UNIT) ** 2) & ((p[:, None] < q[None, :]) if i == j else (p[:, None] != q[None, :])))
        l2 = np.rint(UNIT * np.sqrt(((x[r] - y[c]) ** 2).sum(axis=1))).astype(np.int64)
        ok = l2 <= tau
        return pd.DataFrame({"a": np.minimum(p[r], q[c])[ok], "b": np.maximum(p[r], q[c])[ok], "l2": l2[ok]})

    return dealt.groupBy("i", "j").applyInPandas(near, "a long, b long, l2 long")


def vec(spark: SparkSession, sf_dir: str, tau: int = 1150) -> Graph:
    """Vectors, tied where their Euclidean distance is at most tau thousandths."""
    v = load(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"), "label")
    close = near_vectors(v.select(F.col("vec_id").alias("id"), "x"), tau)
    pairs = close.select(node_id("vector", "a").alias("a"), node_id("vector", "b").alias("b"), "l2", F.lit("near").alias("etype"))
    return Graph(_nodes(v, "vector", "vec_id", F.concat(F.lit("label"), F.col("label").cast("string"))), both_ways(weighted(pairs, "l2")))


def from_pairs(spark: SparkSession, pairs: list[tuple[int, int, int]], texts: dict[int, str]) -> Graph:
    """A graph given in memory, for examples."""
    nodes = spark.createDataFrame([(n, "node", n, t) for n, t in texts.items()], "node_id long, kind string, key long, text string")
    return Graph(nodes, both_ways(spark.createDataFrame([(a, b, w, "edge") for a, b, w in pairs], "a long, b long, w long, etype string")))


__all__ = ["SPAN", "Graph", "trade", "trade_relations", "directed", "web", "doc", "turn", "event", "vec", "from_pairs", "both_ways", "weighted", "degrees", "shared_lines"]
