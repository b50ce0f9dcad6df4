"""Edges made where a search goes, against the whole graph; searches over them store no index."""

import duckdb
import pytest
from pyspark.sql import functions as F

from closeset import graphs, queries
from closeset.operators import distance, keywords
from closeset.plans.stages import cut
from tests.test_queries import TABLES, plain

NEAR = ["split_subspaces", "outer_exact_vs_star", "community_topk", "community_loop", "star_loop_pair"]


@pytest.mark.parametrize("r", [8_000, 11_000, 16_000])
def test_same_distances_and_edges(spark, sf, r):
    """Half balls, balls and edges are those of the graph with all its edges."""
    g, x = graphs.trade(spark, sf), graphs.trade_relations(spark, sf)
    edges, content = cut(g.edges, "edges"), cut(keywords.search(g.nodes, ["Brand#1+economy"]), "content")
    rows = lambda df, *c: sorted(map(tuple, df.select(*c).collect()))
    assert rows(x.between(content, r), "src", "dst", "d") == rows(distance.content_distances(edges, content, r), "src", "dst", "d")
    ball = distance.bounded_index(edges, content, r)
    assert rows(x.index(content, r)[0], *ball.columns) == rows(ball, *ball.columns)
    least = ball.groupBy(F.col("dst").alias("src")).agg(F.min("d").alias("d"))
    used = edges.join(least, "src").where(f"d + w <= {r}").select("src", "dst", "w")
    assert {*rows(used, "src", "dst", "w")} <= {*rows(x.edges(content, r), "src", "dst", "w")} <= {*rows(edges, "src", "dst", "w")}


def test_degrees(spark, tmp_path):
    """Repeated lines count once, missing keys for their order, orders without lines for their customer."""
    t = {
        "region": ([(0, "r")], "r_regionkey int, r_name string"),
        "nation": ([(0, "n", 0)], "n_nationkey int, n_name string, n_regionkey int"),
        "customer": ([(1, "c", 0, "m")], "c_custkey long, c_name string, c_nationkey int, c_mktsegment string"),
        "supplier": ([(1, "s", 0)], "s_suppkey long, s_name string, s_nationkey int"),
        "part": ([(1, "a b", "Brand#1", "t"), (2, "c d", "Brand#2", "t")], "p_partkey long, p_name string, p_brand string, p_type string"),
        "orders": ([(1, 1, "x"), (2, 1, "x")], "o_orderkey long, o_custkey long, o_orderpriority string"),
        "lineitem": ([(1, 1, 1), (1, 1, 1), (1, 2, 1), (3, 1, None), (3, None, None)], "l_orderkey long, l_partkey long, l_suppkey long"),
    }
    for name, (rows, schema) in t.items():
        spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / f"{name}.parquet"))
    _, pairs = graphs._trade_tables(spark, str(tmp_path), False)
    want = graphs.degrees(graphs._union(pairs)).where("node_id is not null")
    rows = lambda df: sorted((r["node_id"], r["deg"]) for r in df.collect())
    assert rows(graphs.trade_relations(spark, str(tmp_path)).deg) == rows(want)


@pytest.mark.parametrize("name", NEAR)
def test_no_stored_index(spark, sf, name, monkeypatch):
    """Same rows as the SQL without the balls of all parts, which no disk holds at sixty times the tables."""
    monkeypatch.setattr(queries.index, "stored", lambda *a, **b: pytest.fail("an index of all parts was asked for"))
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got, want = queries.QUERIES[name](spark, sf).toPandas(), con.execute(queries.ORACLES[name]).df() if name in queries.ORACLES else None
    flat = lambda df: sorted(repr([plain(x) for x in r]) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))
    assert len(got) if want is None else flat(got) == flat(want)
