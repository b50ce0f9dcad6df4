"""Registered queries against their SQL twins on the smallest tables; CLOSESET_ALL=1 runs all of them."""

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from closeset.queries import ORACLES, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = "trade_weights web_edges doc_edges dir_edges content_conjunction dist_half_ball dist_directed paths_turn exact_l3 exact_topk_bounded best_star star_topk_50 star_loop_star split_subspaces dedupe_node_sets community_members tree_nodes_turn diameter_by_method precision_nodes report_rollup range_price_band asof_last_error lateral_top cube_brand_type arr_forall_pairs st_tumbling st_session st_close_sets st_join udtf_close_sets star_loop_pair star_loop_pair_turns community_loop precision_by_method vec_edges win_precision st_watermark work_by_keywords top50_by_keywords worked_example".split()
NAMES = sorted(ORACLES) if os.environ.get("CLOSESET_ALL") else SOME


def plain(x):
    if hasattr(x, "tolist"):
        x = x.tolist()
    if isinstance(x, list):
        return tuple(map(plain, x))
    if x is None or x is pd.NA or x != x:
        return None
    if isinstance(x, float):  # pandas turns whole numbers with nulls into floats
        return int(x) if x == int(x) else round(x, 6)
    return x


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, sf, duck, name):
    got, want = QUERIES[name](spark, sf).toPandas(), duck.execute(ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    flat = lambda df: sorted((repr([plain(x) for x in r]) for r in df[sorted(df.columns)].astype(object).itertuples(index=False)))
    assert flat(got) == flat(want)


def test_entry(spark):
    assert entry.entry(spark).count() == 10


def test_golden_counts(spark, sf):
    """Close and star sets of four brands at three radii on the smallest tables."""
    from closeset.operators import exact, star
    from closeset.queries import brands

    _, q = brands(spark, sf, 4, 11_000)
    for r, stars, close in ((10_000, 100, 0), (10_500, 310, 9), (11_000, 467, 26)):
        pairs = q.pairs.where(f"d <= {r}")
        assert star.all_setwise(star.reach_content(q.content, pairs), 4).count() == stars
        assert exact.enumerate_sets(q.content, pairs, 4).count() == close


def test_plans(spark, sf):
    """No product of node sets; group limits before the sort; filters reach the scan."""
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in text(QUERIES["exact_l3"](spark, sf))
    assert "NestedLoop" not in text(QUERIES["star_all"](spark, sf))
    assert "WindowGroupLimit" in text(QUERIES["star_topk_50"](spark, sf))
    scan = text(QUERIES["scan_prune"](spark, sf))
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual(l_shipdate" in scan and "l_tax" not in scan


def test_streams_drop_what_is_late(spark, tmp_path):
    """Triples of one user within 60 s; an event behind the watermark is dropped."""
    from closeset.streaming.stream import close_sets

    schema = "event_id long, ts timestamp, user_id long, event_type string"
    first = [(1, 0, 7, "a"), (2, 30, 7, "b"), (3, 70, 7, "c"), (4, 40, 7, "c"), (5, 5000, 7, "a")]
    late = [(6, 10, 7, "c"), (7, 5010, 7, "b"), (8, 5020, 7, "c")]
    from pyspark.sql import functions as F

    for n, batch in enumerate((first, late)):
        df = spark.createDataFrame(batch, "event_id long, s long, user_id long, event_type string")
        df.select("event_id", F.timestamp_seconds(F.col("s") + 1_000_000).alias("ts"), "user_id", "event_type").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = spark.readStream.schema(schema).parquet(str(tmp_path / "in"))
        out = close_sets(stream, ("a", "b", "c"), 60_000_000)
        out.writeStream.format("parquet").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start(str(tmp_path / "out")).awaitTermination()
    got = sorted((r["v1"], r["v2"], r["v3"], r["span_us"]) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert got == [(1, 2, 4, 40_000_000), (5, 7, 8, 20_000_000)]


def test_incremental_postings_and_answers(spark, sf, tmp_path):
    """Postings that come in three batches: after each, the answers are those of a search over all that came so far."""
    from closeset import graphs
    from closeset.operators.distance import content_distances, content_pairs
    from closeset.operators.exact import enumerate_sets
    from closeset.operators.keywords import build_postings, content_nodes, search
    from closeset.plans.stages import cut
    from closeset.streaming.stream import append_postings, refresh_answers

    g = graphs.trade(spark, sf)
    parts = g.nodes.where("kind = 'part'")
    terms = ["brand#1", "brand#2"]
    dist = cut(content_distances(cut(g.edges, "edges"), search(parts, terms), 11_000), "dist")
    read = lambda name, df: spark.readStream.schema(df.schema).parquet(str(tmp_path / name))
    for n in range(3):
        parts.where(f"key % 3 = {n}").coalesce(1).write.mode("append").parquet(str(tmp_path / "nodes"))
        append_postings(read("nodes", parts), str(tmp_path / "post")).awaitTermination()
        kept = spark.read.parquet(str(tmp_path / "post" / f"batch={n}"))
        kept.coalesce(1).write.mode("append").parquet(str(tmp_path / "kept"))
        refresh_answers(read("kept", kept), dist, terms, 11_000, str(tmp_path / "fresh")).awaitTermination()
        known = build_postings(parts.where(f"key % 3 <= {n}"))
        content = content_nodes(known, terms)
        want = {tuple(r) for r in enumerate_sets(content, content_pairs(content, dist, 11_000), 2).collect()}
        got = {tuple(r) for r in spark.read.parquet(str(tmp_path / "fresh" / "answers" / f"batch={n}")).collect()}
        assert got == want and (n < 2 or len(got) > 5)
    assert spark.read.parquet(str(tmp_path / "post")).drop("batch").exceptAll(build_postings(parts)).count() == 0


def test_popular_lines_are_hubs_without_pairs(spark, tmp_path):
    """A line that 200 documents share: one node, 200 ties, and no cap."""
    from closeset import graphs

    rows = [(i, "a line that all of them share\n" + ("and one that two share only\n" if i < 2 else "") + f"text {i}") for i in range(200)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    edges = graphs.doc(spark, str(tmp_path)).edges
    assert edges.count() == 2 * (200 + 2) and {r["w"] for r in edges.select("w").distinct().collect()} == {500, 3822}


def test_vectors_in_tiles(spark):
    """All pairs within the distance, over several blocks, against plain differences."""
    import numpy as np

    from closeset.graphs import near_vectors

    x = np.random.default_rng(4).normal(size=(90, 5))
    got = {tuple(r) for r in near_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, x array<double>"), 1500, block=20).collect()}
    far = lambda a, b: round(1000 * float(np.sqrt(((x[a] - x[b]) ** 2).sum())))
    assert got == {(a, b, far(a, b)) for a in range(90) for b in range(a + 1, 90) if far(a, b) <= 1500}


def test_stored_index_prunes(spark, sf):
    """Words reach the scan of the postings; bands beyond the radius are not read; it is built once."""
    from closeset.queries import trade_index

    g = trade_index(spark, sf)
    assert trade_index(spark, sf).index is g.index
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(keyword" in text(g.index.content(["brand#1", "brand#2"]))
    assert "(band" in text(g.index.within(5000)).split("PartitionFilters")[1][:80]
    assert g.index.within(5000).agg({"d": "max"}).first()[0] <= 5000 < g.index.within(12_000).agg({"d": "max"}).first()[0]
