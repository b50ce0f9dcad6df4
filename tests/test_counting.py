"""Answers counted without listing them, against the lists."""

import duckdb
import numpy as np
import pytest

from closeset import queries, workloads
from closeset.operators import counting, exact, star
from closeset.plans.stages import cut, passing
from tests.test_queries import TABLES, plain


@pytest.mark.parametrize("l", [2, 3, 4, 5])
def test_counts_are_those_of_the_lists(spark, l):  # noqa: E741
    """Star and close sets of a random graph in which nodes hold several keywords."""
    rng = np.random.default_rng(l)
    content = [(p, v) for v in range(12) for p in range(1, l + 1) if rng.random() < 0.5]
    near = {(a, b) for a in range(12) for b in range(a, 12) if a == b or rng.random() < 0.6}
    pairs = [(i, u, j, v, abs(u - v)) for i, u in content for j, v in content if i != j and ((u, v) in near or (v, u) in near)]
    c = spark.createDataFrame(content, "pos int, node_id long")
    p = spark.createDataFrame(pairs, "i int, u long, j int, v long, d long")
    want = star.all_setwise(star.reach_content(c, p), l).count(), exact.enumerate_sets(c, p, l).count()
    assert counting.star_and_close_sets(c, p, l) == want and want[0] > 20


@pytest.mark.parametrize("l", [2, 3, 4])
def test_communities_are_counted(spark, l):  # noqa: E741
    """Answers that any of many overlapping centres reaches, each once."""
    rng = np.random.default_rng(10 + l)
    rows = [(0, c, p, v, 0) for c in range(15) for p in range(1, l + 1) for v in range(7) if rng.random() < 0.5]
    reach = spark.createDataFrame(rows, "ci int, c long, pos int, v long, d long")
    assert counting.communities(reach, l) == star.all_setwise(reach, l).count()


def test_a_hub_is_counted_not_listed(spark):
    """300 nodes a keyword about one centre: 8.1 thousand million answers."""
    reach = spark.range(300).selectExpr("0 as ci", "cast(7 as long) as c", "explode(array(1, 2, 3, 4)) as pos", "id as v", "cast(0 as long) as d")
    assert counting.communities(reach, 4) == 300**4


def test_tables_of_a_search_go(spark):
    """What is cut inside is deleted, what is kept stays."""
    with passing(spark) as keep:
        some = cut(spark.range(5), "some")
        stays = keep(some.selectExpr("id + 1 AS id"), "stays")
        path = some.inputFiles()[0]
    assert stays.count() == 5
    with pytest.raises(Exception, match="(?i)not.exist|no such file|not_found"):
        spark.read.parquet(path).count()


@pytest.mark.parametrize("name", ["work_by_frequency", "work_by_keywords_dense"])
def test_sweeps_store_no_index(spark, sf, name, monkeypatch):
    """Same rows as the SQL, without the balls of all parts and without listing answers."""
    monkeypatch.setattr(queries.index, "stored", lambda *a, **b: pytest.fail("an index of all parts was asked for"))
    monkeypatch.setattr(workloads.star, "all_setwise", lambda *a, **b: pytest.fail("all answers were listed"))
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got, want = queries.QUERIES[name](spark, sf).toPandas(), con.execute(queries.ORACLES[name]).df()
    flat = lambda df: sorted(repr([plain(x) for x in r]) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))
    assert flat(got) == flat(want)


def test_second_graph_lists_no_answers(spark, sf, monkeypatch):
    """Communities about a popular line are counted, since no list of them ends."""
    monkeypatch.setattr(workloads.star, "all_setwise", lambda *a, **b: pytest.fail("all answers were listed"))
    monkeypatch.setattr("closeset.operators.community.all_setwise", lambda *a, **b: pytest.fail("all communities were listed"))
    got = queries.QUERIES["work_second_graph"](spark, sf).toPandas()
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(queries.ORACLES["work_second_graph"]).df()
    flat = lambda df: sorted(repr([plain(x) for x in r]) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))
    assert flat(got) == flat(want)


def test_radii_are_counted_together(spark):
    """Each radius gives what its own pairs give, also one without any answer."""
    rng = np.random.default_rng(7)
    content = [(p, v) for v in range(12) for p in range(1, 4) if rng.random() < 0.5]
    d = {(a, b): int(rng.integers(1, 9)) for a in range(12) for b in range(a + 1, 12)}
    at = lambda a, b: 0 if a == b else d[min(a, b), max(a, b)]
    c = spark.createDataFrame(content, "pos int, node_id long")
    p = spark.createDataFrame([(i, u, j, v, at(u, v)) for i, u in content for j, v in content if i != j], "i int, u long, j int, v long, d long")
    reach = spark.createDataFrame([(0, x, i, u, at(x, u)) for x in range(12) for i, u in content], "ci int, c long, pos int, v long, d long")
    radii = (-1, 3, 5, 8)
    want = {r: counting.star_and_close_sets(c, p.where(f"d <= {r}"), 3) for r in radii}
    assert counting.star_and_close_by_radius(c, p, 3, radii) == want and want[-1] == (0, 0) < want[3] < want[8]
    want = {r: counting.communities(reach.where(f"d <= {r}"), 3) for r in radii}
    assert counting.communities_by_radius(reach, 3, radii) == want and want[-1] == 0 < want[3] < want[8]


def test_second_graph_stores_no_index(spark, sf, monkeypatch):
    """No table of all words and of the balls of all documents is written, and one search serves all radii."""
    monkeypatch.setattr(queries.index, "stored", lambda *a, **b: pytest.fail("a stored index was asked for"))
    asked = []
    monkeypatch.setattr(counting, "star_and_close_by_radius", lambda c, p, l, radii: asked.append(radii) or dict.fromkeys(radii, (0, 0)))
    monkeypatch.setattr(counting, "communities_by_radius", lambda reach, l, radii: asked.append(radii) or dict.fromkeys(radii, 0))
    assert queries.QUERIES["work_second_graph"](spark, sf).count() == 16
    assert asked == [list(workloads.SECOND_RADII)] * 2
