"""Vectors, pages, archives and the pipeline."""

import hashlib

import duckdb
import numpy as np
import pandas as pd
import pytest

from closeset.llm import ann, queries, url_filter, warc


def test_ann_recall(spark, sf):
    table = spark.read.parquet(f"{sf}/embeddings.parquet")
    asked = table.where("vec_id % 10 = 0")
    got, want = ann.nearest(table, asked).toPandas(), ann.exact_nearest(table, asked)
    assert len(got) == len(want)
    a, b = (set(zip(x["query_id"], x["vec_id"])) for x in (got, want))
    assert len(a & b) >= 0.9 * len(b)


def test_ann_recall_over_parts(spark, monkeypatch):
    monkeypatch.setattr(ann, "PART", 100)
    monkeypatch.setattr(ann, "BLOCK", 64)
    monkeypatch.setattr(ann, "ASKS", 8)
    rng = np.random.default_rng(1)
    centres = rng.normal(size=(20, 16))
    x = centres[rng.integers(0, 20, 3000)] + 0.4 * rng.normal(size=(3000, 16))
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    asked = table.where("vec_id % 50 = 0")
    got, want = ann.nearest(table, asked).toPandas(), ann.exact_nearest(table, asked)
    a, b = (set(zip(y["query_id"], y["vec_id"])) for y in (got, want))
    assert len(a & b) >= 0.9 * len(b)
    score = {(q, v): s for q, v, s in zip(want["query_id"], want["vec_id"], want["score"])}
    assert all(abs(score[q, v] - s) < 1e-12 for q, v, s in zip(got["query_id"], got["vec_id"], got["score"]) if (q, v) in score)


def test_ann_tiles_lose_nothing(spark, monkeypatch):
    """All parts probed, blocks of rows and of queries: the exact answer."""
    monkeypatch.setattr(ann, "PART", 60)
    monkeypatch.setattr(ann, "BLOCK", 16)
    monkeypatch.setattr(ann, "ASKS", 5)
    rng = np.random.default_rng(2)
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.normal(size=(500, 8)))], "vec_id long, embedding array<float>")
    asked = table.where("vec_id % 3 = 0")
    got, want = ann.nearest(table, asked, cover=1.1).toPandas(), ann.exact_nearest(table, asked)
    key = lambda df: sorted(zip(df["query_id"], df["rank"], df["vec_id"]))
    assert key(got) == key(want)


def test_ann_odd(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [1.0, 0.0]), (4, [0.0, 0.0]), (5, None), (6, [float("nan"), 1.0]), (7, [None, 1.0]), (8, [float("inf"), 1.0]), (9, [0.0, 1.0]), (9, [0.0, 1.0]), (None, [1.0, 1.0]), (10, [1.0]), (11, [1.0, 2.0, 3.0])]
    table = spark.createDataFrame([(*r, 5) for r in rows], "vec_id long, embedding array<float>, rank int")
    got = [(r["query_id"], r["rank"], r["vec_id"]) for r in ann.nearest(table, table, k=2).orderBy("query_id", "rank").collect()]
    assert got == [(1, 1, 2), (1, 2, 3), (2, 1, 1), (2, 2, 3), (3, 1, 1), (3, 2, 2), (9, 1, 1), (9, 2, 2)]
    assert ann.nearest(table.limit(0), table.limit(0)).collect() == []
    hot = spark.createDataFrame([(i, [1.0, 2.0]) for i in range(500)] + [(1000, [3.0, 1.0])], "vec_id long, embedding array<float>")
    top = ann.nearest(hot, hot.where("vec_id = 1000 or vec_id = 3"), k=10).orderBy("query_id", "rank").collect()
    assert [r["vec_id"] for r in top] == [0, 1, 2, 4, 5, 6, 7, 8, 9, 10, *range(10)]


def duck(sf):
    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracles(spark, sf, name):
    got, want = queries.QUERIES[name](spark, sf).toPandas(), duck(sf).execute(queries.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)

    def none(x):
        if x is None or x is pd.NA or x != x:
            return None
        if isinstance(x, float):  # pandas turns whole numbers with nulls into floats
            return int(x) if x == int(x) else round(x, 6)
        return x

    flat = lambda df: sorted(repr([none(x) for x in r]) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))
    assert flat(got) == flat(want)


def test_url_rules(spark):
    urls = ["http://a.example.net/en/1", "http://a.example.net/fr/1", "https://X.EXAMPLE.COM/de/?q", "http://b.org/fr/", "http://borg/fr/", "http://casino.example.org/x", "http://z.example.org/x", None, "nothing", "http://net/", "http://net?x/", "http://evilexample.net/en/"]
    pages = spark.createDataFrame([(i, u, None, "r", "v") for i, u in enumerate(urls)], "page_id long, url string, html string, rule string, verdict string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.filter_urls(pages).collect()}
    assert got[0] == ("a.example.net", "/en/1", "example.net/en/", "allow") and got[1][2:] == ("net/", "block")
    assert got[2] == ("x.example.com", "/de/", "example.com/de/", "block") and got[3][2:] == ("org/fr/", "allow")
    assert got[4][2:] == got[5][2:] == (None, "allow") and got[6][2:] == (None, "allow")
    assert got[7] == got[8] == ("", "", None, "allow") and got[9][2:] == ("net/", "block") and got[10][:3] == ("net", "", None)
    assert got[11][2:] == ("net/", "block")
    assert url_filter.filter_urls(pages.limit(0)).collect() == []


LINKED = [
    *((i, f"http://pusher.test/{i}", '<a href="http://bad.net/">') for i in range(4)),
    (10, "http://bad.net/", '<a href="//victim.test/a">'),
    (11, "http://victim.test/", ""),
    *((20 + i, f"http://bad.net/{i}", "") for i in range(10)),
    (40, "http://ring.test/", '<a href="http://pusher.test/"><a href="http://PUSHER.test/x">'),
    (50, "http://friend.test/", '<a href="http://bad.net/"><a href="http://good.org/fr/">'),
    (51, "http://good.org/fr/", '<a href="http://friend.test/">'),
    (52, "http://sub.pusher.test/", '<a href="/local">'),
]


def host_masses(rows):
    """The rounds by hand, in whole numbers."""
    import re
    from collections import Counter, defaultdict

    pages, edges = defaultdict(list), Counter()
    for _, url, html in rows:
        m = re.search("://([^/?#]*)([^?#]*)", url or "")
        host, path = (m[1].lower(), m[2]) if m else ("", "")
        if host:
            fits = [(len(r), v) for v, r in url_filter.RULES if (host == r.partition("/")[0] or host.endswith("." + r.partition("/")[0])) and path.startswith("/" + r.partition("/")[2])]
            pages[host].append(max(fits)[1] if fits else None)
        for to in {x.lower() for x in re.findall("href=[\"']?(?:https?:)?//([^/?#\\s\"'<>]+)", html or "")}:
            if host and to != host:
                edges[host, to] += 1
    for h in {*pages, *(x for _, x in edges)}:
        if h.count(".") >= 2:
            edges[h.partition(".")[2], h] += 1
    out = []
    for verdict, graph in (("allow", edges), ("block", Counter({(b, a): w for (a, b), w in edges.items()}))):
        total = Counter()
        for (a, _), w in graph.items():
            total[a] += w
        seeds = Counter({h: v.count(verdict) * url_filter.UNIT for h, v in pages.items()})
        now = +seeds
        for _ in range(url_filter.ROUNDS):
            moved = Counter(seeds)
            for (a, b), w in graph.items():
                moved[b] += now[a] // (2 * total[a]) * w
            now = +moved
        out.append(now)
    return {h: (len(v), out[0][h], out[1][h]) for h, v in pages.items()}


def test_distrust_runs_against_links(spark):
    """A host whose pages all link to a blocked host is blocked; one that blocked hosts link to is not; trust helps."""
    rows = spark.createDataFrame(LINKED, "page_id long, url string, html string")
    got = {r["host"]: r for r in url_filter.judge_hosts(rows).collect()}
    assert {h: (r["n_pages"], r["trust"], r["distrust"]) for h, r in got.items()} == host_masses(LINKED)
    assert {h for h, r in got.items() if r["blocked"]} == {h for h, (n, good, bad) in host_masses(LINKED).items() if 2 * bad > n * url_filter.UNIT + good} == {"bad.net", "pusher.test", "ring.test", "friend.test"}
    assert got["victim.test"]["distrust"] == 0 and got["friend.test"]["trust"] > 0
    verdicts = {r["page_id"]: (r["rule"], r["verdict"]) for r in url_filter.filter_urls(rows).collect()}
    assert verdicts[0] == (None, "block") and verdicts[11] == (None, "allow") and verdicts[10] == ("net/", "block")
    # without links only the rules block: propagation changes the pages that lead there
    bare = {r["page_id"]: r["verdict"] for r in url_filter.filter_urls(spark.createDataFrame([(i, u, None) for i, u, _ in LINKED], "page_id long, url string, html string")).collect()}
    assert {i for i in bare if bare[i] != verdicts[i][1]} == {0, 1, 2, 3, 40, 50}


def test_masses_of_a_random_web(spark):
    rng = np.random.default_rng(9)
    hosts = [f"{a}{'.' if a else ''}h{i}.{t}" for i, t in enumerate(["net", "org", "com", "test"] * 6) for a in ("", "www")]
    rows = [(i, f"http://{hosts[rng.integers(48)]}/{rng.choice(['fr/', 'x/'])}", "".join(f'<a href="//{hosts[j]}/">' for j in rng.integers(0, 48, 5))) for i in range(300)]
    rows += [(900 + i, "http://hub.test/", "".join(f"<a href=//{h}>" for h in hosts)) for i in range(150)] + [(2, None, None), (3, "", "<a href=//h0.net>"), (4, "http://x.test/", "y" * 3_000_000 + "<a href=//h0.net>")] * 2
    got = {r["host"]: (r["n_pages"], r["trust"], r["distrust"]) for r in url_filter.judge_hosts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == host_masses(rows)


def test_warc(spark, sf, tmp_path):
    pages = spark.read.parquet(f"{sf}/pages.parquet").limit(20).toPandas()
    body = pages["html"][0]
    rows = [(int(i), u, h) for i, u, h in pages.itertuples(index=False)]
    rows += [(900, None, None), (901, "a b\n", "x" * 50), (902, "u", "x" * 50), (903, "u", body), (904, "u", ""), (903, "u", body), (None, "v", "y" * 200)]
    big = "".join(chr(32 + (i * i * 7919 + i) % 8000) for i in range(7_000_000))  # over 16 MiB of bytes
    rows.append((905, "z", big))
    path = f"file://{tmp_path}/warc"
    warc.write_warc(spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, payload string"), path)
    for split in (1 << 22, 40_000):
        got = warc.read_warc(spark, path, split, payload=True).collect()
        assert len(got) == len(rows)
        first = min(i for i, _, h in rows if h == body)
        for r in got:
            want = next(h or "" for i, _, h in rows if i == r["page_id"]).encode()
            assert (r["payload_bytes"], r["payload_digest"]) == (len(want), hashlib.sha256(want).hexdigest())
            again = r["page_id"] == 903
            assert (r["record_type"], r["refers_to"]) == (("revisit", first) if again else ("response", None))
            assert again or r["payload"] == want
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []


def test_warc_is_a_stream_of_gzip_members(spark, tmp_path):
    import gzip

    warc.write_warc(spark.createDataFrame([(1, "u", "abc"), (2, "v", "d" * 300)], "page_id long, url string, html string").coalesce(1), f"file://{tmp_path}/w")
    raw = b"".join(gzip.decompress(p.read_bytes()) for p in sorted((tmp_path / "w").glob("part-*")))
    assert raw.count(b"WARC/1.1\r\n") == 2 and raw.count(b"WARC-Type: response") == 2


def test_warc_many_repeated_digests(spark, tmp_path, monkeypatch):
    """More repeated digests than are broadcast, one of them of half of all rows."""
    monkeypatch.setattr(warc, "FEW", 3)
    rows = [(i, "u", "h" * 150) for i in range(60, 120)] + [(i, None, f"{i % 20:03d}" * 50) for i in range(60)] + [(i, "v", "short") for i in (500, 501)]
    path = f"file://{tmp_path}/w"
    warc.write_warc(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3), path)
    got = {r["page_id"]: (r["record_type"], r["refers_to"]) for r in warc.read_warc(spark, path).collect()}
    want = {i: ("response", None) if i in (60, 500, 501) or i < 20 else ("revisit", 60 if i >= 60 else i % 20) for i, _, _ in rows}
    assert got == want


def test_warc_broken_records(spark, tmp_path):
    """Members with a broken or foreign header give no row and end no task."""
    import gzip

    good = warc.record_bytes(7, "u", b"payload", hashlib.sha256(b"payload").hexdigest(), None)
    broken = [good.replace(b"WARC-Type: response\r\n", b""), good.replace(b"WARC-Type: response", b"WARC-Type: warcinfo"), good.replace(b"WARC/1.1", b"WARC/nine"), good[:-6], b"WARC/1.1\r\nno colon\r\n\r\n", b"WARC/1.1", b"WARC/1.1\r\nWARC-Type: \xff\xfe\r\n\r\n", good.replace(b"<urn:page:7>", b"<urn:page:x>")]
    (tmp_path / "a").mkdir()
    (tmp_path / "a" / "x.warc.gz").write_bytes(b"".join(map(gzip.compress, [*broken, good, b"other", *broken])) + b"\x1f\x8b\x08 not a member")
    assert [r["page_id"] for r in warc.read_warc(spark, f"file://{tmp_path}/a").collect()] == [7]


def test_pipeline(spark, sf):
    """Each stage against a plain form of its rule, on what the stage before it kept."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus_pipeline.materialize(stage(spark, docs, sf), name)
        assert out.columns == docs.columns and out.exceptAll(docs).count() == 0
        held[name] = (docs, out)
        docs = out
    from tests.llm.test_documents import base_counts, brute_components

    before, after = held["quality_rules"]
    kept = {r["doc_id"] for r in after.collect()}
    for r in before.collect():
        n, _, _, _, again = base_counts(r["text"])
        assert not (r["doc_id"] in kept and (n < 50 or 100 * again > 50 * n))
    before, after = held["near_dedup"]
    groups = brute_components([(r["doc_id"], r["text"]) for r in before.collect()], 5, 80)
    assert {r["doc_id"] for r in after.collect()} == {i for i, (_, c) in groups.items() if i == c}
    packed = corpus_pipeline.run(spark, sf).toPandas()
    assert set(packed["doc_id"]) == {r["doc_id"] for r in after.collect()}


def test_pipeline_of_odd_tables(spark, tmp_path):
    """Nulls in every column, empty, blank, very long and repeated texts, extra columns of clashing names; and no rows at all."""
    import corpus_pipeline

    prose = lambda seed, n=120: " ".join(f"{'abcdefgh'[(i * seed) % 8]}word{(i * i + seed) % 97}" for i in range(n)) + "."
    rows = [(i, prose(i), "en", "s", 700) for i in range(1, 40)]
    rows += [(50, None, None, None, None), (51, "", "en", "s", 0), (52, " \t\n", "en", None, 3), (53, prose(3), None, None, None), (53, prose(3), None, None, None), (None, prose(41), "en", "s", 5)]
    rows += [(54, "\n".join(prose(k, 40) for k in range(700)), "en", "s", 9), (55, "中文 " * 80, "zh", "s", 9), (3, prose(3), "en", "s", 700)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, g string, __c string, uid long, key long, chunk long, component_id long"
    docs = spark.createDataFrame([(*r, True, "g", "c", 1, 2, 3, 4) for r in rows], schema)
    for table in (docs, docs.limit(0)):
        path = str(tmp_path / f"t{table.count()}")
        table.write.parquet(f"{path}/documents.parquet")
        now = spark.read.parquet(f"{path}/documents.parquet")
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = corpus_pipeline.materialize(stage(spark, now, path), name)
            assert out.columns == docs.columns and out.exceptAll(now).count() == 0
            now = out
        packed = corpus_pipeline.run(spark, path).toPandas()
        assert set(packed["doc_id"].dropna()) == {r["doc_id"] for r in now.collect() if r["doc_id"] is not None}
        if table is docs:
            left = [r["doc_id"] for r in now.collect()]
            assert not {50, 51, 52, 53} & set(left) and len(left) > 20 and packed.groupby("sequence_id")["length"].sum().max() <= 2048
        else:
            assert len(packed) == 0
