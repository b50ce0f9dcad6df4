"""Operators on documents against brute force, and on awkward tables."""

import collections
import re
import zlib

import numpy as np
import pandas as pd
from closeset import _tokenizer_assets
import pytest

from closeset.llm import knn_quality, langid, minhash, packing, quality_rules, sp_codec

BPE = _tokenizer_assets.path("byte_bpe_50k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
SCHEMA = "doc_id long, text string, lang string, source string, kept string, shard long, __c string, key string, language string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls everywhere, empty, blank, very long and repeated texts, a repeated row, columns with clashing names."""
    long = " ".join(f"word{i % 977} of the {i}" for i in range(30_000))
    base = " ".join(f"w{i}" for i in range(80))
    rows = [(1, None, None, None), (2, "", "en", "a"), (3, " \t\n\x0b\x0c\r", "en", "a"), (4, long, "en", "a"), (5, base, "fr", None), (5, base, "fr", None), (6, base, None, "b"), (7, base + " more", "fr", "b"), (None, "no id at all", "en", "a"), (8, "É x " * 60, "fr", "b"), (9, "a" * 50_000, "en", "a"), (10, "x", "en", "a"), (11, "中文 \U0001f600 ▁ <|endoftext|>", None, None)]
    return spark.createDataFrame([(*r, "k", 1, "c", "y", "l", 3) for r in rows], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return (text or "").encode().split()


def brute_components(table, k, percent):
    sets = {}
    for i, t in table:
        w = words((t or "").encode().lower().decode()) if t else []
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize(("k", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates(docs, k, percent):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.near_duplicates(docs, k, percent).collect()}
    assert got == brute_components([(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()], k, percent)


def test_near_duplicates_of_a_family(spark, monkeypatch):
    """A base, many edited copies that mostly link only through it or not at all, and exact copies of one of them."""
    monkeypatch.setattr(minhash, "FEW", 4)
    monkeypatch.setattr(minhash, "BLOCK", 16)
    rng = np.random.default_rng(1)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(120):
        w = list(base)
        for p in rng.choice(150, int(rng.integers(0, 12)), replace=False):
            w[p] = f"x{rng.integers(1000)}"
        rows.append((i, " ".join(w)))
    rows += [(200 + i, rows[7][1].upper()) for i in range(60)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()}
    assert got == brute_components(rows, 3, 85)


def test_near_duplicates_odd(odd, empty):
    rows = minhash.near_duplicates(odd, 3, 85).collect()
    assert len(rows) == odd.count() and minhash.near_duplicates(empty).collect() == []
    of = {r["doc_id"]: (r["component_id"], r["kept"]) for r in rows}
    assert of[1] == (1, True) and of[2] == (2, True) and of[3] == (3, True) and of[None] == (None, True)
    assert of[5] == (5, True) and of[6] == (5, False) and of[7] == (5, False)
    kept = minhash.drop_near_duplicates(odd, 3, 85)
    assert kept.columns == odd.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 2, 3, 4, 5, 5, 8, 9, 10, 11]


def test_components_of_a_path(spark):
    from closeset.llm.components import components

    edges = [(i, i + 1) for i in range(40)] + [(100, 101), (101, 100), (7, 7), (None, 3)]
    got = dict(components(spark.createDataFrame(edges, "u long, v long")).collect())
    assert got == {i: 0 for i in range(41)} | {100: 100, 101: 100}


def base_counts(text):
    w = re.findall("[^\x20\x09-\x0d]+", text or "")
    grams = list(zip(w, w[1:], w[2:]))
    often = collections.Counter(grams)
    covered = {p for i, g in enumerate(grams) if often[g] > 1 for p in (i, i + 1, i + 2)}
    lines = [x for x in (text or "").split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    return len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered)


def test_quality_counts(docs, odd, empty):
    for table in (docs, odd):
        texts = collections.Counter((r["doc_id"], *base_counts(r["text"])) for r in table.select("doc_id", "text").collect())
        got = quality_rules.quality(table).collect()
        assert collections.Counter(tuple(r[:6]) for r in got) == texts
        for r in got:
            assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
            assert not (r["base_failed"] and r["kept"])
    assert quality_rules.quality(empty).collect() == []
    assert quality_rules.keep_good(odd).columns == odd.columns


def test_quality_finds_planted_outliers(spark):
    """Two groups of other habits; a few texts of symbols in each are found, the rest stay."""
    rng = np.random.default_rng(2)
    rows, bad = [], set()
    for i in range(900):
        lang = "en" if i % 3 else "de"
        w = ["x" * int(rng.integers(2, 8 if lang == "en" else 14)) + str(rng.integers(10**6)) for _ in range(120)]
        if i % 60 == 7:
            bad.add(i)
            w = [x + "###" for x in w]
        rows.append((i, " ".join(w), lang, "s"))
    got = quality_rules.quality(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()
    assert {r["doc_id"] for r in got if not r["kept"]} == bad


def test_estimate_against_numpy(spark):
    """Concentration steps by hand: the nearest share of a group has the moments that the plan finds."""
    rng = np.random.default_rng(4)
    x = np.rint(rng.normal(0, 600, (400, quality_rules.P))).astype(int)
    x[:60] += 9000
    base = spark.createDataFrame([("g", *map(int, r)) for r in x], "g string, " + ", ".join(f"q{j} long" for j in range(quality_rules.P)))
    p = quality_rules.estimate(base).first()
    centre = np.array([p[f"m{j}"] for j in range(quality_rules.P)])
    assert np.abs(centre - x[60:].mean(axis=0)).max() < 120
    lower = np.array([[p[f"l{j}_{k}"] if k <= j else 0 for k in range(quality_rules.P)] for j in range(quality_rules.P)])
    d = np.sqrt((np.linalg.solve(lower, (x - centre).T) ** 2).sum(axis=0))
    assert d[:60].min() > 2 * np.median(d[60:])


def test_language(docs, odd, empty, spark):
    got = langid.identify_documents(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["language"] == r["lang"] for r in got) >= 0.97 * len(got) and sum(r["kept"] for r in got) >= 0.97 * len(got)
    rows = {r["doc_id"]: r for r in langid.identify_documents(odd).collect()}
    assert langid.identify_documents(odd).count() == odd.count() and langid.identify_documents(empty).collect() == []
    assert rows[1]["language"] == rows[2]["language"] == rows[3]["language"] == "und" and not rows[1]["kept"]
    kept = langid.keep_identified(odd)
    assert kept.columns == odd.columns and {1, 2, 3} & {r["doc_id"] for r in kept.collect()} == set()


def test_language_priors_by_hand(spark):
    rows = spark.createDataFrame([("a.de", "de", [1.0, 0.0]), ("a.de", "de", [1.0, 0.0]), ("b.de", "de", [0.0, 1.0])], "h string, s string, p array<double>")
    got = {r["h"]: r["prior"] for r in langid.host_priors(rows, 2).collect()}
    top = np.array([2 + 1, 1 + 1]) / 5
    mid = (np.array([2, 1]) + langid.SUFFIX_PSEUDO * top) / (3 + langid.SUFFIX_PSEUDO)
    assert np.allclose(got["a.de"], (np.array([2, 0]) + langid.HOST_PSEUDO * mid) / (2 + langid.HOST_PSEUDO))
    assert np.allclose(got["b.de"], (np.array([0, 1]) + langid.HOST_PSEUDO * mid) / (1 + langid.HOST_PSEUDO))


def test_posteriors_by_hand(docs, spark):
    """Text, declaration and smoothed host priors, fused in plain numbers for every document."""
    model = langid.train(docs, "text", "lang")
    langs, n = model["langs"], len(model["langs"])
    rows = docs.select("doc_id", "text", "lang", "source").collect()

    def evidence(text):
        text = (text or "").encode()
        fold = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b > 127 else 32 for b in text)
        ll, letters = np.zeros(n + 1), sum(b != 32 for b in fold)
        for k in range(len(fold) - 2):
            if fold[k] != 32 and fold[k + 1] != 32:
                t = (fold[k] << 16) | (fold[k + 1] << 8) | fold[k + 2]
                ll += model["table"][((t * 2654435761) & 0xFFFFFFFF) >> 17]
        # the last two bytes of a text make trigrams with the spaces that follow it
        for k in (len(fold) - 2, len(fold) - 1):
            if 0 <= k and fold[k] != 32 and k + 1 < len(fold) and fold[k + 1] != 32:
                t = (fold[k] << 16) | (fold[k + 1] << 8) | 32
                ll += model["table"][((t * 2654435761) & 0xFFFFFFFF) >> 17]
        return letters, fold, ll

    from closeset.llm.common import hash_words

    some = [r for r in rows if r["text"] and len(r["text"]) < 1500][:60]
    seen = spark.createDataFrame([tuple(r) for r in some], "doc_id long, text string, lang string, source string")
    lls = {}
    for r in some:
        letters, fold, ll = evidence(r["text"])
        for w in fold.split():
            raw = np.frombuffer(w, np.uint8)
            ll = ll + model["table"][langid.BUCKETS + int(hash_words(raw, np.array([0]), np.array([len(w)]))[0]) % langid.BUCKETS]
        lls[r["doc_id"]] = np.round(langid.TEMPER * ll.astype(float), 6)
    soft = lambda x: np.exp(x - x.max()) / np.exp(x - x.max()).sum()
    sums = collections.defaultdict(lambda: np.zeros(n))
    for r in some:
        p = np.round(soft(lls[r["doc_id"]][:n]) * 1e6) / 1e6
        sums[r["source"] or ""] += p
        sums[None] += p
    base = (sums[None] + 1) / (sums[None] + 1).sum()
    above = (sums[None] + langid.SUFFIX_PSEUDO * base) / (sums[None].sum() + langid.SUFFIX_PSEUDO)
    out = langid.identify(seen, model, "text", "lang", None, seen["source"])
    for r in out.collect():
        got, mine = r["__lid"], lls[r["doc_id"]]
        assert mine[:n].max() > mine[n]
        own = sums[r["source"] or ""]
        prior = (own + langid.HOST_PSEUDO * above) / (own.sum() + langid.HOST_PSEUDO)
        said = np.where(np.array(langs) == r["lang"], np.log(langid.DECLARED), np.log((1 - langid.DECLARED) / (n - 1))) if r["lang"] in langs else np.zeros(n)
        post = soft(mine[:n] + np.log(prior) + said)
        assert got["language"] == langs[int(post.argmax())] and abs(got["posterior"] - post.max()) < 2e-4


def test_many_languages_and_noise(spark, monkeypatch):
    """Seventy languages are told apart; beyond the most that have a class, texts are of another language, not of one of
    them; signs that no language has are noise, whatever was declared."""
    rng = np.random.default_rng(6)
    letters = np.array(list("abcdefghijklmnopqrstuvwxyz"))

    def texts(lang, count):
        own = np.random.default_rng(lang)
        vocabulary = ["".join(own.choice(letters[own.permutation(26)[:9]], int(own.integers(2, 8)))) for _ in range(60)]
        return [" ".join(rng.choice(vocabulary, 50)) for _ in range(count)]

    rows = [(k, t, f"l{k:02d}", None) for k in range(70) for t in texts(k, 12 if k < 60 else 8)]
    rows = [(i, t, lang, s) for i, (_, t, lang, s) in enumerate(rows)]
    noise = ["".join(rng.choice([chr(c) for c in range(0x4E00, 0x4E00 + 20_000)], 400)) for _ in range(3)]
    asked = [(10_000 + k, t, None, None) for k in range(70) for t in texts(k, 1)] + [(20_000 + i, t, "l01", None) for i, t in enumerate(noise)]
    docs, new = (spark.createDataFrame(x, "doc_id long, text string, lang string, source string") for x in (rows, asked))
    told = lambda model: {r["doc_id"]: r["__lid"] for r in langid.identify(new, model, "text", "lang").collect()}
    got = told(langid.train(docs, "text", "lang"))
    assert sum(got[10_000 + k]["language"] == f"l{k:02d}" for k in range(70)) >= 68
    assert all(got[20_000 + i]["language"] == "und" and not got[20_000 + i]["accepted"] for i in range(3))
    monkeypatch.setattr(langid, "LANGUAGES", 60)
    model = langid.train(docs, "text", "lang")
    assert model["langs"] == [f"l{k:02d}" for k in range(60)] + ["other"]
    got = told(model)
    assert sum(got[10_000 + k]["language"] == ("other" if k >= 60 else f"l{k:02d}") for k in range(70)) >= 66


def test_training_does_not_hang_on_tasks(docs):
    """The same model however rows are dealt out; repeats of a text count once."""
    one, many = (langid.train(x, "text", "lang") for x in (docs.coalesce(1), docs.union(docs).repartition(7)))
    assert one["langs"] == many["langs"] and np.array_equal(one["table"], many["table"])


def test_pages_language(spark):
    """Half of the pages without their markup language get the one that was taken away; odd pages are judged too."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    from pyspark.sql import functions as F

    told = {r["page_id"]: r["declared"] for r in langid.page_rows(pages).collect()}
    bare = F.when(F.col("page_id") % 2 == 0, F.regexp_replace("html", "<html[^>]*>", "<html>")).otherwise(F.col("html"))
    got = {r["page_id"]: r for r in langid.identify_pages(pages.withColumn("html", bare)).collect()}
    asked = [i for i in got if i % 2 == 0 and told[i]]
    assert len(got) == pages.count() and len(asked) > 50
    assert sum(got[i]["language"] == told[i] for i in asked) >= 0.95 * len(asked)
    rows = [(1, None, None), (2, "http://x.de/a", "<html lang=de><p>ein wort"), (2, "nothing", ""), (None, "http://y.fr", "<html lang=fr>" + "un mot " * 100_000), (3, "http://x.de/a", "<html lang=de><p>ein wort")]
    odd = spark.createDataFrame([(*r, "t", "d") for r in rows], "page_id long, url string, html string, text string, declared string")
    got = langid.identify_pages(odd).collect()
    assert len(got) == 5 and [r["language"] for r in got if r["page_id"] == 1] == ["und"] and not next(r["kept"] for r in got if r["page_id"] == 1)
    assert langid.identify_pages(odd.limit(0)).collect() == []


def test_packing(docs, odd, empty):
    from tokenizers import Tokenizer

    encoder = Tokenizer.from_file(BPE)
    encoder.encode_special_tokens = True
    for table, capacity in ((docs, 2048), (odd, 2048), (docs, 100)):
        got = packing.pack(table, BPE, capacity).toPandas()
        want = collections.Counter()
        for r in table.select("doc_id", "text").collect():
            ids = np.array([*encoder.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
            for p, (s, n) in enumerate(packing.cut(len(ids), capacity)):
                assert n == capacity or p == 0
                want[r["doc_id"], p, s, n, zlib.crc32(ids[s : s + n].tobytes())] += 1
        rows = [(None if pd.isna(d) else int(d), *map(int, x)) for d, *x in got[["doc_id", "piece", "start", "length", "ids_crc32"]].itertuples(index=False)]
        assert collections.Counter(rows) == want
        got = got.sort_values(["sequence_id", "offset"])
        by = got.groupby("sequence_id")["length"]
        assert (by.cumsum() - got["length"] == got["offset"]).all() and by.sum().max() <= capacity
        assert got["sequence_id"].nunique() <= -(-got["length"].sum() // capacity) * 1.02 + 1
    assert packing.pack(empty, BPE).collect() == []


def test_packing_over_shards(spark):
    """Hot sizes, several shards, a last round over their weakest bins: every item once, no bin too full."""
    rng = np.random.default_rng(5)
    sizes = [700] * 400 + [int(x) for x in rng.integers(1, 2047, 800)]
    items = spark.createDataFrame(list(enumerate(sizes)), "uid long, length long")
    got = packing.pack_lengths(items, shard=150).toPandas()
    assert sorted(got["uid"]) == list(range(len(sizes)))
    got["length"] = [sizes[u] for u in got["uid"]]
    assert got.groupby(["shard", "bin"])["length"].sum().max() <= 2048


def test_evolution_beats_best_fit():
    """Lengths for which best-fit of falling lengths needs one sequence more than the optimum."""
    for size, capacity, optimum in (([6, 6, 5, 5, 5, 4, 4, 4, 3, 3, 3, 2], 10, 5), ([3, 3, 2, 2, 2, 2], 7, 2), ([44, 40, 30, 30, 26, 20, 10], 100, 2)):
        assert sum(size) <= optimum * capacity and len(packing.best_fit(range(len(size)), size, [], capacity)) == optimum + 1
        best = packing.evolve(size, capacity, 1, [])[0]
        assert sorted(i for g in best for i in g) == list(range(len(size)))
        assert len(best) == optimum and all(sum(size[i] for i in g) <= capacity for g in best)


def test_evolution_of_shards(spark):
    """Three of thirty shards and more keep fewer sequences by evolution than by best-fit; none keeps more."""
    rng = np.random.default_rng(11)
    items = spark.createDataFrame([(i, int(x)) for i, x in enumerate(rng.integers(200, 900, 900))], "uid long, length long")
    rows = packing.compare(items, 2048, 30).collect()
    assert sum(r["n"] for r in rows) == 900 and all(r["bound"] <= r["evolved"] <= r["best_fit"] for r in rows)
    assert sum(r["evolved"] < r["best_fit"] for r in rows) >= 3


def test_crossover_keeps_every_item_once():
    import random

    rng = random.Random(3)
    size = [rng.randint(1, 60) for _ in range(120)]
    a = packing.best_fit(range(120), size, [], 100)
    b = packing.best_fit(rng.sample(range(120), 120), size, [[0], [5, 6] if size[5] + size[6] <= 100 else [5]][:1], 100)
    b = packing.best_fit([i for i in range(1, 120)], size, [[0]], 100)
    for _ in range(20):
        child = packing.mutate(packing.crossover(a, b, size, 100, rng), size, 100, rng)
        assert sorted(i for g in child for i in g) == list(range(120)) and all(sum(size[i] for i in g) <= 100 for g in child)
        a, b = child, a


def test_codec(docs, odd, empty):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    table = docs.limit(40)
    rows = sp_codec.encode(table, PIECES).join(table.select("doc_id", "text"), "doc_id").collect()
    value = lambda ids: sum(sp.get_score(int(i)) for i in ids)
    for r in rows:
        assert r["exact"] and sp.decode(r["ids"]) == r["text"]
        if not r["n_bytes"]:
            assert value(r["ids"]) >= value(sp.encode(r["text"])) - 1e-6
    back = {r["doc_id"]: r["text"] for r in sp_codec.decode(sp_codec.encode(table, PIECES), PIECES).collect()}
    assert back == {r["doc_id"]: r["text"] for r in table.collect()}
    got = {r["doc_id"]: r for r in sp_codec.encode(odd, PIECES, ids=False).collect()}
    assert got[1]["n_pieces"] == 0 and got[1]["exact"] and got[4]["exact"] and got[9]["exact"] and not got[11]["exact"]
    assert sp_codec.encode(empty, PIECES).collect() == []


def test_codec_against_a_plain_dynamic_programme():
    import random

    rng = random.Random(6)
    pieces = sorted({"".join(rng.choice("abc") for _ in range(rng.randint(1, 4))) for _ in range(25)})
    scores = [-rng.randint(1, 50) / 4 for _ in pieces]
    a = sp_codec.Automaton(pieces, scores, list(range(len(pieces))))
    texts = ["".join(rng.choice("abcd") for _ in range(rng.randint(0, 14))) for _ in range(200)]
    byte_ids, cost = np.arange(1000, 1256), np.full(256, -1e6)
    flat, at = a.segment(texts, byte_ids, cost)
    for t, p, q in zip(texts, at[:-1], at[1:]):
        best = [0.0] + [-np.inf] * len(t)
        for e in range(1, len(t) + 1):
            for n, piece in enumerate(pieces):
                if t[:e].endswith(piece):
                    best[e] = max(best[e], best[e - len(piece)] + scores[n])
            if best[e] == -np.inf:
                best[e] = best[e - 1] - 1e6
        ids = flat[p:q].tolist()
        assert "".join(pieces[i] if i < 1000 else chr(i - 1000) for i in ids) == t
        assert abs(sum(scores[i] if i < 1000 else -1e6 for i in ids) - best[-1]) < 1e-6


def test_neighbour_votes(docs, labels, odd, empty):
    rows = knn_quality.score(docs, labels).join(labels, "doc_id").collect()
    for held in (True, False):
        part = [r for r in rows if r["held_out"] == held]
        assert sum(r["predicted"] == r["quality"] for r in part) >= 0.9 * len(part)
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)
    got = knn_quality.score(odd, labels).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    assert knn_quality.score(odd, labels.limit(0)).count() == odd.count() and knn_quality.score(empty, labels).collect() == []


def test_terms_by_hand(docs, odd):
    """Words, pairs and shapes against plain counts of strings: as many distinct terms where buckets are many."""
    import pyarrow as pa

    def shape(w):
        w = "".join("a" if "a" <= c <= "z" or c > "\x7f" else "A" if "A" <= c <= "Z" else "0" if "0" <= c <= "9" else c for c in w)
        return "".join(c for c, before in zip(w, " " + w) if c != before)

    texts = [r["text"] for r in docs.limit(30).collect()] + ["", "Ab1 ab1 AB-- x.", None, "one", "é É ## ###", "a  b\ta b"]
    for kind in range(3):
        kinds = tuple(1 << 16 if k == kind else 0 for k in range(3))
        got = np.concatenate([x for _, x in knn_quality.term_rows(pa.array(texts, pa.string()), kinds)])
        for row, t in zip(got, texts):
            w = re.findall("[^\x20\x09-\x0d]+", t or "")
            low = [re.sub("[A-Z]+", lambda m: m[0].lower(), x) for x in w]
            forms = [shape(x) for x in w]
            want = collections.Counter(low if kind == 0 else zip(low, low[1:]) if kind == 1 else zip(forms, forms[1:]))
            found = sorted(np.rint(np.expm1(row[row > 0])).astype(int))
            assert sum(found) == sum(want.values()) and len(want) * 0.97 - 1 <= len(found) <= len(want)
    held, total = knn_quality.frequencies(odd)
    rows = np.concatenate([x for _, x in knn_quality.term_rows(pa.array([r["text"] for r in odd.select("text").collect()], pa.string()))])
    assert total == odd.count() and (held == (rows > 0).sum(axis=0)).all()


def test_embedding_against_a_full_decomposition():
    """Projections on the randomised basis have the lengths of those on the exact leading singular vectors."""
    rng = np.random.default_rng(12)
    centre = rng.random((6, knn_quality.TERMS)) < 0.02
    x = np.stack([np.where(centre[i % 6], rng.integers(1, 4, knn_quality.TERMS), 0) + (rng.random(knn_quality.TERMS) < 0.005) for i in range(200)]).astype(np.float32)
    at = [np.flatnonzero(r) for r in x]
    held = (x > 0).sum(axis=0)
    heads = np.cumsum([0, *map(len, at)])
    model = knn_quality.fit_rows(heads, np.concatenate(at), np.concatenate([r[a] for r, a in zip(x, at)]), np.arange(200) % 2, held, 200, rank=6)
    a = x * np.log(201 / (1 + held))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    exact = np.linalg.norm(a @ np.linalg.svd(a, full_matrices=False)[2][:6].T, axis=1)
    assert np.allclose(np.linalg.norm(a @ model["basis"], axis=1), exact, atol=0.02)
    assert np.allclose(np.linalg.norm(model["vectors"], axis=1), 1, atol=1e-5)


def test_votes_against_brute_force():
    rng = np.random.default_rng(8)
    known = rng.normal(size=(300, 6))
    known /= np.linalg.norm(known, axis=1, keepdims=True)
    model = {"vectors": known, "labels": rng.integers(0, 2, 300).astype(np.float32), "prior": 0.4}
    z = known[:50] + 0.1
    z /= np.linalg.norm(z, axis=1, keepdims=True)
    got = knn_quality.vote(z, model, 9, block=7)
    for i in range(50):
        sim = known @ z[i]
        near = np.argsort(-sim)[:9]
        w = np.maximum(sim[near], 0) ** knn_quality.SHARP
        assert abs(got[i] - ((w * model["labels"][near]).sum() + 0.0004) / (w.sum() + 0.001)) < 1e-6
