"""The word bigram scores against counts by hand, in one chunk and range of keys and in many."""

import collections
import math

import pytest

import numpy as np

from closeset.llm import word_lm

A, MASS = word_lm.A, word_lm.MASS


def by_hand(table, good, own):
    """(h_target, h_background) of the row `own` of [(doc_id, words)], its own counts left out."""
    v, out = len({w for _, ws in table for w in ws}), []
    for of_target in (True, False):
        one, two, n = collections.Counter(), collections.Counter(), 0
        for k, (i, ws) in enumerate(table):
            if k != own and ws and (i in good or not of_target):
                one.update(ws)
                two.update(zip(["\n", *ws], ws))
                n += 1
        total, bits, before = sum(one.values()), 0.0, "\n"
        for w in table[own][1]:
            p = (one[w] + A) / (total + A * v)
            bits -= math.log2((two[before, w] + MASS * p) / ((n if before == "\n" else one[before]) + MASS))
            before = w
        out.append(bits / len(table[own][1]))
    return out


@pytest.mark.parametrize(("chunk", "size"), [(500, 100), (5000, 3000), (1 << 22, 1 << 20)])
def test_every_word_and_pair_counts(spark, monkeypatch, chunk, size):
    """1,500 words of equal count, more than the classes of the former model: scores follow pairs of rare words."""
    monkeypatch.setattr(word_lm, "CHUNK", chunk)
    monkeypatch.setattr(word_lm, "RANGE", size)
    text = lambda s, step: " ".join(f"w{(s + step * j) % 1500}" for j in range(60)) + " the end"
    rows = [(i, text(25 * i, 1 if i < 60 else 7)) for i in range(120)] + [(200, text(12, 1)), (201, text(12, 7)), (None, "the the The"), (202, "only here"), (203, " "), (204, None), (3, text(75, 1))]
    labels = spark.createDataFrame([(i, int(i < 60)) for i in range(120)] + [(3, 0), (None, 1)], "doc_id long, quality int")
    got = collections.defaultdict(list)
    for r in word_lm.score(spark.createDataFrame(rows, "doc_id long, text string"), labels).collect():
        got[r["doc_id"]].append(tuple(r))
    table = [(i, (t or "").lower().split()) for i, t in rows]
    assert sum(map(len, got.values())) == len(rows)
    for k, (i, ws) in enumerate(table):
        for r in got[i]:
            assert r[1] == len(ws)
            if ws:
                want = by_hand(table, set(range(60)), k)
                assert abs(r[2] - want[0]) < 2e-6 and abs(r[3] - want[1]) < 2e-6 and abs(r[4] - (want[0] - want[1])) < 4e-6
            else:
                assert r[2:] == (None, None, 0.0)
    assert got[200][0][4] < got[201][0][4] - 0.5


def test_odd_tables(spark):
    docs, labels = spark.createDataFrame([(1, "a b a"), (None, None)], "doc_id long, text string"), spark.createDataFrame([], "doc_id long, quality int")
    assert {r["doc_id"]: r["n_tokens"] for r in word_lm.score(docs, labels).collect()} == {1: 3, None: 0}
    assert word_lm.score(docs.limit(0), labels).collect() == [] and word_lm.score(docs.where("text is null"), labels).first()["score"] == 0.0


def test_documents(spark, sf, monkeypatch):
    """Every given document against counts by hand; good documents score lower; target and background differ."""
    monkeypatch.setattr(word_lm, "CHUNK", 1 << 16)
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = {r["doc_id"]: r for r in word_lm.score(docs, labels).collect()}
    lower = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
    table = [(r["doc_id"], (r["text"] or "").encode().translate(lower).split()) for r in docs.select("doc_id", "text").collect()]
    lab = {r["doc_id"]: r["quality"] for r in labels.collect()}
    good = {i for i, q in lab.items() if q == 1}
    models = []
    for part in ([ws for i, ws in table if i in good], [ws for _, ws in table]):
        one, two = collections.Counter(w for ws in part for w in ws), collections.Counter(p for ws in part for p in zip([None, *ws], ws))
        models.append((one, two, sum(one.values()), sum(map(bool, part))))
    v = len(models[1][0])
    for i, ws in table:
        own, own_pairs = collections.Counter(ws), collections.Counter(zip([None, *ws], ws))
        for (one, two, n, full), left, name in zip(models, (i in good, True), ("h_target", "h_background")):
            bits, before = 0.0, None
            for w in ws:
                p = (one[w] - left * own[w] + A) / (n - left * len(ws) + A * v)
                seen = full - left if before is None else one[before] - left * own[before]
                bits -= math.log2((two[before, w] - left * own_pairs[before, w] + MASS * p) / (seen + MASS))
                before = w
            assert (got[i][name] is None) if not ws else abs(bits / len(ws) - got[i][name]) < 2e-6
    assert np.median([got[i]["score"] for i in good]) < np.median([got[i]["score"] for i, q in lab.items() if q == 0])


def test_twins_score_apart(spark):
    """Two copies of a text that no other document is like: each knows the other, in the background alone."""
    rows = [(i, " ".join(f"c{(i * 31 + j * j) % 400}" for j in range(80))) for i in range(100)]
    twin = " ".join(f"t{j * j % 97}" for j in range(80))
    rows += [(500, twin), (501, twin), (502, twin.replace("t", "s"))]
    got = {r["doc_id"]: r for r in word_lm.score(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(i, 1) for i in range(50)], "doc_id long, quality int")).collect()}
    assert got[500]["score"] == got[501]["score"] > got[502]["score"] + 2


def test_odd_texts(spark):
    """Very long and repeated texts, hot words, columns of clashing names."""
    rows = [(1, "x " * 300_000, "a", 5)] + [(7, "same text here", "b", 6)] * 300 + [(2, None, None, None), (3, "\t\n", None, None), (None, "same text", "c", 1)]
    got = word_lm.score(spark.createDataFrame(rows, "doc_id long, text string, chunk string, target int"), spark.createDataFrame([(7, 1), (7, 0)], "doc_id long, quality int")).collect()
    assert len(got) == len(rows) and sum(r["doc_id"] == 7 for r in got) == 300 and len({tuple(r) for r in got if r["doc_id"] == 7}) == 1
    assert {r["doc_id"]: r["n_tokens"] for r in got} == {1: 300_000, 7: 3, 2: 0, 3: 0, None: 2}
