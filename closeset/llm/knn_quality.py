"""Quality by nearest-neighbour voting over latent-semantic vectors.

A text's terms are its words, pairs of words, and pairs of word shapes (runs of small letters, capitals and digits
shrink to one each, other signs stay), hashed and weighted by inverse document frequencies that are counted over all
documents. A bounded sample of labelled rows is embedded on the driver by a randomised singular value decomposition.
The sample's vectors and labels are broadcast; every document is projected and compared with all of them by blocked
exact cosine products, and the labels of its nearest are weighted by similarity.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import hash_words, mix64, pieces, scan_words, small_batches, text_buffers

#: Buckets of hashed terms (words, pairs of words, pairs of shapes), latent dimensions, neighbours, bound of the labelled
#: sample, similarity's power in a vote.
KINDS, RANK, NEIGHBOURS, SAMPLE, SHARP = (1024, 1024, 2048), 48, 15, 6000, 8
TERMS = sum(KINDS)
THRESHOLD = 0.3


def shapes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each word's shape: a for small letters and bytes beyond ASCII, A for capitals, 0 for digits, a run of
    one kind once; other signs stand for themselves."""
    kind = np.arange(256, dtype=np.uint8)
    kind[65:91], kind[97:123], kind[48:58], kind[128:] = 65, 97, 48, 97
    c = kind[raw]
    keep = np.ones(len(c), bool)
    keep[1:] = c[1:] != c[:-1]
    keep[starts] = True
    step = np.zeros(len(c) + 1, np.int64)
    step[starts] += 1
    np.subtract.at(step, ends, 1)
    keep &= np.cumsum(step)[:-1] > 0
    at = np.concatenate([[0], np.cumsum(keep)])
    return hash_words(c[keep], at[starts], at[ends])


def term_rows(col, kinds=KINDS):
    """Yields (first row, log-scaled term frequencies) of a text column; a kind of no buckets is left out."""
    raw_all, off_all = text_buffers(col)
    lower = np.arange(256, dtype=np.uint8)
    lower[65:91] += 32
    width = sum(kinds)
    for i, j in pieces(col):
        off = off_all[i : j + 1]
        raw, starts, ends, woff = scan_words(raw_all[off[0] : off[-1]], off - off[0], lower=False)
        n = j - i
        rows = np.repeat(np.arange(n), np.diff(woff))
        h = hash_words(lower[raw], starts, ends)
        pair = lambda x: mix64(x[:-1] * np.uint64(0x9E3779B97F4A7C15) + x[1:])
        inner = np.flatnonzero(rows[1:] == rows[:-1])
        places, first = [], 0
        for size, of, terms in zip(kinds, (rows, rows[1:][inner], rows[1:][inner]), (lambda: h, lambda: pair(h)[inner], lambda: pair(shapes(raw, starts, ends))[inner])):
            if size and len(of):
                places.append(of * width + first + (terms() % np.uint64(size)).astype(np.int64))
            first += size
        count = np.bincount(np.concatenate(places), minlength=n * width) if places else np.zeros(n * width)
        yield i, np.log1p(count.astype(np.float32)).reshape(n, width)


def frequencies(docs: DataFrame) -> tuple[np.ndarray, int]:
    """How many documents hold each term, of all rows of docs(text), and how many rows there are."""

    def run(batches):
        held = np.zeros(TERMS + 1, np.int64)
        for batch in batches:
            for _, x in term_rows(batch.column(0)):
                held[:TERMS] += (x > 0).sum(axis=0)
                held[TERMS] += len(x)
        yield pa.record_batch([pa.array(np.arange(TERMS + 1, dtype=np.int32)), pa.array(held)], names=["term", "n"])

    got = docs.select(F.col("text").cast("string")).mapInArrow(run, "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(TERMS + 1)
    out[got["term"]] = got["n"]
    return out[:TERMS], int(out[TERMS])


def project(x: np.ndarray, model: dict) -> np.ndarray:
    """Unit latent vectors of term rows; a row without terms is zero."""
    x = x * model["weight"]
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    z = (x / np.where(norm > 0, norm, 1)) @ model["basis"]
    norm = np.linalg.norm(z, axis=1, keepdims=True)
    return z / np.where(norm > 0, norm, 1)


def fit_rows(heads, columns, values, labels, held: np.ndarray, total: int, rank: int = RANK, seed: int = 5) -> dict:
    """The model of a labelled sample, where `held` of `total` documents have each term: term weights, basis, unit
    vectors, labels, prior. Row r of the sample has values at columns[heads[r] : heads[r + 1]]."""
    a = np.zeros((len(heads) - 1, TERMS), np.float32)  # the one dense matrix: a hundred megabytes at 6,000 rows
    a[np.repeat(np.arange(len(a)), np.diff(heads)), columns] = values
    labels = np.asarray(labels, np.float32)
    weight = np.log((1 + total) / (1 + held)).astype(np.float32)
    a *= weight
    norm = np.linalg.norm(a, axis=1, keepdims=True)
    a /= np.where(norm > 0, norm, 1)
    rng = np.random.default_rng(seed)
    q = rng.standard_normal((TERMS, rank + 16)).astype(np.float32)
    for _ in range(3):  # power steps towards the leading right singular vectors
        q, _ = np.linalg.qr(a.T @ (a @ q)) if len(a) else (q, None)
    _, _, vt = np.linalg.svd(a @ q, full_matrices=False) if len(a) else (None, None, np.eye(q.shape[1], dtype=np.float32))
    basis = (q @ vt[:rank].T).astype(np.float32)
    vectors = a @ basis
    norm = np.linalg.norm(vectors, axis=1, keepdims=True)
    return {"weight": weight, "basis": basis, "labels": labels, "prior": float(labels.mean()) if len(labels) else 0.5, "vectors": vectors / np.where(norm > 0, norm, 1)}


def vote(z: np.ndarray, model: dict, k: int = NEIGHBOURS, block: int = 256) -> np.ndarray:
    """Similarity-weighted share of label 1 among the k nearest sample vectors, drawn to the prior by one thousandth of a vote."""
    out = np.full(len(z), model["prior"])
    known = model["vectors"]
    k = min(k, len(known))
    for i in range(0, len(z), block):
        if not k:
            break
        sim = z[i : i + block] @ known.T
        near = np.argpartition(-sim, k - 1, axis=1)[:, :k]
        w = np.maximum(np.take_along_axis(sim, near, axis=1), 0).astype(np.float64) ** SHARP
        out[i : i + block] = ((w * model["labels"][near]).sum(axis=1) + 1e-3 * model["prior"]) / (w.sum(axis=1) + 1e-3)
    return out


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> dict:
    """Fit on labelled rows whose crc32(doc_id as text) mod 5 is not 0: all, or about `sample` of them by a hash of
    doc_id, with equal chances. Labels that are null are left out; a doc_id labelled twice takes the smaller label."""
    open_ = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("quality"))
    open_ = open_.where(F.crc32(F.col("doc_id").cast("string")) % 5 != 0)
    n = open_.count()
    if n > sample:
        open_ = open_.where(F.pmod(F.xxhash64("doc_id", F.lit(97)), F.lit(1 << 30)) < int(sample / n * (1 << 30)))
    ids = open_.limit(2 * sample).toPandas()  # at most 12,000 rows of two numbers
    table = docs.sparkSession.createDataFrame(ids if len(ids) else [], "doc_id long, quality int")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(table), "doc_id")

    def vectors(batches):  # term rows are made where the texts are: the driver gets sparse rows, not texts
        for batch in batches:
            for i, x in term_rows(batch.column(1)):
                r, c = np.nonzero(x)
                heads = np.searchsorted(r, np.arange(len(x) + 1)).astype(np.int32)
                yield pa.record_batch([batch.column(0).slice(i, len(x)), batch.column(2).slice(i, len(x)), pa.ListArray.from_arrays(pa.array(heads), pa.array(c.astype(np.int16))), pa.ListArray.from_arrays(pa.array(heads), pa.array(x[r, c]))], names=["doc_id", "quality", "c", "v"])

    got = rows.select("doc_id", "text", "quality").mapInArrow(vectors, "doc_id long, quality int, c array<short>, v array<float>").toArrow()
    _, first = np.unique(got["doc_id"].to_numpy(), return_index=True)  # repeated rows count once
    got = got.take(pa.array(first)).combine_chunks()
    c, v = (got[x].combine_chunks() if got.num_rows else pa.array([], t) for x, t in (("c", pa.list_(pa.int16())), ("v", pa.list_(pa.float32()))))
    heads = np.concatenate([[0], np.cumsum(c.value_lengths().to_numpy(zero_copy_only=False))]).astype(np.int64)
    return fit_rows(heads, c.flatten().to_numpy(), v.flatten().to_numpy(), got["quality"].to_numpy(), *frequencies(docs))


def score(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """doc_id, held_out, score, predicted of every row of docs(doc_id, text).

    Null text counts as empty; a text without words has no vector and takes the prior of the sample, as every row
    does if nothing is labelled. A null doc_id is not held out. Repeated rows score alike; an empty table gives
    no rows; columns other than doc_id and text are not read.
    """
    spark = docs.sparkSession
    small_batches(spark)
    model = spark.sparkContext.broadcast(train(docs, labels, sample))

    def run(batches):
        for batch in batches:
            for i, x in term_rows(batch.column(1)):
                yield pa.record_batch([batch.column(0).slice(i, len(x)), pa.array(vote(project(x, model.value), model.value))], names=["doc_id", "score"])

    out = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, score double")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
