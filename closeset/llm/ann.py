"""Nearest neighbours by learned partitions.

A bounded sample gives a neighbour graph, which is cut into balanced parts; a small softmax classifier learns from it
in which parts a vector's neighbours lie. Every row is indexed under its most probable part. A query is routed to its
most probable parts until enough probability is covered, and all rows there are reranked by exact distance in double
precision. A part's rows and the queries sent to it are dealt out in tiles of bounded size, so neither a full part nor
a popular one is gathered by one task.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from closeset.llm.common import materialize, small_batches

#: Rows of the sample at least (about) and for each part, neighbours in its graph, rows a part is meant to hold, parts at
#: most, probability that a query's parts must cover, rows of a tile, queries of a tile.
SAMPLE, FOR_PART, DEGREE, PART, PARTS, COVER, BLOCK, ASKS = 12_000, 12, 10, 300, 4_096, 0.94, 8_192, 8_192


def neighbour_graph(x: np.ndarray, k: int) -> np.ndarray:
    """The k nearest others of each row, by Euclidean distance, in blocks."""
    sq = (x * x).sum(axis=1)
    out = np.empty((len(x), k), np.int64)
    for i in range(0, len(x), 1024):
        d = sq[None, :] - 2 * x[i : i + 1024] @ x.T
        d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
        out[i : i + 1024] = np.argpartition(d, k - 1, axis=1)[:, :k]
    return out


def bisect(x: np.ndarray, rows: np.ndarray, edges: np.ndarray, sweeps: int = 12) -> np.ndarray:
    """True for one half of rows: a split along the main direction, then swaps that cut fewer edges and keep both sizes."""
    z = x[rows] - x[rows].mean(axis=0)
    v = np.linalg.svd(z[:2000], full_matrices=False)[2][0]
    order = np.argsort(z @ v, kind="stable")
    side = np.zeros(len(rows), bool)
    side[order[len(rows) // 2 :]] = True
    place = np.full(len(x), -1)
    place[rows] = np.arange(len(rows))
    near = place[edges[rows]]
    src, dst = np.repeat(np.arange(len(rows)), near.shape[1]), near.reshape(-1)
    src, dst = src[dst >= 0], dst[dst >= 0]
    for _ in range(sweeps):
        other = (side[src] != side[dst]).astype(float) * 2 - 1
        gain = np.bincount(src, weights=other, minlength=len(rows)) + np.bincount(dst, weights=other, minlength=len(rows))
        up, down = np.flatnonzero(~side), np.flatnonzero(side)
        up, down = up[np.argsort(-gain[up], kind="stable")], down[np.argsort(-gain[down], kind="stable")]
        n = min(len(up), len(down))
        good = np.flatnonzero(gain[up[:n]] + gain[down[:n]] > 0)
        n = min(len(good) // 2 + len(good) % 2, max(1, len(rows) // 20))
        if not len(good):
            break
        side[up[:n]], side[down[:n]] = True, False
    return side


def partition(x: np.ndarray, parts: int, edges: np.ndarray) -> np.ndarray:
    """A part of [0, parts) for each row: recursive balanced bisection of the neighbour graph; parts is a power of two."""
    label = np.zeros(len(x), np.int64)
    if parts == 1 or len(x) < 2 * parts:
        return label
    for _ in range(parts.bit_length() - 1):
        new = np.zeros(len(x), np.int64)
        order = np.argsort(label, kind="stable")
        for rows in np.split(order, np.flatnonzero(np.diff(label[order])) + 1):
            new[rows] = bisect(x, rows, edges)
        label = 2 * label + new
    return label


def probabilities(x: np.ndarray, model: dict) -> np.ndarray:
    z = ((x - model["mean"]) @ model["w"] + model["b"]).astype(np.float64)
    z -= z.max(axis=1, keepdims=True)
    p = np.exp(z)
    return p / p.sum(axis=1, keepdims=True)


def classifier(x: np.ndarray, label: np.ndarray, edges: np.ndarray, parts: int, epochs: int = 30, seed: int = 3) -> dict:
    """A linear softmax from a vector to the parts of its neighbours and itself, by mini-batch gradient steps with momentum."""
    rng = np.random.default_rng(seed)
    mean = x.mean(axis=0) if len(x) else np.zeros(x.shape[1])
    scale = float(np.sqrt(((x - mean) ** 2).sum(axis=1).mean())) if len(x) else 1.0
    z = (x - mean) / (scale or 1.0)
    around = np.concatenate([label[:, None], label[edges]], axis=1) if parts > 1 else label[:, None]
    w, b = np.zeros((x.shape[1], parts)), np.zeros(parts)
    mw, mb = np.zeros_like(w), np.zeros_like(b)
    for epoch in range(epochs if parts > 1 else 0):
        rate = 8.0 * (1 - epoch / epochs)
        order = rng.permutation(len(z))
        for i in range(0, len(z), 256):
            at = order[i : i + 256]
            p = z[at] @ w + b
            p = np.exp(p - p.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            np.subtract.at(p, (np.arange(len(at))[:, None], around[at]), 1 / around.shape[1])
            mw = 0.9 * mw + z[at].T @ p / len(at)
            mb = 0.9 * mb + p.mean(axis=0)
            w -= rate * mw
            b -= rate * mb
    return {"mean": mean, "w": w / (scale or 1.0), "b": b}


def usable(table: DataFrame, vector: str = "embedding") -> DataFrame:
    """id, v (array<double>) of rows whose vector is not null, not zero and finite throughout."""
    v = F.col(vector).cast("array<double>")
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return table.select(F.col("vec_id").cast("long").alias("id"), v.alias("v")).where("id is not null and v is not null").where(~bad & F.exists("v", lambda x: x != 0))


def matrix(col: pa.Array) -> np.ndarray:
    return np.asarray(col.flatten(), np.float64).reshape(len(col), -1)


def fit(rows: DataFrame, total: int) -> dict:
    """The classifier, from a sample of distinct vectors chosen by a hash of the vector; the more parts, the larger."""
    parts = 1 << max(0, min(PARTS, -(-total // PART)).bit_length() - 1)
    size = max(SAMPLE, FOR_PART * parts)
    share = min(1.0, size / max(total, 1))
    some = rows.where(F.pmod(F.xxhash64("v"), F.lit(1 << 30)) < int(share * (1 << 30)))
    some = some.orderBy(F.xxhash64("v"), "id").limit(2 * size).toPandas()  # a bound: share gives about half as many
    x = np.array(some.sort_values("id")["v"].tolist(), np.float64)
    while parts > 1 and len(x) < 8 * parts:
        parts //= 2
    if not len(x):
        x = np.zeros((0, 1))
    edges = neighbour_graph(x, min(DEGREE, len(x) - 1)) if parts > 1 else None
    return {**classifier(x, partition(x, parts, edges), edges, parts), "parts": parts}


def _by_part(rows: DataFrame, model, cover: float | None, sizes: np.ndarray | None = None, least: int = 0) -> DataFrame:
    """rows(id, v) with their most probable part, or a row for each of the parts that a query is sent to."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            p = probabilities(matrix(batch.column(1)), model.value)
            order = np.argsort(-p, axis=1, kind="stable")
            if cover is None:
                at, part = np.arange(len(p)), order[:, 0]
            else:
                held = np.cumsum(np.take_along_axis(p, order, axis=1), axis=1)
                full = np.cumsum(sizes[order], axis=1)
                more = (np.roll(held, 1, axis=1) < cover) | (np.roll(full, 1, axis=1) < least)
                more[:, 0] = True
                at, rank = np.nonzero(more)
                part = order[at, rank]
            yield pa.record_batch([batch.column(0).take(pa.array(at)), batch.column(1).take(pa.array(at)), pa.array(part.astype(np.int32))], names=["id", "v", "part"])

    return rows.select("id", "v").mapInArrow(run, "id long, v array<double>, part int")


def nearest(table: DataFrame, queries: DataFrame, k: int = 10, vector: str = "embedding", cover: float = COVER) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of table to each row of queries, the row's own id left out.

    score is the Euclidean distance of the original vectors in double precision; ties go to the smaller vec_id.
    Vectors that are null, zero or hold a null or non-finite component take no part, nor do those of another length
    than most have. Rows that repeat an id count once for each different vector, an id's smallest distance
    wins. Fewer candidates than k give all that there are; an empty table or no queries gives no rows. Columns
    other than vec_id and the vector are not read.
    """
    spark = table.sparkSession
    small_batches(spark, 2000)
    # Of rows with one vector only the k + 1 smallest ids can be among anyone's k nearest.
    place = Window.partitionBy("v").orderBy("id")
    kept = usable(table, vector).distinct().withColumn("n", F.row_number().over(place)).where(F.col("n") <= k + 1).drop("n")
    kept = materialize(kept, "vectors")
    usual = kept.groupBy(F.size("v").alias("w")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "w").first()
    width, total = (usual["w"], usual["n"]) if usual else (0, 0)
    kept = kept.where(F.size("v") == width)
    model = fit(kept, total)
    shared = spark.sparkContext.broadcast(model)
    indexed = materialize(_by_part(kept, shared, None), "index")
    sizes = np.zeros(model["parts"], np.int64)
    for part, n in indexed.groupBy("part").count().collect():  # at most PARTS rows
        sizes[part] = n
    asked = usable(queries, vector).where(F.size("v") == width).distinct()
    sent = materialize(_by_part(asked, shared, cover, sizes, 2 * k + 2), "asked")
    asks = np.zeros(model["parts"], np.int64)
    for part, n in sent.groupBy("part").count().collect():  # at most PARTS rows
        asks[part] = n

    # A tile is a block of a part's rows and a block of the queries sent to it.
    blocks, turns = (F.array(*[F.lit(int(max(1, -(-n // most)))) for n in x])[F.col("part")] for x, most in ((sizes, BLOCK), (asks, ASKS)))
    deal, every = lambda n: F.pmod(F.xxhash64("id"), n).cast("int"), lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    rows = indexed.withColumn("block", deal(blocks)).withColumn("turn", every(turns))
    sent = sent.withColumn("turn", deal(turns)).withColumn("block", every(blocks))

    def rerank(q: pd.DataFrame, c: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(c):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        c = c.sort_values("id")
        x, ids = np.array(c["v"].tolist(), np.float64), c["id"].to_numpy()
        sq = (x * x).sum(axis=1)
        out = []
        y, asks = np.array(q["v"].tolist(), np.float64), q["id"].to_numpy()
        for i in range(0, len(y), 64):
            d = sq[None, :] - 2 * y[i : i + 64] @ x.T + (y[i : i + 64] ** 2).sum(axis=1)[:, None]
            m = min(4 * k + 8, d.shape[1])
            near = np.argpartition(d, m - 1, axis=1)[:, :m]
            for r in range(len(near)):
                reach = np.partition(d[r], min(k, d.shape[1] - 1))[min(k, d.shape[1] - 1)]
                at = np.union1d(near[r], np.flatnonzero(d[r] <= reach + 1e-9 * (1 + abs(reach))))
                exact = np.sqrt(((x[at] - y[i + r]) ** 2).sum(axis=1))
                best = [j for j in np.lexsort((ids[at], exact)) if ids[at[j]] != asks[i + r]][:k]
                out += [(asks[i + r], ids[at[j]], exact[j]) for j in best]
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"])

    found = sent.groupBy("part", "block", "turn").cogroup(rows.groupBy("part", "block", "turn")).applyInPandas(rerank, "query_id long, vec_id long, score double")
    best = found.groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    best = best.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def exact_nearest(table: DataFrame, queries: DataFrame, k: int = 10, vector: str = "embedding") -> pd.DataFrame:
    """The exact answer on the driver, for recall measurements on small tables."""
    rows = usable(table, vector).distinct().toPandas().sort_values("id")
    asks = usable(queries, vector).distinct().toPandas()
    x, ids = np.array(rows["v"].tolist()), rows["id"].to_numpy()
    out = []
    for q, v in zip(asks["id"], asks["v"]):
        d = np.sqrt(((x - np.array(v)) ** 2).sum(axis=1))
        best = [j for j in np.lexsort((ids, d)) if ids[j] != q][:k]
        out += [(q, r + 1, ids[j], d[j]) for r, j in enumerate(best)]
    return pd.DataFrame(out, columns=["query_id", "rank", "vec_id", "score"])
