"""Cross-entropy difference under word bigram models of the whole corpus, without a vocabulary.

A word follows a word with probability (c(v, w) + MASS * p(w)) / (c(v) + MASS), where p(w) = (c(w) + A) / (N + A * V)
and V counts the words of the corpus; the end of a text takes the rest of c(v). The target counts documents of
label 1, the background all; a document's own counts are left out of both before it is scored.

All words and pairs are counted, by hashes of 64 bits. Documents are dealt into chunks of bounded size. A chunk asks
for each of its words and pairs once, with its own counts, in blobs of sorted keys, one for each range of keys; the
range adds up what all chunks have and answers each in the order it asked in. So a word of all documents is one key a
chunk, no key is hot, nothing is broadcast, and what is shuffled is some seven bytes for each word or pair that a
chunk has, besides the texts themselves.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import hash_words, materialize, mix64, pieces, scan_words, small_batches, text_buffers

#: Smoothing mass of the word model in a pair's, pseudo-count of a word.
MASS, A = 20.0, 0.5
#: Bytes of text of a chunk, keys that a range is asked for, both about.
CHUNK, RANGE = 1 << 22, 1 << 20
START = np.uint64(0x5BD1E9955BD1E995)
DOCS, BYTES = 1, 2
TEXTS = ["doc_id", "text", "target", "chunk"]
BLOBS = "chunk long, range int, blob binary"
SCORES = "doc_id long, n_tokens long, h_target double, h_background double, score double"


def word_rows(col):
    """Yields (first row, word hashes, row offsets) of a text column, A-Z lower-cased."""
    raw_all, off_all = text_buffers(col)
    for i, j in pieces(col):
        off = off_all[i : j + 1]
        raw, starts, ends, woff = scan_words(raw_all[off[0] : off[-1]], off - off[0], lower=True)
        yield i, hash_words(raw, starts, ends), woff


def pair_keys(h: np.ndarray, woff: np.ndarray) -> np.ndarray:
    """A hash of each word with the one before it in its row, the start mark for the first."""
    before = np.empty_like(h)
    before[1:] = h[:-1]
    before[woff[:-1][woff[:-1] < woff[1:]]] = START
    return mix64(before * np.uint64(0x9E3779B97F4A7C15) + h)


def in_row(rows: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """How often each key occurs in its row."""
    _, at, n = np.unique(mix64(keys ^ mix64(rows.astype(np.uint64) + np.uint64(1))), return_inverse=True, return_counts=True)
    return n[at]


def tally(keys: np.ndarray, target: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys ascending, how often each occurs, and how often where target holds."""
    uniq, at, n = np.unique(keys, return_inverse=True, return_counts=True)
    return uniq, n, np.bincount(at, weights=target, minlength=len(uniq)).astype(np.int64)


def planes(x: np.ndarray) -> bytes:
    """Numbers byte by byte, all lowest bytes first: small numbers leave runs of zeros, which shuffles compress away."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()


def from_planes(blob: bytes, n: int, kind, at: int = 0) -> np.ndarray:
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(blob, np.uint8, n * width, at).reshape(width, n).T).view(kind).reshape(n)


def ask(keys: np.ndarray, b: np.ndarray, t: np.ndarray) -> bytes:
    """Ascending keys, as differences, and their counts."""
    return planes(np.diff(keys, prepend=np.uint64(0))) + planes(b.astype(np.uint32)) + planes(t.astype(np.uint32))


def asked(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = len(blob) // 16
    return np.cumsum(from_planes(blob, n, np.uint64), dtype=np.uint64), from_planes(blob, n, np.uint32, 8 * n), from_planes(blob, n, np.uint32, 12 * n)


def totals(rows: DataFrame) -> dict:
    """Words, distinct words, and documents that have words, of all and of the target; bytes of text. rows(text, target)."""

    def run(batches):
        def send(keys, b, t):
            return pa.record_batch([pa.array(keys.view(np.int64)), pa.array(b), pa.array(t)], names=["key", "b", "t"])

        full, size, held, n = np.zeros(2, np.int64), 0, [], 0
        for batch in batches:
            target = batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
            for i, h, woff in word_rows(batch.column(0)):
                count, mine = np.diff(woff), target[i : i + len(woff) - 1]
                full += ((count > 0).sum(), ((count > 0) & mine).sum())
                held.append(tally(h, np.repeat(mine, count)))
                n += len(held[-1][0])
                if n > 1 << 20:
                    yield send(*_added(held))
                    held, n = [], 0
            size += len(text_buffers(batch.column(0))[0])
        if held:
            yield send(*_added(held))
        yield send(np.array([DOCS, BYTES], np.uint64), np.array([full[0], size]), np.array([full[1], 0]))

    counts = rows.select("text", "target").mapInArrow(run, "key long, b long, t long").groupBy("key").agg(F.sum("b").alias("b"), F.sum("t").alias("t"))
    word = F.when(~F.col("key").isin(DOCS, BYTES), F.lit(1))
    of = lambda k, x: F.sum(F.when(F.col("key") == k, F.col(x)))
    out = counts.agg(F.count(word).alias("v"), F.sum(word * F.col("b")).alias("b"), F.sum(word * F.col("t")).alias("t"), of(DOCS, "b").alias("docs_b"), of(DOCS, "t").alias("docs_t"), of(BYTES, "b").alias("bytes"))
    return {k: x or 0 for k, x in out.first().asDict().items()}


def _added(held):
    keys, b, t = (np.concatenate(x) for x in zip(*held))
    uniq, at = np.unique(keys, return_inverse=True)
    return uniq, *(np.bincount(at, weights=x, minlength=len(uniq)).astype(np.int64) for x in (b, t))


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, n_tokens, h_target, h_background, score of every row of docs(doc_id, text).

    score is h_target - h_background in bits per word: the lower, the more like documents of label 1. A null or
    blank text has no words, null entropies and score 0; without any label 1 the target is a uniform model.
    A doc_id labelled twice is a target if any of its labels is 1; a null doc_id is none. Repeated rows count and
    score each. An empty table gives no rows. Columns other than doc_id and text are not read.
    """
    spark = docs.sparkSession
    small_batches(spark)
    ids = materialize(labels.where("quality = 1 and doc_id is not null").select(F.col("doc_id").cast("long").alias("__id")).distinct(), "targets")
    few = ids.limit(1_000_001).count() <= 1_000_000  # of eight bytes

    def marked(table: DataFrame) -> DataFrame:
        return table.join(F.broadcast(ids) if few else ids, F.col("doc_id") == F.col("__id"), "left").withColumn("target", F.col("__id").isNotNull())

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    total = totals(marked(rows))
    if not total["v"]:
        return rows.select("doc_id", F.lit(0).cast("long").alias("n_tokens"), *[F.lit(None).cast("double").alias(x) for x in ("h_target", "h_background")], F.lit(0.0).alias("score"))
    chunks = max(1, -(-total["bytes"] // CHUNK))
    bits = max(0, (2 * total["b"] // RANGE).bit_length())  # a range is the keys of so many equal top bits
    # Dealt by place in the scan, not by content: copies of a text are spread.
    dealt = marked(rows.withColumn("chunk", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(chunks)))).select(*TEXTS)

    def keys_of(table: pa.Table):
        """(word keys, counts, target counts), the same of pairs, of all texts of a chunk."""
        target, parts = table["target"].to_numpy().astype(bool), []
        for i, h, woff in word_rows(table["text"]):
            parts.append((h, pair_keys(h, woff), np.repeat(target[i : i + len(woff) - 1], np.diff(woff))))
        h, p, mine = (np.concatenate(x) for x in zip(*parts))
        uniq, b, t = (np.concatenate(x) for x in zip(tally(h, mine), tally(p, mine)))
        order = np.argsort(uniq, kind="stable")
        return uniq[order], b[order], t[order]

    def starts(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ranges that hold some of the ascending keys, places where they begin and end)."""
        found, at = np.unique((keys >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(keys), np.int64), return_index=True)
        return found, np.append(at, len(keys))

    def send(key, table):
        keys, b, t = keys_of(table)
        found, at = starts(keys)
        blobs = [ask(keys[i:j], b[i:j], t[i:j]) for i, j in zip(at[:-1], at[1:])]
        return pa.table({"chunk": pa.array([key[0].as_py()] * len(blobs), pa.int64()), "range": pa.array(found.astype(np.int32)), "blob": pa.array(blobs, pa.binary())})

    def answer(key, table):
        all_keys, b, t = zip(*(asked(x.as_py()) for x in table["blob"]))
        ends = np.cumsum([0, *map(len, all_keys)])
        _, at = np.unique(np.concatenate(all_keys), return_inverse=True)
        del all_keys
        sums = [np.bincount(at, weights=np.concatenate(x)).astype(np.uint64) for x in (b, t)]
        blobs = [b"".join(planes(x[at[i:j]]) for x in sums) for i, j in zip(ends[:-1], ends[1:])]
        return pa.table({"chunk": table["chunk"], "range": table["range"], "blob": pa.array(blobs, pa.binary())})

    def judge(key, table, answers):
        names = ["doc_id", "n_tokens", "h_target", "h_background", "score"]
        if not table.num_rows:
            return pa.table([pa.array([], x) for x in (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64())], names=names)
        keys, _, _ = keys_of(table)
        _, at = starts(keys)
        sums = np.zeros((2, len(keys)))
        for i, (_, blob) in enumerate(sorted(zip(answers["range"].to_pylist(), answers["blob"]), key=lambda x: x[0])):
            n, blob = at[i + 1] - at[i], blob.as_py()
            sums[:, at[i] : at[i + 1]] = from_planes(blob, n, np.uint64), from_planes(blob, n, np.uint64, 8 * n)
        target, out = table["target"].to_numpy().astype(bool), []
        for i, h, woff in word_rows(table["text"]):
            size = np.diff(woff)
            rows, mine = np.repeat(np.arange(len(size)), size), target[i : i + len(size)].astype(float)
            pairs = pair_keys(h, woff)
            own, own_pair, word, pair = in_row(rows, h), in_row(rows, pairs), np.searchsorted(keys, h), np.searchsorted(keys, pairs)
            first = np.zeros(len(h), bool)
            first[woff[:-1][size > 0]] = True
            bits = []
            for x, name in enumerate("bt"):
                left = mine if x else np.ones(len(size))
                c = sums[x][word] - left[rows] * own
                context = np.append(0, c[:-1])
                context[first] = total[f"docs_{name}"] - left[size > 0]
                p = (c + A) / (total[name] - left * size + A * total["v"])[rows]
                p = (sums[x][pair] - left[rows] * own_pair + MASS * p) / (context + MASS)
                bits.append(np.round(np.bincount(rows, weights=-np.log2(p), minlength=len(size)) / np.maximum(size, 1), 6))
            b, t = bits
            none = size == 0
            out.append(pa.table([table["doc_id"].slice(i, len(size)).combine_chunks(), pa.array(size), pa.array(t, mask=none), pa.array(b, mask=none), pa.array(np.where(none, 0.0, np.round(t - b, 6)))], names=names))
        return pa.concat_tables(out)

    asks = dealt.groupBy("chunk").applyInArrow(send, BLOBS)
    answers = asks.groupBy("range").applyInArrow(answer, BLOBS)
    return dealt.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(judge, SCORES)
