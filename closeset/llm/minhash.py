"""MinHash near-duplicates: universal hash minima, banding, signature check, exact check, components.

Texts of one shingle set form a class, and all further work is on classes. Bands propose links in two
rounds, neither of which lists the pairs of a large group:

1. In each band bucket every class is paired with one hub, the member whose buckets are fullest (of a group
   of edited copies, the least edited one). Links are confirmed and components taken.
2. Where a bucket still holds several components, pairs of members of different components are tried: listed in
   buckets of at most FEW members. Larger buckets that share members make a family, dealt out as pairs of blocks
   of bounded size; a pair of blocks compares full sets by matrix products and returns a forest of links at most.
   Pairs already in one component cannot change the outcome.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import binary_rows, drop_table, fresh, hash_words, materialize, mix64, pieces, scan_words, shingle_hashes, small_batches, text_buffers
from closeset.llm.components import components

#: Members of a block of a family; members of a bucket up to which its pairs are listed.
BLOCK, FEW = 512, 16
#: Ids up to which the rejected ones are broadcast.
MOST_IDS = 1_000_000
SKETCH = "doc_id long, n_shingles long, d1 long, d2 long, sig binary, keys array<long>"


def banding(similarity: float) -> tuple[int, int]:
    """(rows a band, bands): a pair at the threshold shares no bucket with a probability under 1e-6."""
    for rows in (5, 4, 3, 2, 1):
        bands = int(np.ceil(np.log(1e-6) / np.log(1 - similarity**rows))) + 1
        if rows * bands <= 150 or rows == 1:
            return rows, bands


def universal(n: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Multipliers and addends of n strongly universal multiply-add-shift hashes from 32 to 32 bits."""
    rng = np.random.default_rng(seed)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def shingle_sets(col, k: int):
    """Yields (first row, sets, offsets): each row's distinct shingle hashes, ascending."""
    raw_all, off_all = text_buffers(col)
    for i, j in pieces(col):
        off = off_all[i : j + 1]
        raw, starts, ends, woff = scan_words(raw_all[off[0] : off[-1]], off - off[0], lower=True)
        sh, soff = shingle_hashes(hash_words(raw, starts, ends), woff, k)
        sets = [np.unique(sh[soff[r] : soff[r + 1]]) for r in range(j - i)]
        lens = np.array([len(s) for s in sets], np.int64)
        yield i, (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.concatenate([[0], np.cumsum(lens)])


def minima(x: np.ndarray, off: np.ndarray, a: np.ndarray, b: np.ndarray, chunk: int = 1 << 15) -> np.ndarray:
    """The minima under every hash of each nonempty row of x."""
    n = len(off) - 1
    out = np.full((len(a), n), 0xFFFFFFFF, np.uint64)
    low = x & np.uint64(0xFFFFFFFF)
    r = 0
    while r < n:
        s = max(r + 1, int(np.searchsorted(off, off[r] + chunk, "right")) - 1)
        s = min(s, n)
        seg, heads = low[off[r] : off[s]], off[r:s] - off[r]
        buf = np.empty_like(seg)
        for h in range(len(a)):
            np.multiply(seg, a[h], out=buf)
            np.add(buf, b[h], out=buf)
            out[h, r:s] = np.minimum.reduceat(buf, heads)
        r = s
    return (out >> np.uint64(32)).T.astype(np.uint32)


def sketch(docs: DataFrame, k: int, similarity: float) -> DataFrame:
    """doc_id, n_shingles, d1 and d2 (a digest of the shingle set), sig (a byte of each minimum), keys (a band bucket each)."""
    rows, bands = banding(similarity)
    a, b = universal(rows * bands)

    def run(batches):
        for batch in batches:
            ids, text = batch.column(0), batch.column(1)
            for i, x, off in shingle_sets(text, k):
                lens = np.diff(off)
                n, full = len(lens), np.flatnonzero(lens > 0)
                d1, d2 = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
                sig, keys = np.zeros((n, rows * bands), np.uint8), np.zeros((n, bands), np.uint64)
                if len(full):
                    heads = off[:-1][full]
                    d1[full] = mix64(np.add.reduceat(mix64(x), heads) + lens[full].astype(np.uint64))
                    d2[full] = mix64(np.bitwise_xor.reduceat(mix64(x * np.uint64(0xD6E8FEB86659FD93)), heads))
                    m = minima(x, np.append(heads, off[-1]), a, b)
                    sig[full] = mix64(m.astype(np.uint64)) & np.uint64(255)
                    h = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15), (len(full), bands)).copy()
                    for r in range(rows):
                        h = mix64(h ^ m[:, r::rows][:, :bands].astype(np.uint64) * np.uint64(0x2545F4914F6CDD1D))
                    keys[full] = h
                yield pa.record_batch(
                    [
                        ids.slice(i, n),
                        pa.array(lens),
                        pa.array(d1.view(np.int64)),
                        pa.array(d2.view(np.int64)),
                        binary_rows(sig),
                        pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * bands), pa.array(keys.reshape(-1).view(np.int64))),
                    ],
                    names=["doc_id", "n_shingles", "d1", "d2", "sig", "keys"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, SKETCH)


def _close(pairs: DataFrame, sigs: DataFrame, least: float) -> DataFrame:
    """Those of pairs(a, b) whose signatures agree in a share of at least `least`."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for c in (2, 3))
                keep = pa.array((x == y).mean(axis=1) >= least)
                yield pa.record_batch([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    both = pairs.join(sigs.select(F.col("rep").alias("a"), F.col("sig").alias("sa")), "a").join(sigs.select(F.col("rep").alias("b"), F.col("sig").alias("sb")), "b")
    return both.select("a", "b", "sa", "sb").mapInArrow(run, "a long, b long")


def _sets_of(need: DataFrame, docs: DataFrame, k: int) -> DataFrame:
    """doc_id, s (the shingle set, eight bytes each) of at least the documents in need(doc_id).

    Texts are not shuffled: a bitmap of fixed size, 1 MB, tells most other documents apart where they are read;
    those that it lets through only cost their own work.
    """
    bits = 23
    at = F.array(*[F.pmod(F.xxhash64("doc_id", F.lit(i)), F.lit(1 << bits)) for i in range(2)])
    words = need.select(F.explode(at).alias("p")).groupBy(F.shiftright("p", 6).cast("int").alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(p & 63 as int))")).alias("m")).toPandas()
    table = np.zeros(1 << (bits - 6), np.uint64)
    table[words["w"].to_numpy()] = words["m"].to_numpy().astype(np.int64).view(np.uint64)
    table = docs.sparkSession.sparkContext.broadcast(table)

    def sets(batches):
        for batch in batches:
            ok = np.ones(batch.num_rows, bool)
            for c in (2, 3):
                place = batch.column(c).to_numpy(zero_copy_only=False)
                ok &= (table.value[place >> 6] >> (place & 63).astype(np.uint64)) & np.uint64(1) == 1
            batch = batch.filter(pa.array(ok))
            for i, x, off in shingle_sets(batch.column(1), k):
                body = x.tobytes()
                yield pa.record_batch([batch.column(0).slice(i, len(off) - 1), pa.array([body[8 * p : 8 * q] for p, q in zip(off[:-1], off[1:])], pa.binary())], names=["doc_id", "s"])

    rows = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.select("doc_id", "text", at[0].alias("p0"), at[1].alias("p1")).mapInArrow(sets, "doc_id long, s binary")


def _confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of pairs(a, b) with 100 * intersection >= percent * union over their full shingle sets."""

    def check(batches):
        for batch in batches:
            hit = []
            for p, q in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(p.as_py(), np.uint64), np.frombuffer(q.as_py(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True)) if percent * max(len(x), len(y)) <= 100 * min(len(x), len(y)) else 0
                hit.append(100 * both >= percent * (len(x) + len(y) - both))
            keep = pa.array(hit, pa.bool_())
            yield pa.record_batch([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    with_a = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("s").alias("x")), "a")
    return with_a.join(sets.select(F.col("doc_id").alias("b"), F.col("s").alias("y")), "b").select("a", "b", "x", "y").mapInArrow(check, "a long, b long").distinct()


def _forest(sets: list[np.ndarray], reps, labels, split: int, percent: int, tile: int = 128) -> list[tuple[int, int]]:
    """Links between differently labelled sets, [:split] against [split:] (or all against all if split is 0), that
    join what is not joined yet. Intersections of a tile of sets with another are one product of matrices."""
    n = len(sets)
    size = np.array([len(s) for s in sets])
    values, column = np.unique(np.concatenate(sets), return_inverse=True)
    shared = np.bincount(column, minlength=len(values)) > 1
    column, rows = np.where(shared, np.cumsum(shared) - 1, -1)[column], np.repeat(np.arange(n), size)
    column, rows = column[column >= 0], rows[column >= 0]
    width, heads = int(shared.sum()), np.searchsorted(rows, np.arange(n + 1))
    parent: dict[int, int] = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    def dense(i: int) -> np.ndarray:
        out = np.zeros((min(i + tile, n) - i, width), np.float32)
        span = slice(heads[i], heads[min(i + tile, n)])
        out[rows[span] - i, column[span]] = 1
        return out

    out = []
    left = range(0, split, tile) if split else range(0, n, tile)
    for i in left:
        x = None
        for j in range(split if split else i, n, tile):
            here, there = np.arange(i, min(i + tile, split or n)), np.arange(j, min(j + tile, n))
            root_i, root_j = (np.array([find(labels[r]) for r in part]) for part in (here, there))
            differ = root_i[:, None] != root_j[None, :]
            if not differ.any():
                continue
            x = dense(i)[: len(here)] if x is None else x
            both = np.rint(x @ dense(j).T).astype(np.int64)
            for p, q in np.argwhere(differ & (100 * both >= percent * (size[here][:, None] + size[there][None, :] - both))):
                u, v = find(labels[here[p]]), find(labels[there[q]])
                if u != v:
                    parent[max(u, v)] = min(u, v)
                    out.append((reps[here[p]], reps[there[q]]))
    return out


def _family_links(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between members(family, rep, label, n) of one family and different labels, a forest of each pair of blocks."""
    dealt = members.withColumn("nb", F.ceil(F.col("n") / F.lit(BLOCK)).cast("int")).withColumn("blk", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int"))
    dealt = dealt.join(sets.withColumnRenamed("doc_id", "rep"), "rep").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    dealt = dealt.select("family", F.least("blk", "other").alias("i"), F.greatest("blk", "other").alias("j"), "blk", "rep", "label", "s")

    def run(pdf):
        import pandas as pd

        pdf = pdf.sort_values(["blk", "rep"])
        split = int((pdf["blk"] == pdf["i"].iloc[0]).sum()) if pdf["i"].iloc[0] != pdf["j"].iloc[0] else 0
        if pdf["i"].iloc[0] != pdf["j"].iloc[0] and split in (0, len(pdf)):
            return pd.DataFrame(columns=["a", "b"], dtype="int64")
        found = _forest([np.frombuffer(x, np.uint64) for x in pdf["s"]], pdf["rep"].tolist(), pdf["label"].tolist(), split, percent)
        return pd.DataFrame(found, columns=["a", "b"], dtype="int64")

    return dealt.groupBy("family", "i", "j").applyInPandas(run, "a long, b long")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs(doc_id, text).

    A document's set is its distinct k-word shingles; fewer words make one shingle; null or blank text makes
    none and links with nothing. Two documents link if 100 * intersection >= percent * union. component_id is
    the least doc_id reachable. Rows that repeat a doc_id are taken as one document. A null doc_id links
    with nothing and is kept. An empty table gives no rows. Other columns are not read.
    """
    small_batches(docs.sparkSession)
    t = percent / 100
    rows, bands = banding(t)
    least = t - 5 * (t * (1 - t) / (rows * bands)) ** 0.5
    sk = materialize(sketch(docs, k, t), "sketch")
    known = sk.where("n_shingles > 0 and doc_id is not null")
    reps = materialize(known.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.first(F.struct("sig", "keys")).alias("x")).select("d1", "d2", "rep", "x.sig", "x.keys"), "classes")

    member = reps.select("rep", F.explode("keys").alias("key"))
    sizes = member.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    mem = materialize(member.join(sizes, "key"), "buckets")
    fame = mem.groupBy("rep").agg(F.sum("n").alias("fame"))
    famed = mem.join(fame, "rep")
    hubs = famed.groupBy("key").agg(F.max(F.struct("fame", -F.col("rep"))).alias("h")).select("key", (-F.col("h")["col2"]).alias("a"))
    first = materialize(mem.join(hubs, "key").where("rep <> a").select("a", F.col("rep").alias("b")).distinct(), "first")
    tried = materialize(_close(first, reps, least), "tried")
    ids = lambda e: e.select(F.col("a").alias("doc_id")).unionByName(e.select(F.col("b").alias("doc_id"))).distinct()
    ends = lambda e: e.select(F.col("a").alias("u"), F.col("b").alias("v"))
    sets = materialize(_sets_of(ids(tried), docs, k), "sets")
    links = materialize(_confirm(tried, sets, percent), "links")
    drop_table(sets)

    label = materialize(components(ends(links)), "labels")
    named = mem.join(label.withColumnRenamed("node", "rep"), "rep", "left").withColumn("label", F.coalesce("label", "rep"))
    open_keys = named.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min("rep").alias("low")).where("lo <> hi").select("key", "low")
    rest = materialize(named.join(open_keys, "key"), "rest")
    few = rest.where(F.col("n") <= FEW).select("key", "rep", "label")
    small = few.select("key", F.col("rep").alias("a"), F.col("label").alias("la")).join(few.select("key", F.col("rep").alias("b"), F.col("label").alias("lb")), "key").where("a < b and la <> lb").select("a", "b").distinct()
    before = first.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    more = materialize(_close(small.join(before, ["a", "b"], "left_anti"), reps, least), "tried")
    many = rest.where(F.col("n") > FEW)
    family = materialize(components(many.select(F.col("rep").alias("u"), F.col("low").alias("v"))), "families").select(F.col("node").alias("rep"), F.col("label").alias("family"))
    members = family.join(family.groupBy("family").agg(F.count(F.lit(1)).alias("n")), "family").join(many.select("rep", "label").distinct(), "rep")
    sets = materialize(_sets_of(ids(more).unionByName(members.select(F.col("rep").alias("doc_id"))), docs, k), "sets")
    more_links = materialize(_confirm(more, sets, percent).unionByName(_family_links(members, sets, percent)), "links")
    drop_table(sets)
    tied = label.select(F.col("node").alias("u"), F.col("label").alias("v")).where("u <> v")
    label = components(tied.unionByName(ends(more_links)))

    of_class = reps.select("d1", "d2", "rep").join(label.withColumnRenamed("node", "rep"), "rep", "left").select("d1", "d2", F.coalesce("label", "rep").alias("component_id"))
    out = sk.select("doc_id", "n_shingles", "d1", "d2").join(of_class, ["d1", "d2"], "left")
    component = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component_id")).otherwise(F.col("doc_id"))
    out = out.select("doc_id", "n_shingles", component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """docs without the rows whose near duplicate of a smaller doc_id stays. Rows that repeat a doc_id are one
    document and stay or go together; a null doc_id always stays, as do null and blank texts, which link with nothing. An
    empty table stays empty. Columns are those of docs, whatever their names."""
    gone = fresh(docs, "__gone")[0]
    bad = materialize(near_duplicates(docs, k, percent).where("not kept").select(F.col("doc_id").alias(gone)).distinct(), "gone")
    few = bad.limit(MOST_IDS + 1).count() <= MOST_IDS  # of eight bytes: then texts need not be shuffled
    return docs.join(F.broadcast(bad) if few else bad, F.col("doc_id") == F.col(gone), "left_anti")
