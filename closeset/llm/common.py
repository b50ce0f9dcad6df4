"""Shared parts: tables in the cluster's shared folder, word scanning and hashing on Arrow buffers."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed: the word pattern is a run of anything but these six bytes.
SPACES = b"\x20\x09\x0a\x0b\x0c\x0d"
WORD_GAP = "[\\x20\\x09-\\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir); a temporary one where none is set, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = held.get() if held.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="closeset-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def small_batches(spark: SparkSession, rows: int = 500) -> None:
    """Python workers get at most so many rows at once (a runtime setting, read when a plan is made): texts can be long."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key, "10000"))
    if now <= 0 or now > rows:
        spark.conf.set(key, str(rows))


@contextmanager
def batch_rows(spark: SparkSession, rows: int):
    """Python workers get at most so many rows at once in the actions of this block; the session's setting comes back."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    was = spark.conf.get(key, "10000")
    small_batches(spark, rows)
    try:
        yield
    finally:
        spark.conf.set(key, was)


def new_path(spark: SparkSession, name: str) -> str:
    """In the folder of this application, which closeset.plans.stages.clean deletes."""
    return f"{shared_dir(spark)}/closeset/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write once to the shared folder and read back: lineage ends here and a lost executor loses nothing."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def drop_table(df: DataFrame) -> None:
    """Delete what materialize wrote, once nothing reads it any more."""
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/closeset/" in path:
            drop_path(df.sparkSession, path)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names that df has no column of, so that helper columns never clash with the caller's."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def let(value: Column, body) -> Column:
    """Evaluate value once and use it often: higher-order functions would repeat it for every element."""
    return F.transform(F.array(value), body)[0]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (splitmix)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def text_buffers(col) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string column without copying; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if isinstance(col, pa.ChunkedArray):  # nothing or several chunks left
        col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], pa.string())
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    if col.null_count:
        col = col.fill_null("")
    _, offsets, data = col.buffers()
    off = np.frombuffer(offsets, np.int64)[col.offset : col.offset + len(col) + 1] if len(col) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def pieces(col, most: int = 1 << 19):
    """(from, to) row ranges of a text column of at most `most` bytes each, or one longer row."""
    _, off = text_buffers(col)
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + most, "right")) - 1)
        yield i, min(j, n)
        i = j


def scan_words(raw: np.ndarray, off: np.ndarray, lower: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, starts, ends, word offsets by row) of the words of concatenated rows; lower folds A-Z only."""
    table = np.arange(256, dtype=np.uint8)
    if lower:
        table[65:91] += 32
    is_word = np.ones(256, bool)
    is_word[list(SPACES)] = False
    raw = table[raw]
    n = len(raw)
    inside = is_word[raw]
    before = np.empty(n, bool)
    before[1:] = inside[:-1]
    if n:
        before[0] = False
    first = off[:-1][off[:-1] < off[1:]]
    before[first] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.empty(n, bool)
    after[:-1] = inside[1:]
    if n:
        after[-1] = False
    after[first[1:] - 1] = False
    ends = np.flatnonzero(inside & ~after) + 1
    return raw, starts, ends, np.searchsorted(starts, off)


def hash_words(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word, eight bytes a step; words of at most eight bytes and one length never collide."""
    size = (ends - starts).astype(np.int64)
    padded = np.concatenate([raw, np.zeros(8, np.uint8)])
    loads = np.ndarray((len(raw) + 1,), "<u8", padded.data, strides=(1,))
    h = mix64(size.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    todo, at = np.arange(len(starts)), 0
    while len(todo) and at < 64:
        left = np.minimum(size[todo] - at, 8).astype(np.uint64)
        chunk = loads[starts[todo] + at] & (np.uint64(0xFFFFFFFFFFFFFFFF) >> (np.uint64(64) - left * np.uint64(8)))
        h[todo] = mix64(h[todo] ^ chunk)
        at += 8
        todo = todo[size[todo] > at]
    if len(todo):  # words over 64 bytes
        import xxhash

        for i in todo:
            h[i] = np.uint64(xxhash.xxh3_64_intdigest(raw[starts[i] : ends[i]].tobytes(), 7))
    return h


def shingle_hashes(h: np.ndarray, woff: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, offsets by row) of the k-word shingles; a row of fewer words gives its whole sequence as one."""
    sizes = np.diff(woff)
    count = np.where(sizes >= k, sizes - k + 1, (sizes > 0).astype(np.int64))
    soff = np.concatenate([[0], np.cumsum(count)])
    rows = np.repeat(np.arange(len(sizes)), count)
    at = woff[:-1][rows] + (np.arange(soff[-1]) - soff[:-1][rows])
    width = np.minimum(sizes[rows], k)
    out = mix64(width.astype(np.uint64) + np.uint64(0x632BE59BD9B4E019))
    for j in range(k):
        live = width > j
        if live.all():
            out = mix64(out * np.uint64(0x9E3779B97F4A7C15) + h[at + j])
        else:
            out[live] = mix64(out[live] * np.uint64(0x9E3779B97F4A7C15) + h[at[live] + j])
    return out, soff


def binary_rows(matrix: np.ndarray) -> pa.Array:
    """A fixed-width uint8 matrix as an Arrow binary column."""
    n, w = matrix.shape
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer((np.arange(n + 1, dtype=np.int32) * w).tobytes()), pa.py_buffer(np.ascontiguousarray(matrix).tobytes())])
