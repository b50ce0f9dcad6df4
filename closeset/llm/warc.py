"""WARC archives: a writer of one gzip member per record, and a reader that splits files at any byte.

Writing goes through Spark's own text writer and its commit protocol, so a lost executor leaves no half file and
any file system that Spark writes to will do. That writer ends every row with a separator; the separator is set
to byte 0 and each row is a member without its last byte, which is 0: it is the top byte of the member's length
below 16 MiB, and a member of 16 MiB or more is followed by an empty one.

Reading deals out byte ranges. A task looks for gzip magic in its range, takes a place for a member only if
decompression from there gives a whole WARC record, owns the records that start inside the range, and reads past its
end to finish the last one.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from closeset.llm.common import batch_rows, materialize, new_path

MAGIC = b"\x1f\x8b\x08"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2000-01-01T00:00:00Z"
LEAST_REVISIT = 100
#: Repeated digests that are broadcast at most (about a hundred bytes each).
FEW = 1 << 17
RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def record_bytes(page_id, url, payload: bytes, digest: str, refers_to) -> bytes:
    """A WARC/1.1 record; a revisit has the HTTP header alone as its block."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    name = "" if page_id is None else str(page_id)
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{name}>", f"WARC-Date: {DATE}"]
    if url is not None:
        clean = "".join(c if c.isprintable() and c != " " else "".join(f"%{b:02X}" for b in c.encode()) for c in url)
        head.append(f"WARC-Target-URI: {clean}")
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {len(payload)}", "Content-Type: application/http;msgtype=response"]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    return "\r\n".join([*head, f"Content-Length: {len(block)}"]).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict | None:
    """The record of a member, or None if it is not a whole response or revisit as record_bytes() writes it."""
    head, gap, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.split(b"\r\n")
    if not gap or first not in (b"WARC/1.0", b"WARC/1.1"):
        return None
    try:
        fields = dict(line.decode("utf-8").split(": ", 1) for line in lines)
        size, kind = int(fields["Content-Length"]), fields["WARC-Type"]
        if kind not in ("response", "revisit") or size < 0 or rest[size:] != b"\r\n\r\n":
            return None
        number = lambda x: int(x[len("<urn:page:") : -1]) if x and x != "<urn:page:>" else None
        body = rest[:size].partition(b"\r\n\r\n")[2]
        return {"page_id": number(fields["WARC-Record-ID"]), "url": fields.get("WARC-Target-URI"), "type": kind, "digest": fields["WARC-Payload-Digest"].partition(":")[2], "length": int(fields["X-Payload-Length"]), "refers_to": number(fields.get("WARC-Refers-To")), "payload": body}
    except (KeyError, ValueError):
        return None


def gzip_member(raw: bytes, level: int = 6) -> bytes:
    """A gzip member that ends in byte 0, with an empty member after it if need be."""
    import zlib

    def one(data: bytes) -> bytes:
        z = zlib.compressobj(level, zlib.DEFLATED, 31)
        return z.compress(data) + z.flush()

    out = one(raw)
    return out if out[-1] == 0 else out + one(b"")


def _payload(html: Column) -> Column:
    return F.encode(F.coalesce(html.cast("string"), F.lit("")), "UTF-8")


def _refers(p: DataFrame) -> DataFrame:
    """p(page_id, url, payload, digest) with refers_to: null for responses.

    Payloads never move: repeated digests are found on (digest, page_id) alone and broadcast if there are few. Beyond
    that, digests of over `least` rows, of which at most FEW can exist, are broadcast, and all others are joined, where
    no digest has more rows than that.
    """
    again = (F.octet_length("payload") >= LEAST_REVISIT) & F.col("digest").isNotNull()
    keyed = p.where(again).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    keyed = materialize(keyed.select(F.col("digest").alias("__digest"), "first", "n"), "digests")
    total = keyed.agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("n")).first()
    of = F.when(F.col("first").isNotNull() & ~F.col("first").eqNullSafe(F.col("page_id")), F.col("first")).alias("refers_to")
    on, columns = F.col("digest") == F.col("__digest"), ["page_id", "url", "payload", "digest"]
    if total["k"] <= FEW:
        return p.join(F.broadcast(keyed.drop("n")), on, "left").select(*columns, of)
    least = -(-total["n"] // FEW)
    hot = p.join(F.broadcast(keyed.where(F.col("n") > least).drop("n")), on, "left").withColumnRenamed("first", "hot").drop("__digest")
    both = hot.join(keyed.where(F.col("n") <= least).drop("n"), on & F.col("hot").isNull(), "left")
    return both.withColumn("first", F.coalesce("hot", "first")).select(*columns, of)


def write_warc(pages: DataFrame, path: str, level: int = 6) -> None:
    """A record for every row of pages(page_id, url, html) into files under path.

    Of rows with equal payloads of at least 100 bytes the one of the smallest page_id is a response and others
    revisit it (a row that repeats this page_id is a response too); all smaller ones are responses. Null html is
    an empty payload; a null page_id or url is left out of the record. An empty table gives no record.
    """
    p = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), _payload(F.col("html")).alias("payload")).withColumn("digest", F.sha2("payload", 256))
    rows = _refers(p)

    def run(batches):
        for batch in batches:
            out, held = [], 0
            for i in range(batch.num_rows):  # one payload at a time
                page_id, url, payload, digest, refers_to = (batch.column(c)[i].as_py() for c in range(5))
                out.append(gzip_member(record_bytes(page_id, url, payload, digest, refers_to), level)[:-1])
                held += len(out[-1])
                if held > 1 << 21:
                    yield pa.record_batch([pa.array(out, pa.binary())], names=["member"])
                    out, held = [], 0
            if out:
                yield pa.record_batch([pa.array(out, pa.binary())], names=["member"])

    with batch_rows(pages.sparkSession, 100):
        rows.mapInArrow(run, "member binary").select(F.col("member").cast("string").alias("value")).write.option("lineSep", "\0").text(path)


def open_file(uri: str):
    """A seekable file of any file system that pyarrow knows."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem().open_input_file("/" + uri[5:].lstrip("/"))
    system, inner = fs.FileSystem.from_uri(uri)
    return system.open_input_file(inner)


class Window:
    """Bytes of a file by place, through one buffer that moves forward."""

    def __init__(self, f, size: int, step: int):
        self.f, self.size, self.step, self.at, self.held = f, size, step, 0, b""

    def get(self, at: int, n: int) -> memoryview:
        n = min(n, self.size - at)
        if at < self.at or at + n > self.at + len(self.held):
            self.f.seek(at)
            self.at, self.held = at, self.f.read(min(max(n, self.step), self.size - at))
        return memoryview(self.held)[at - self.at : at - self.at + n]

    def find(self, what: bytes, at: int, end: int) -> int:
        """The first place in [at, end) where `what` begins, or -1."""
        while at < end:
            self.get(at, len(what))
            stop = min(end + len(what) - 1 - self.at, len(self.held))
            hit = self.held.find(what, at - self.at, stop)
            if hit >= 0:
                return self.at + hit
            at = max(at + 1, self.at + len(self.held) - len(what) + 1)
        return -1


def members(f, size: int, start: int, end: int, step: int = 1 << 18, bite: int = 1 << 13):
    """Yields (offset, decompressed bytes) of the members that start in [start, end) and hold a WARC record."""
    import zlib

    window = Window(f, size, step)

    def decompress(at: int):
        """(bytes, end of the member), or None if there is none of a WARC record at this place."""
        z, got, pos = zlib.decompressobj(31), [], at
        try:
            while not z.eof and pos < size:
                data = window.get(pos, bite)
                pos += len(data)
                got.append(z.decompress(data))
                if len(got) == 1 and not b"WARC/".startswith(got[0][:5]) and not z.eof:
                    return None
        except zlib.error:
            return None
        return (b"".join(got), pos - len(z.unused_data)) if z.eof else None

    at = start
    while (at := window.find(MAGIC, at, end)) >= 0:
        found = decompress(at)
        if found is None:
            at += 1
            continue
        if found[0].startswith(b"WARC/"):
            yield at, found[0]
        at = found[1]


def read_warc(spark: SparkSession, path: str, split: int = 1 << 22, payload: bool = False) -> DataFrame:
    """A row for each record of the archives under path; payload is null unless asked for, and for revisits.

    payload_bytes and payload_digest are those of the full payload: computed from it for a response (a digest
    that differs from the header's raises), as recorded for a revisit. Members that are no record of a response or
    revisit, or whose header or length does not hold, give no row; neither do empty files or an empty folder of
    archives. Repeated records give a row each; a record without page_id or url has nulls there.
    """

    def run(batches):
        import hashlib

        for batch in batches:
            for uri, size, start in zip(*(batch.column(i).to_pylist() for i in range(3))):
                rows, held = [], 0
                with open_file(uri) as f:
                    for _, raw in members(f, size, start, min(size, start + split)):
                        r = parse_record(raw)
                        if r is None:  # another kind of record, or a broken header
                            continue
                        if r["type"] == "response":
                            r["length"] = len(r["payload"])
                            if hashlib.sha256(r["payload"]).hexdigest() != r["digest"]:
                                raise ValueError(f"digest differs: record of page {r['page_id']} in {uri}")
                        rows.append((r["page_id"], r["url"], r["length"], r["digest"], r["type"], r["refers_to"], r["payload"] if payload and r["type"] == "response" else None))
                        held += len(rows[-1][-1] or b"")
                        if len(rows) >= 1000 or held > 1 << 22:
                            yield _batch(rows)
                            rows, held = [], 0
                yield _batch(rows)

    files = spark.read.format("binaryFile").load(path).select("path", "length").where("length > 0")
    ranges = files.select("path", "length", F.explode(F.sequence(F.lit(0).cast("long"), F.col("length") - 1, F.lit(split).cast("long"))).alias("start"))
    tasks = max(1, min(ranges.count(), 4000))  # a stated number is kept: small rows stand for much work
    return ranges.repartition(tasks).mapInArrow(run, RECORD)


def _batch(rows):
    types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
    cols = list(zip(*rows)) or [[]] * 7
    return pa.record_batch([pa.array(c, t) for c, t in zip(cols, types)], names=["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"])


def round_trip(pages: DataFrame) -> DataFrame:
    """Write pages(page_id, url, html) as archives into the shared folder and read them back: a row for every row.

    Nulls, repeats and empty tables are as write_warc() says; other columns are not read. The archives stay.
    """
    spark = pages.sparkSession
    path = new_path(spark, "warc")
    write_warc(pages, path)
    return read_warc(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
