"""Structured Streaming around the engine: keyword frequencies, close sets on the time line, incremental tables."""

from __future__ import annotations

import json
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from closeset.plans.stages import stage_dir
from closeset.sources.tables import event_time


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    reader = spark.readStream.schema(schema)
    files = reader.option("pathGlobFilter", "events*.parquet").parquet(sf_dir) if _flat(spark, sf_dir) else reader.parquet(f"{sf_dir}/events.parquet")
    return event_time(files)


def _flat(spark: SparkSession, sf_dir: str) -> bool:
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).isFile()


def run_once(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that is there now, run to its end, as a table read from where the stream wrote it.

    Append streams go to Parquet with a checkpoint; of complete ones each run renews a table, so that no rows come to the
    driver; update ones go to a memory table.
    """
    spark, key = stream.sparkSession, uuid.uuid4().hex
    base = f"{stage_dir(spark)}/closeset/stream-{key}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").start(f"{base}/out").awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    if mode == "complete":

        def renew(batch: DataFrame, batch_id: int) -> None:
            batch.write.mode("overwrite").parquet(f"{base}/out-{batch_id}")
            last[0] = batch_id

        last = [None]
        writer.foreachBatch(renew).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out-{last[0]}") if last[0] is not None else spark.createDataFrame([], stream.schema)
    writer.format("memory").queryName(f"t{key}").start().awaitTermination()
    return spark.table(f"t{key}")


def tumbling(e: DataFrame, size: str = "1 day", late: str = "10 minutes") -> DataFrame:
    """event_type counts by tumbling window."""
    n = e.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return n.select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(e: DataFrame, size: str = "2 days", slide: str = "1 day", late: str = "10 minutes") -> DataFrame:
    n = e.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return n.select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(e: DataFrame, gap: str = "6 hours", late: str = "10 minutes") -> DataFrame:
    """Bursts of a user: start, end and size."""
    n = e.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return n.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicated(e: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Replayed events are dropped while the watermark can still tell."""
    return e.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(e: DataFrame, first: str, then: str, within: str, late: str = "10 minutes") -> DataFrame:
    """Two keywords on the time line: an event of one type and a later one of another of the same user."""
    a = e.where(F.col("event_type") == first).select(F.col("user_id"), F.col("ts").alias("ts_a"), F.col("event_id").alias("a")).withWatermark("ts_a", late)
    b = e.where(F.col("event_type") == then).select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("b")).withWatermark("ts_b", late)
    return a.join(b, F.expr(f"user_id = user_b AND ts_b >= ts_a AND ts_b <= ts_a + INTERVAL {within}")).select("user_id", "a", "b")


SETS = "user_id long, v1 long, v2 long, v3 long, span_us long"


def close_sets(e: DataFrame, types: tuple[str, str, str], r_us: int, late: str = "0 seconds") -> DataFrame:
    """Triples of a user's events of three types whose times are pairwise within r_us microseconds, by state per user.

    Pairwise within r on a line means latest minus earliest within r. State keeps events no older than r before the
    watermark; a timer at the watermark drops the rest. Each triple is emitted when its last event comes.
    """

    def step(key, batches, state: GroupState):
        held = json.loads(state.get[0]) if state.exists else []
        if state.hasTimedOut:
            mark = state.getCurrentWatermarkMs() * 1000
            held = [x for x in held if x[0] >= mark - r_us]
        out = []
        rows = sorted((int(t), n, i) for pdf in batches for t, n, i in zip(pdf["us"], pdf["event_type"], pdf["event_id"]))
        for t, n, i in rows:
            mine = types.index(n)
            others = [[x for x in held if x[1] == m and abs(x[0] - t) <= r_us] for m in range(3) if m != mine]
            for x in others[0]:
                for y in others[1]:
                    if abs(x[0] - y[0]) <= r_us:
                        ids = {mine: (i, t), x[1]: (x[2], x[0]), y[1]: (y[2], y[0])}
                        times = [ids[m][1] for m in range(3)]
                        out.append((key[0], ids[0][0], ids[1][0], ids[2][0], max(times) - min(times)))
            held.append([t, mine, int(i)])
        if held:
            state.update((json.dumps(held),))
            state.setTimeoutTimestamp(max(max(x[0] for x in held) // 1000 + r_us // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=["user_id", "v1", "v2", "v3", "span_us"])

    rows = e.where(F.col("event_type").isin(*types)).withWatermark("ts", late).select("user_id", "ts", F.unix_micros("ts").alias("us"), "event_type", "event_id")
    return rows.groupBy("user_id").applyInPandasWithState(step, SETS, "held string", "append", GroupStateTimeout.EventTimeTimeout)


def close_sets_batch(e: DataFrame, types: tuple[str, str, str], r_us: int) -> DataFrame:
    """The same over a table, by equi joins on the user with a condition on times."""
    one = lambda n, p: e.where(F.col("event_type") == types[n]).select("user_id", F.col("event_id").alias(f"v{p}"), F.unix_micros("ts").alias(f"t{p}"))
    two = one(0, 1).join(one(1, 2), "user_id").where(F.abs(F.col("t1") - F.col("t2")) <= r_us)
    three = two.join(one(2, 3), "user_id").withColumn("span_us", F.greatest("t1", "t2", "t3") - F.least("t1", "t2", "t3"))
    return three.where(F.col("span_us") <= r_us).select("user_id", "v1", "v2", "v3", "span_us")


def append_postings(nodes: DataFrame, path: str):
    """Start keeping postings: each new batch of nodes adds its words to a table."""
    from closeset.operators.keywords import build_postings

    def add(batch: DataFrame, batch_id: int) -> None:
        build_postings(batch).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")  # a replayed batch replaces itself

    return nodes.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()


def refresh_answers(postings: DataFrame, dist: DataFrame, terms: list[str], r: int, path: str):
    """Start a stream-static refresh: each batch of postings renews the exact answers over all postings so far.

    Under path, postings/batch=n keeps what batch n holds of the query's words (a replayed batch replaces itself), and
    answers/batch=n all answers after it. An answer may couple nodes of any batches.
    """
    from closeset.operators.distance import content_pairs
    from closeset.operators.exact import enumerate_sets
    from closeset.operators.keywords import content_nodes, parse
    from closeset.plans.stages import cut

    words = sorted({w for _, ws in parse(terms) for w in ws})

    def renew(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        batch.where(F.col("keyword").isin(words)).select("keyword", "node_id").write.mode("overwrite").parquet(f"{path}/postings/batch={batch_id}")
        known = spark.read.schema("keyword string, node_id long, batch long").parquet(f"{path}/postings").where(F.col("batch") <= batch_id)
        content = cut(content_nodes(known.select("keyword", "node_id").distinct(), terms), "content")
        enumerate_sets(content, content_pairs(content, dist, r), len(terms)).write.mode("overwrite").parquet(f"{path}/answers/batch={batch_id}")

    return postings.writeStream.foreachBatch(renew).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()


def insert_edges(dist: DataFrame, edges: DataFrame, new: DataFrame, r_max: int) -> DataFrame:
    """dist brought up to date after new edges (both directions): only what the new edges improve goes on."""
    from closeset.plans.stages import cut

    step = edges.unionByName(new).groupBy("src", "dst").agg(F.min("w").alias("w")).select(F.col("src").alias("at"), F.col("dst").alias("to"), "w")
    settled = dist
    touched = new.select(F.col("src").alias("dst")).distinct()
    frontier = settled.join(touched, "dst", "left_semi")
    while True:
        reach = frontier.join(step, frontier["dst"] == step["at"]).select("src", F.col("to").alias("dst"), (F.col("d") + F.col("w")).alias("d"), F.col("at").alias("pred"), (F.col("hops") + 1).alias("hops")).where(F.col("d") <= r_max)
        best = reach.groupBy("src", "dst").agg(F.min(F.struct("d", "hops", "pred")).alias("b")).select("src", "dst", "b.d", "b.pred", "b.hops")
        frontier = cut(best.join(settled.select("src", "dst", F.col("d").alias("was")), ["src", "dst"], "left").where("was is null or d < was").drop("was"), "frontier")
        if frontier.isEmpty():
            return settled
        settled = cut(settled.select(*frontier.columns).join(frontier.select("src", "dst"), ["src", "dst"], "left_anti").unionByName(frontier), "dist")


