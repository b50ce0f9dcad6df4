"""Sources and sinks: checked Parquet scans, edge lists in text formats, bucketed tables, answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from closeset.model import EDGES

#: Columns that each table must have; others may follow.
COLUMNS = {
    "region": ("r_regionkey", "r_name"),
    "nation": ("n_nationkey", "n_name", "n_regionkey"),
    "customer": ("c_custkey", "c_name", "c_nationkey", "c_mktsegment"),
    "supplier": ("s_suppkey", "s_name", "s_nationkey"),
    "part": ("p_partkey", "p_name", "p_brand", "p_type"),
    "orders": ("o_orderkey", "o_custkey", "o_orderpriority"),
    "lineitem": ("l_orderkey", "l_partkey", "l_suppkey"),
    "events": ("event_id", "ts", "user_id", "event_type"),
    "documents": ("doc_id", "text"),
    "labels": ("doc_id", "quality", "toxic"),
    "pages": ("page_id", "url", "html"),
    "conversations": ("conv_id", "turn", "role", "text"),
    "embeddings": ("vec_id", "embedding", "label"),
    "benchmark": ("item_id", "text"),
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name; columns are pruned and filters pushed down by Catalyst."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = set(COLUMNS.get(name, ())) - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return event_time(df) if name == "events" else df


def event_time(events: DataFrame) -> DataFrame:
    """events with ts as an instant: watermarks do not take times without a zone."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views of all tables, for SQL users."""
    for name in COLUMNS:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """An edge list with an explicit schema: parquet, csv, json, or text of tab-separated lines."""
    if kind == "text":
        part = F.split("value", "\t")
        return spark.read.text(path).select(part[0].cast("long").alias("src"), part[1].cast("long").alias("dst"), part[2].cast("long").alias("w"), part[3].alias("etype"))
    return spark.read.schema(EDGES).options(**options).format(kind).load(path)


def write_edges(edges: DataFrame, path: str, kind: str = "parquet") -> None:
    if kind == "text":
        edges.select(F.concat_ws("\t", "src", "dst", "w", "etype").alias("value")).write.text(path)
    else:
        edges.select("src", "dst", "w", "etype").write.format(kind).save(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> DataFrame:
    """A table bucketed and sorted by key: joins and lookups on key then need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(table)
    return df.sparkSession.table(table)


def write_banded(dist: DataFrame, path: str, band: int = 1000) -> None:
    """Distances partitioned by band, so that a small radius reads little; a full band is written by many tasks, by source."""
    banded = dist.withColumn("band", F.expr(f"cast(d div {band} as int)"))
    banded.repartitionByRange("band", "src").sortWithinPartitions("band", "src", "d").write.partitionBy("band").parquet(path)


def read_banded(spark: SparkSession, path: str, r: int, band: int = 1000) -> DataFrame:
    return spark.read.parquet(path).where((F.col("band") <= r // band) & (F.col("d") <= r)).drop("band")


def write_answers(answers: DataFrame, path: str, kind: str = "parquet") -> None:
    answers.write.format(kind).save(path)


class RingSource(DataSource):
    """A generated graph for tests: a ring of `size` nodes with unit edges of 1000, in `parts` partitions."""

    @classmethod
    def name(cls):
        return "closeset_ring"

    def schema(self):
        return EDGES

    def reader(self, schema):
        return RingReader(int(self.options.get("size", 10)), int(self.options.get("parts", 2)))


class RingReader(DataSourceReader):
    def __init__(self, size: int, parts: int):
        self.size, self.parts = size, parts

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        import pyarrow as pa

        for start in range(partition.value, self.size, self.parts * 10_000):
            at = list(range(start, min(self.size, start + self.parts * 10_000), self.parts))
            to = [(i + 1) % self.size for i in at]
            n = 2 * len(at)
            yield pa.RecordBatch.from_arrays([pa.array(at + to, pa.int64()), pa.array(to + at, pa.int64()), pa.array([1000] * n, pa.int64()), pa.array(["ring"] * n)], names=["src", "dst", "w", "etype"])
