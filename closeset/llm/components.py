"""Connected components by alternating large-star and small-star rounds, on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import drop_table, materialize


def _written(least: DataFrame) -> DataFrame:
    """The least neighbours as a table: the join with them then has a plain exchange on either side, which Spark splits
    where a node has very many edges; over an aggregate it could not."""
    return materialize(least, "least")


def _large(e: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is tied to the least of the node and its neighbours."""
    both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = _written(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")  # repeats go in the small-star that follows


def _small(e: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are tied to the least of them."""
    down = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = _written(down.groupBy("u").agg(F.min("v").alias("m")))
    tied = down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return tied.unionByName(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def _unsettled(e: DataFrame) -> DataFrame:
    """Nodes that keep edges(u > v) from being stars around least nodes: with two edges upwards, or edges both ways."""
    ends = e.select(F.col("u").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(e.select(F.col("v").alias("node"), F.lit(0).alias("up"), F.lit(1).alias("down")))
    return ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down")).where("up > 1 or (up = 1 and down = 1)")


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """edges(u long, v long) -> (node long, label long): the least node that each node reaches.

    Nodes without an edge are not listed; loops, repeats and null ends are ignored; no edges give no rows.
    Each round's edges are written to the shared folder, so lineage stays short. The rounds end when the
    edges are a forest of stars whose centres are their least nodes.
    """
    e = materialize(edges.select("u", "v").where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    for _ in range(most_rounds):
        if _unsettled(e).isEmpty():
            break
        large = materialize(_large(e), "edges")
        drop_table(e)
        e = materialize(_small(large), "edges")
        drop_table(large)
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())
