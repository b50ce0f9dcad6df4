"""Communities: cores found from any node of the graph, and all nodes within r of the whole core."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.model import answer_columns
from closeset.operators.exact import rank
from closeset.operators.star import all_setwise, cheapest, reach_all, topk_setwise


def named(cores: DataFrame) -> DataFrame:
    return cores.withColumnsRenamed({"star": "cost", "center": "best_center"})


def topk(content: DataFrame, dist: DataFrame, l: int, r: int, k: int) -> DataFrame:  # noqa: E741
    """rank, v1..vl, cost, best_center of the k best cores; dist goes out from the content nodes to any node."""
    return named(topk_setwise(reach_all(content, dist, r), l, k))


def every(content: DataFrame, dist: DataFrame, l: int, r: int, stop_at: int | None = None) -> DataFrame:  # noqa: E741
    """v1..vl, cost, best_center of all cores, or of the best `stop_at`: then no centre goes beyond as many partial answers."""
    reach = reach_all(content, dist, r)
    out = all_setwise(reach, l) if stop_at is None else cheapest(reach, l, stop_at)
    return named(out)


def members(cores: DataFrame, dist: DataFrame, l: int, r: int) -> DataFrame:  # noqa: E741
    """rank, node_id, is_core: the core and every node within r of each core node, for cores with a rank."""
    core = cores.select("rank", F.explode(F.array_distinct(F.array(*answer_columns(l)))).alias("v"))
    need = core.groupBy("rank").agg(F.count(F.lit(1)).alias("need"))
    near = dist.where(F.col("d") <= r).select(F.col("src").alias("v"), F.col("dst").alias("node_id"))
    hit = core.join(near, "v").groupBy("rank", "node_id").agg(F.count(F.lit(1)).alias("n")).join(need, "rank").where("n = need").select("rank", "node_id")
    own = core.select("rank", F.col("v").alias("node_id"))
    return hit.unionByName(own).distinct().join(own.withColumn("is_core", F.lit(True)), ["rank", "node_id"], "left").na.fill(False, ["is_core"])


def rank_by_center(answers: DataFrame, content: DataFrame, dist: DataFrame, l: int, r: int) -> DataFrame:  # noqa: E741
    """answers (v1..vl) with cost, the least sum of distances to a node of the graph within r of all, and its rank."""
    v = answer_columns(l)
    named = answers.select(*v).distinct()
    near = dist.where(F.col("d") <= r).select(F.col("src").alias("x"), F.col("dst").alias("c"), "d")
    out = None
    for p in v:
        side = near.withColumnsRenamed({"x": p, "d": f"d_{p}"})
        out = named.join(side, p) if out is None else out.join(side, [p, "c"])
    cost = sum((F.col(f"d_{p}") for p in v), F.lit(0))
    out = out.withColumn("cost", cost).groupBy(*v).agg(F.min("cost").alias("cost"))
    return rank(out, l, by="cost")
