"""Shortest distances: bounded indexes, half balls, content pairs, and paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.plans.stages import cut


def bounded_index(edges: DataFrame, sources: DataFrame | None = None, r_max: int | None = None, most_rounds: int = 10_000) -> DataFrame:
    """src, dst, d, pred, hops of all nodes within r_max of each source (column node_id; all nodes without one).

    Rounds of a frontier that grows by one edge: candidates are combined to the best of each (src, dst) before and
    after the shuffle, and only strictly better ones go on. A round writes its frontier alone; what is settled is the
    best of all frontiers, which are put together once at the end. pred is the node before dst.
    """
    if sources is None:
        sources = edges.select(F.col("src").alias("node_id")).unionByName(edges.select(F.col("dst").alias("node_id")))
    start = sources.select("node_id").distinct()
    zero = start.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"), F.lit(0).cast("long").alias("d"), F.col("node_id").alias("pred"), F.lit(0).alias("hops"))
    frontier = reached = cut(zero, "dist")
    step = edges.select(F.col("src").alias("at"), F.col("dst").alias("to"), "w")
    for _ in range(most_rounds):
        reach = frontier.join(step, frontier["dst"] == step["at"]).select("src", F.col("to").alias("dst"), (F.col("d") + F.col("w")).alias("d"), F.col("at").alias("pred"), (F.col("hops") + 1).alias("hops"))
        if r_max is not None:
            reach = reach.where(F.col("d") <= r_max)
        frontier = cut(better(reach, reached), "frontier")
        if frontier.isEmpty():
            return cut(least(reached), "dist")
        reached = reached.unionByName(frontier)
    raise RuntimeError("distances did not settle")


def least(rows: DataFrame) -> DataFrame:
    return rows.groupBy("src", "dst").agg(F.min(F.struct("d", "hops", "pred")).alias("b")).select("src", "dst", "b.d", "b.pred", "b.hops")


def better(reach: DataFrame, reached: DataFrame) -> DataFrame:
    """The least of reach by (src, dst) where it is less than what is reached: one grouping of both, and no join."""
    both = reach.withColumn("new", F.lit(True)).unionByName(reached.withColumn("new", F.lit(False)))
    least = lambda flag: F.min(F.when(F.col("new") == flag, F.struct("d", "hops", "pred")))
    out = both.groupBy("src", "dst").agg(least(True).alias("b"), least(False).alias("was"))
    return out.where("b is not null and (was is null or b.d < was.d)").select("src", "dst", "b.d", "b.pred", "b.hops")


def from_half_balls(half: DataFrame, edges: DataFrame, r: int) -> DataFrame:
    """src, dst, d of all pairs of half's sources within r, from an index of radius r / 2 (rounded up) of both.

    A shortest path of length at most r has a node within r / 2 of both ends, or one edge that crosses the middle.
    """
    return meet(over_middle(half, edges, r), half, r)


def over_middle(half: DataFrame, edges: DataFrame, r: int) -> DataFrame:
    """src, mid, d: half balls, and what one edge out of them adds up to r."""
    to = edges.select(F.col("src").alias("dst"), F.col("dst").alias("mid"), "w")
    over = half.select("src", "dst", "d").join(to, "dst").select("src", "mid", (F.col("d") + F.col("w")).alias("d")).where(F.col("d") > r // 2)  # others end in the half ball
    left = half.select("src", F.col("dst").alias("mid"), "d").unionByName(over)
    return left.where(F.col("d") <= r).groupBy("src", "mid").agg(F.min("d").alias("d"))


def meet(left: DataFrame, half: DataFrame, r: int) -> DataFrame:
    """src, dst, d where over_middle() and a half ball have a node in common."""
    right = half.select(F.col("src").alias("dst"), F.col("dst").alias("mid"), F.col("d").alias("e"))
    met = left.join(right, "mid").select("src", "dst", (F.col("d") + F.col("e")).alias("d")).where(F.col("d") <= r)
    return met.groupBy("src", "dst").agg(F.min("d").alias("d"))


def content_distances(edges: DataFrame, content: DataFrame, r: int) -> DataFrame:
    """src, dst, d between content nodes within r, by half balls: far fewer rows than balls of radius r."""
    half = bounded_index(edges, content, (r + 1) // 2)
    return from_half_balls(half, edges, r)


def both_directions(there: DataFrame, r: int) -> DataFrame:
    """src, dst, d of directed graphs: the larger of both ways, within r."""
    back = there.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("d").alias("e"))
    return there.select("src", "dst", "d").join(back, ["src", "dst"]).select("src", "dst", F.greatest("d", "e").alias("d")).where(F.col("d") <= r)


def directed_distances(edges: DataFrame, content: DataFrame, r: int) -> DataFrame:
    """both_directions() over an index from the content nodes."""
    ends = content.select(F.col("node_id").alias("dst")).distinct()
    return both_directions(bounded_index(edges, content, r).join(ends, "dst", "left_semi"), r)


def content_pairs(content: DataFrame, dist: DataFrame, r: int) -> DataFrame:
    """i, u, j, v, d: content nodes u of keyword i and v of another keyword j within r of each other.

    A node that holds both keywords is a pair with itself at distance 0.
    """
    a = content.select(F.col("pos").alias("i"), F.col("node_id").alias("u"))
    b = content.select(F.col("pos").alias("j"), F.col("node_id").alias("v"))
    near = dist.where(F.col("d") <= r).select(F.col("src").alias("u"), F.col("dst").alias("v"), "d")
    return near.join(a, "u").join(b, "v").where("i <> j").select("i", "u", "j", "v", "d")


def expand_paths(dist: DataFrame, pairs: DataFrame, most_hops: int | None = None) -> DataFrame:
    """src, dst, a, b, w: the edges of one shortest path of each of pairs(src, dst), found backwards by pred."""
    at = pairs.select("src", "dst", F.col("dst").alias("b"))
    step = dist.select("src", F.col("dst").alias("b"), F.col("pred").alias("a"), F.col("d").alias("db")).where("a <> b")
    before = dist.select("src", F.col("dst").alias("a"), F.col("d").alias("da"))
    hops = most_hops if most_hops is not None else (dist.agg(F.max("hops")).first()[0] or 0)
    out = None
    for _ in range(hops):
        one = at.join(step, ["src", "b"]).join(before, ["src", "a"]).select("src", "dst", "a", "b", (F.col("db") - F.col("da")).alias("w"))
        one = cut(one, "path")
        out = one if out is None else out.unionByName(one)
        at = one.select("src", "dst", F.col("a").alias("b"))
    return out if out is not None else pairs.select("src", "dst", F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(0).cast("long").alias("w")).where("false")


def on_the_fly(edges: DataFrame, content: DataFrame, r: int) -> DataFrame:
    """pos, node_id, d: the distance of every node of the graph to each keyword's nearest node, without an index.

    One frontier per keyword over content and other nodes alike: what searches without an index have to explore.
    """
    settled = frontier = cut(content.select("pos", "node_id", F.lit(0).cast("long").alias("d")).distinct(), "reach")
    step = edges.select(F.col("src").alias("node_id"), F.col("dst").alias("to"), "w")
    while True:
        best = frontier.join(step, "node_id").select("pos", F.col("to").alias("node_id"), (F.col("d") + F.col("w")).alias("d")).where(F.col("d") <= r).groupBy("pos", "node_id").agg(F.min("d").alias("d"))
        frontier = cut(best.join(settled.withColumnRenamed("d", "was"), ["pos", "node_id"], "left").where("was is null or d < was").drop("was"), "reach")
        if frontier.isEmpty():
            return settled
        settled = cut(settled.join(frontier.select("pos", "node_id"), ["pos", "node_id"], "left_anti").unionByName(frontier), "reach")
