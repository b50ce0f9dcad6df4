"""Cost and accuracy measures of answers."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from closeset.model import answer_columns
from closeset.operators.distance import bounded_index


def _so_far():
    """Over the few ranked answers of one search."""
    return Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)


def delays(answers: Iterable) -> list[float]:
    """Seconds from one answer to the next of a running search."""
    out, last = [], time.monotonic()
    for _ in answers:
        now = time.monotonic()
        out.append(now - last)
        last = now
    return out


def average_delay(seconds: list[float], first: int = 50) -> float:
    """Mean time of an answer within the first answers."""
    some = seconds[:first]
    return sum(some) / len(some) if some else 0.0


def total_time(action) -> tuple[float, object]:
    """Seconds of an action, answers or not, and what it gave."""
    began = time.monotonic()
    got = action()
    return time.monotonic() - began, got


def pct_close(answers: DataFrame) -> DataFrame:
    """n_answers, pct_close: the share of answers that are close sets (column is_close), in percent to 6 digits."""
    return answers.agg(F.count(F.lit(1)).alias("n_answers"), F.round(100.0 * F.avg(F.col("is_close").cast("int")), 6).alias("pct_close"))


def average_weight_by_k(answers: DataFrame) -> DataFrame:
    """rank, avg_weight: the mean weight of the first `rank` answers, for every rank at once."""
    return answers.select("rank", F.round(F.avg("weight").over(_so_far()), 6).alias("avg_weight"))


def diameters(members: DataFrame, dist: DataFrame) -> DataFrame:
    """rank, diameter: the largest shortest distance in the graph between members(rank, node_id) of an answer.

    dist must hold every pair of members; a pair that it lacks is left out.
    """
    a, b = members.select("rank", F.col("node_id").alias("src")), members.select("rank", F.col("node_id").alias("dst"))
    far = dist.select("src", "dst", "d").join(a, "src").join(b, ["rank", "dst"]).groupBy("rank").agg(F.max("d").alias("diameter"))
    return members.select("rank").distinct().join(far, "rank", "left").na.fill(0, ["diameter"])


def diameters_within(trees: DataFrame, members: DataFrame) -> DataFrame:
    """rank, diameter inside the answer: over the edges of its own tree only."""
    import pandas as pd

    def longest(pdf):
        near: dict = {}
        for a, b, w in zip(pdf["src"], pdf["dst"], pdf["w"]):
            near.setdefault(a, []).append((b, w))
            near.setdefault(b, []).append((a, w))

        def reach(start):
            seen, todo = {start: 0}, [start]
            while todo:
                x = todo.pop()
                for y, w in near[x]:
                    if y not in seen:
                        seen[y] = seen[x] + w
                        todo.append(y)
            return max((d, n) for n, d in seen.items())

        return pd.DataFrame([(pdf["rank"].iloc[0], reach(reach(next(iter(near)))[1])[0])], columns=["rank", "diameter"])

    far = trees.groupBy("rank").applyInPandas(longest, "rank int, diameter long")
    return members.select("rank").distinct().join(far, "rank", "left").na.fill(0, ["diameter"])


def node_counts(members: DataFrame) -> DataFrame:
    """rank, n_nodes of members(rank, node_id)."""
    return members.groupBy("rank").agg(F.count_distinct("node_id").alias("n_nodes"))


def _scored(members: DataFrame, judgements: DataFrame, unlabelled: str) -> DataFrame:
    raters = judgements.select("rater").distinct()
    all_ = members.select("rank", "node_id").join(raters)
    out = all_.join(judgements, ["rater", "node_id"], "left")
    return out.na.fill(0.0, ["score"]) if unlabelled == "zero" else out.where("score is not null")


def _by_k(of_answers: DataFrame, ranks: DataFrame) -> DataFrame:
    """rank, precision: the sum of the mean relevance of the first answers over their number; an unjudged answer adds 0."""
    rel = ranks.join(of_answers.groupBy("rank").agg(F.avg("relevance").alias("relevance")), "rank", "left").na.fill(0.0, ["relevance"])
    return rel.select("rank", F.round(F.sum("relevance").over(_so_far()) / F.col("rank"), 6).alias("precision"))


def precision_nodes(members: DataFrame, judgements: DataFrame, unlabelled: str = "skip") -> DataFrame:
    """Precision for every k from scores of nodes: mean over an answer's nodes, then over raters(rater, node_id, score)."""
    per = _scored(members, judgements, unlabelled).groupBy("rank", "rater").agg(F.avg("score").alias("relevance"))
    return _by_k(per, members.select("rank").distinct())


def precision_answers(scores: DataFrame) -> DataFrame:
    """Precision for every k from one score(rater, rank, relevance) per rater and whole answer."""
    return _by_k(scores, scores.select("rank").distinct())


def whole_answer_scores(members: DataFrame, judgements: DataFrame, most_nodes: int = 8) -> DataFrame:
    """A stand-in for judges of whole answers: relevance is the least score of a node, less for answers over most_nodes
    nodes, which are harder to understand."""
    per = _scored(members, judgements, "skip").groupBy("rank", "rater").agg(F.min("score").alias("worst"))
    return per.join(node_counts(members), "rank").select("rater", "rank", (F.col("worst") * F.least(F.lit(1.0), most_nodes / F.col("n_nodes"))).alias("relevance"))


def irrelevant_share(members: DataFrame, judgements: DataFrame) -> DataFrame:
    """rank, irrelevant: the share of judged nodes that every rater scores 0."""
    per = _scored(members, judgements, "skip").groupBy("rank", "node_id").agg(F.max("score").alias("best"))
    return per.groupBy("rank").agg(F.round(F.avg((F.col("best") == 0).cast("int")), 6).alias("irrelevant"))


def duplicates(answers: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """n_answers, n_sets, n_repeats: answers that repeat a node set."""
    nodes = F.array_sort(F.array_distinct(F.array(*answer_columns(l))))
    return answers.agg(F.count(F.lit(1)).alias("n_answers"), F.count_distinct(nodes).alias("n_sets")).withColumn("n_repeats", F.col("n_answers") - F.col("n_sets"))


def reduction(content: DataFrame, nodes: DataFrame) -> DataFrame:
    """n_content, n_nodes, share: how much of the graph a search over content nodes looks at."""
    return content.agg(F.count_distinct("node_id").alias("n_content")).join(nodes.agg(F.count(F.lit(1)).alias("n_nodes"))).withColumn("share", F.round(F.col("n_content") / F.col("n_nodes"), 6))


def bounds(answers: DataFrame, optimum: int | None, l: int, r: int) -> DataFrame:  # noqa: E741
    """rank, pair_bound, weight_bound: pairs at most 2r; for the first answer, weight at most 2 (l - 1) / l times the optimum."""
    within = F.col("weight") * l <= F.lit(2 * (l - 1) * (optimum or 0))
    return answers.select("rank", (F.col("max_pair") <= 2 * r).alias("pair_bound"), F.when((F.col("rank") == 1) & F.lit(optimum is not None), within).alias("weight_bound"))


def work(df: DataFrame, name: str, **counted: Column) -> tuple[DataFrame, Observation]:
    """df that counts what runs through it: read the observation after an action (candidates, pairs, calls)."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows"), *[c.alias(n) for n, c in counted.items()]), seen


def member_distances(edges: DataFrame, members: DataFrame, r: int) -> DataFrame:
    """src, dst, d up to r between the members of few answers."""
    nodes = members.select("node_id").distinct()
    return bounded_index(edges, nodes, r).join(nodes.withColumnRenamed("node_id", "dst"), "dst", "left_semi")
