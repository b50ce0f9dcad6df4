"""Column functions, Arrow UDFs, an aggregate and a table function for SQL users."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from closeset.operators.spaces import split, whole


def all_pairs(nodes: Column) -> Column:
    """The unordered pairs of an array as structs (a, b)."""
    return F.flatten(F.transform(nodes, lambda x, i: F.transform(F.slice(nodes, i + 2, F.size(nodes)), lambda y: F.struct(x.alias("a"), y.alias("b")))))


def pair_distance(a: Column, b: Column, known: Column) -> Column:
    """The distance of two nodes by a map from 'a-b' (a <= b) to distances; 0 of a node and itself, else null."""
    return F.when(a == b, F.lit(0).cast("long")).otherwise(known[F.concat_ws("-", F.least(a, b), F.greatest(a, b))])


def pair_weight(nodes: Column, known: Column) -> Column:
    """The sum over all pairs of an answer; null if a distance is unknown."""
    return F.aggregate(all_pairs(nodes), F.lit(0).cast("long"), lambda s, p: s + pair_distance(p["a"], p["b"], known))


def is_close(nodes: Column, known: Column, r: int) -> Column:
    """Whether all pairs of an answer are within r."""
    return F.forall(all_pairs(nodes), lambda p: F.coalesce(pair_distance(p["a"], p["b"], known) <= r, F.lit(False)))


def star_cost(center: Column, nodes: Column, known: Column) -> Column:
    return F.aggregate(nodes, F.lit(0).cast("long"), lambda s, v: s + pair_distance(center, v, known))


def tokenize_udf():
    """text -> distinct lower-cased words in order, as an Arrow-batched UDF; the native form is preferred."""

    @F.pandas_udf("array<string>")
    def tokens(text: pd.Series) -> pd.Series:
        return text.fillna("").str.lower().str.split().map(lambda w: sorted(set(w)))

    return tokens


def mean_score_udaf():
    """The mean of scores as a grouped pandas aggregate; the native avg is preferred."""

    @F.pandas_udf("double")
    def mean_score(score: pd.Series) -> float:
        return float(round(score.mean(), 6)) if score.notna().any() else None

    return mean_score


@udtf(returnType="space_id: int, pos: int, fixed: bigint, banned: array<bigint>")
class SplitSpace:
    """The spaces that are left of the whole space after an answer."""

    def eval(self, answer: list):
        for n, s in enumerate(split(whole(len(answer)), tuple(answer))):
            yield from s.rows(n)


@udtf(returnType="v1: bigint, v2: bigint, v3: bigint, weight: bigint")
class CloseSets3:
    """Close sets of three keywords from arrays of pair structs (i, u, j, v, d): small searches inside SQL."""

    def eval(self, pairs: list, r: int):
        near = {(p["i"], p["u"], p["j"], p["v"]): p["d"] for p in pairs if p["d"] <= r}
        for (i, u, j, v), d in sorted(near.items()):
            if (i, j) != (1, 2):
                continue
            for (k, w, m, x), e in sorted(near.items()):
                if (k, w, m) == (1, u, 3) and (2, v, 3, x) in near:
                    yield u, v, x, d + e + near[2, v, 3, x]


def register(spark: SparkSession) -> None:
    """closeset_tokens, closeset_mean, split_space and close_sets_3 by name, for spark.sql."""
    spark.udf.register("closeset_tokens", tokenize_udf())
    spark.udf.register("closeset_mean", mean_score_udaf())
    spark.udtf.register("split_space", SplitSpace)
    spark.udtf.register("close_sets_3", CloseSets3)
