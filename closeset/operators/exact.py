"""All close sets, by joining keyword after keyword and dropping what is not pairwise within r at once."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closeset.model import answer_columns
from closeset.operators.keywords import set_sizes
from closeset.plans.stages import cut, order_terms


def _v(p: int) -> str:
    return f"v{p}"


def enumerate_sets(content: DataFrame, pairs: DataFrame, l: int, order: str = "given", bound: int | None = None, dist: DataFrame | None = None) -> DataFrame:  # noqa: E741
    """v1..vl, weight, max_pair of every close set, in no order.

    Each step is an equi join of the partial sets with the pairs of the first node, then one on two columns with the
    pairs of each other node: never a product. order 'size' starts from the rarest keywords. bound drops partial
    sets that are already heavier, which is safe since weights only grow. A keyword without nodes gives no rows.
    """
    seq = order_terms(set_sizes(content, l)) if order == "size" else list(range(1, l + 1))
    first = seq[0]
    out = content.where(F.col("pos") == first).select(F.col("node_id").alias(_v(first)), F.lit(0).cast("long").alias("weight"), F.lit(0).cast("long").alias("max_pair"))
    for n, p in enumerate(seq[1:], 1):
        for k, q in enumerate(seq[:n]):
            side = pairs.where((F.col("i") == q) & (F.col("j") == p)).select(F.col("u").alias(_v(q)), F.col("v").alias(_v(p)), F.col("d").alias("__d"))
            out = out.join(side, [_v(q)] if k == 0 else [_v(q), _v(p)])
            out = out.withColumns({"weight": F.col("weight") + F.col("__d"), "max_pair": F.greatest("max_pair", "__d")}).drop("__d")
            if bound is not None:
                out = out.where(F.col("weight") <= bound)
    return out.select(*answer_columns(l), "weight", "max_pair")


def rank(answers: DataFrame, l: int, k: int | None = None, by: str = "weight") -> DataFrame:  # noqa: E741
    """answers with rank by (`by`, v1..vl): the first k through a top-k; all through a range partitioning, whose
    parts are numbered by themselves and shifted by the sizes of the parts before, so no task sees all rows."""
    keys = [by, *answer_columns(l)]
    if k is not None:
        top = answers.orderBy(*keys).limit(k)
        return top.withColumn("rank", F.row_number().over(Window.orderBy(*keys)).cast("int")).select("rank", *answers.columns)
    parts = cut(answers.repartitionByRange(*keys).withColumn("__part", F.spark_partition_id()), "ranges")
    before = parts.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = before.select("__part", (F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).alias("__before"))  # a row for each part
    own = F.row_number().over(Window.partitionBy("__part").orderBy(*keys))
    return parts.join(F.broadcast(before), "__part").withColumn("rank", (own + F.col("__before")).cast("int")).select("rank", *answers.columns)


def best(content: DataFrame, pairs: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """The close set of least weight, at most one row."""
    return enumerate_sets(content, pairs, l).orderBy("weight", *answer_columns(l)).limit(1)


def topk(content: DataFrame, pairs: DataFrame, l: int, k: int) -> DataFrame:  # noqa: E741
    """The k lightest close sets. A bound from star sets that are close sets themselves cuts partial sets early."""
    from closeset.operators.star import close_only, reach_content, topk_setwise

    seed = close_only(topk_setwise(reach_content(content, pairs), l, 4 * k), pairs, l)
    weights = [r["weight"] for r in seed.select("weight").orderBy("weight").limit(k).collect()]
    return rank(enumerate_sets(content, pairs, l, bound=weights[-1] if len(weights) == k else None), l, k)
