"""How many answers there are, without listing them: star sets and communities by far outnumber the pairs they come from."""

from __future__ import annotations

from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.plans.stages import cut, passing

#: A vertex of a clique is a position and a node of its keyword.
_NAMES = ("p", "x")


def _columns(m: int) -> list[str]:
    return [f"{c}{n}" for n in range(1, m + 1) for c in _NAMES]


def _grow(cliques: DataFrame, edges: DataFrame, m: int) -> DataFrame:
    """Cliques of m + 1 vertices from those of m: two that share all but the first and the last vertex, which are near.
    Vertices stand in the order of their positions, so each clique is found once."""
    left = cliques.select("r", *[F.col(f"{c}{n}") for n in range(1, m + 1) for c in _NAMES])
    right = cliques.select("r", *[F.col(f"{c}{n}").alias(f"{c}{n + 1}") for n in range(1, m + 1) for c in _NAMES])
    shared = ["r", *[f"{c}{n}" for n in range(2, m + 1) for c in _NAMES]]
    ends = edges.select("r", *[F.col(f"{c}1") for c in _NAMES], *[F.col(f"{c}2").alias(f"{c}{m + 1}") for c in _NAMES])
    return left.join(right, shared).join(ends, ends.columns, "left_semi").select("r", *_columns(m + 1))


def _spread(larger: DataFrame, m: int, l: int) -> dict[int, int]:  # noqa: E741
    """Of each radius: over all cliques of m vertices, the answers in which each of them is a centre: the product, over the
    positions beside theirs, of how many nodes there are near all of them."""
    parts = []
    for out in range(1, m + 2):
        rest = [n for n in range(1, m + 2) if n != out]
        parts.append(F.struct(*[F.col(f"{c}{n}").alias(f"{c}{k}") for k, n in enumerate(rest, 1) for c in _NAMES], F.col(f"p{out}").alias("at")))
    near = larger.select("r", F.explode(F.array(*parts)).alias("s")).select("r", "s.*")
    by = near.groupBy("r", *_columns(m), "at").agg(F.count(F.lit(1)).alias("n"))
    full = by.groupBy("r", *_columns(m)).agg(F.count(F.lit(1)).alias("held"), F.aggregate(F.collect_list("n"), F.lit(1).cast("decimal(38,0)"), lambda a, b: (a * b).cast("decimal(38,0)")).alias("n")).where(F.col("held") == l - m)
    return {x["r"]: x["n"] for x in full.groupBy("r").agg(F.sum("n").cast("long").alias("n")).collect()}


def by_radius(rows: DataFrame, radii) -> DataFrame:
    """rows(.., d) at each of the radii that they lie within, as column r."""
    at = F.array(*[F.lit(r).cast("long") for r in radii])
    return rows.withColumn("r", F.explode(F.filter(at, lambda r: r >= F.col("d"))))


def star_and_close_by_radius(content: DataFrame, pairs: DataFrame, l: int, radii) -> dict[int, tuple[int, int]]:  # noqa: E741
    """(star sets, close sets) of a query of l keywords at each radius, as many rows as star.all_setwise() and
    exact.enumerate_sets() give. All radii are counted in the same jobs.

    A close set is a clique of l vertices. A star set has a vertex near all others, its centre, and may have several: by
    inclusion and exclusion the star sets are the answers with one given centre, less those with two, and so on. Vertices
    that are centres of one answer together form a clique, so cliques of up to l vertices tell all of these sums.
    """
    if l == 1:
        return dict.fromkeys(radii, (n := content.count(), n))
    with passing(pairs.sparkSession):
        near = by_radius(pairs.where("i < j"), radii)
        edges = cut(near.select("r", F.col("i").alias("p1"), F.col("u").alias("x1"), F.col("j").alias("p2"), F.col("v").alias("x2")), "cliques")
        cliques, stars, sign = edges, dict.fromkeys(radii, 0), 1
        for m in range(1, l - 1):  # cliques of m + 1 vertices
            more = _spread(cliques, m, l)
            stars, sign = {r: n + sign * more.get(r, 0) for r, n in stars.items()}, -sign
            cliques = _grow(cliques, edges, m + 1)
            cliques = cut(cliques, "cliques") if m + 2 < l else cliques
        close = {x["r"]: x["count"] for x in cliques.groupBy("r").count().collect()}
    return {r: (n + sign * (l - 1) * close.get(r, 0), close.get(r, 0)) for r, n in stars.items()}


def star_and_close_sets(content: DataFrame, pairs: DataFrame, l: int) -> tuple[int, int]:  # noqa: E741
    """The same of pairs that all count."""
    return star_and_close_by_radius(content, pairs.withColumn("d", F.lit(0)), l, [0])[0]


def union_of_products(centres: list[list[int]]) -> int:
    """How many tuples lie in any of the products of sets; a set of each position is a whole number's bits.

    Position by position: nodes that lie in the sets of the same centres go on with these centres together, and sets of
    centres that come again are counted once. A centre whose sets all lie in those of another adds nothing.
    """
    if not centres:
        return 0
    l = len(centres[0])  # noqa: E741

    @lru_cache(maxsize=200_000)
    def count(some: frozenset, p: int) -> int:
        if p == l - 1:
            held = 0
            for c in some:
                held |= centres[c][p]
            return held.bit_count()
        kept: list[int] = []
        for c in sorted(some, key=lambda c: -sum(x.bit_count() for x in centres[c][p:])):
            if not any(all(x & ~y == 0 for x, y in zip(centres[c][p:], centres[k][p:])) for k in kept):
                kept.append(c)
        if len(kept) == 1:
            total = 1
            for x in centres[kept[0]][p:]:
                total *= x.bit_count()
            return total
        groups: list[tuple[int, frozenset]] = [(-1, frozenset())]  # nodes (bits), and the centres whose sets hold them
        for c in kept:
            own, fresh = centres[c][p], []
            for bits, of in groups:
                inside, outside = bits & own, bits & ~own
                if inside:
                    fresh.append((inside, of | {c}))
                if outside:
                    fresh.append((outside, of))
            groups = fresh
        n: dict[frozenset, int] = {}
        for bits, of in groups:
            if of:
                n[of] = n.get(of, 0) + bits.bit_count()
        return sum(k * count(of, p + 1) for of, k in n.items())

    return count(frozenset(range(len(centres))), 0)


def communities_by_radius(reach: DataFrame, l: int, radii) -> dict[int, int]:  # noqa: E741
    """How many rows star.all_setwise(reach, l) gives at each radius for centres that are any node (ci is 0): answers with a
    centre. All radii are counted in the same jobs.

    Centres that reach the same nodes count once. Each node of the first keyword is a group of its own,
    or with those that the same centres reach: the products, over
    the other keywords, of what its centres reach, and how many answers lie in any of them.
    """
    near = by_radius(reach, radii)
    if l == 1:
        found = near.groupBy("r").agg(F.count_distinct("v").alias("n")).collect()
        return dict.fromkeys(radii, 0) | {x["r"]: x["n"] for x in found}
    with passing(reach.sparkSession):
        of = near.groupBy("r", "c").agg(F.sort_array(F.collect_set(F.struct("pos", "v"))).alias("near"), F.count_distinct("pos").alias("n")).where(F.col("n") == l)
        sets = cut(of.groupBy("r", "near").agg(F.min("c").alias("c")), "centres")
        firsts = F.transform(F.filter("near", lambda x: x["pos"] == 1), lambda x: x["v"])
        rest = F.filter("near", lambda x: x["pos"] > 1)
        first = sets.select("r", "c", F.explode(firsts).alias("v1"))
        same = first.groupBy("r", "v1").agg(F.sort_array(F.collect_list("c")).alias("of")).groupBy("r", "of").agg(F.count(F.lit(1)).alias("times"), F.min("v1").alias("v1"))
        asked = same.select("r", "v1", "times", F.explode("of").alias("c")).join(sets.select("r", "c", rest.alias("near")), ["r", "c"])

        def tuples(pdf):
            seen: list[dict] = [{} for _ in range(l - 1)]
            products = set()
            for near in pdf["near"]:
                bits = [0] * (l - 1)
                for x in near:
                    at = seen[x["pos"] - 2]
                    bits[x["pos"] - 2] |= 1 << at.setdefault(x["v"], len(at))
                products.add(tuple(bits))
            return pd.DataFrame({"r": pdf["r"].iloc[:1], "n": [str(int(pdf["times"].iloc[0]) * union_of_products([list(x) for x in products]))]})

        found = asked.groupBy("r", "v1").applyInPandas(tuples, "r long, n string").groupBy("r").agg(F.sum(F.col("n").cast("decimal(38,0)")).cast("long").alias("n")).collect()
        return dict.fromkeys(radii, 0) | {x["r"]: x["n"] for x in found}


def communities(reach: DataFrame, l: int) -> int:  # noqa: E741
    """The same of rows that all count."""
    return communities_by_radius(reach.withColumn("d", F.lit(0)), l, [0])[0]
