"""A graph whose edges are made only where a search goes: relations as plans, and one stored table of degrees.

Weights are those of graphs.weighted(.., "log_degree"), 1000 * log2(1 + the larger degree), so a node's own degree and
the least degree of the kind at the other end bound an edge from below before it is made: what lies beyond a search's
radius is neither read nor shuffled. Nothing is left out that a path within the radius could use.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closeset.model import KINDS, SPAN
from closeset.operators import distance
from closeset.plans.stages import cut, passing

UNIT = 1000
#: Frontiers of up to so many nodes are broadcast to a relation's scan; larger ones meet it by a shuffle.
BROADCAST = 300_000


@dataclass(frozen=True)
class Relation:
    """pairs(a, b) between two kinds of nodes, as often as rows say so."""

    pairs: DataFrame
    a: str
    b: str


def _kind() -> Column:
    return F.expr(f"cast(node_id div {SPAN} as int)")


def _weight(*deg) -> Column:
    return F.round(UNIT * F.log2(F.lit(1) + F.greatest(*deg))).cast("long")


class Relations:
    """nodes(node_id, kind, key, text) and relations; degrees(node_id, deg) is a stored table."""

    def __init__(self, nodes: DataFrame, relations: list[Relation], degrees: DataFrame):
        self.nodes, self.relations = nodes, relations
        self.deg = degrees
        rows = self.deg.groupBy(_kind().alias("kind")).agg(F.min("deg").alias("least")).collect()
        self.least = {r["kind"]: r["least"] for r in rows}

    def _ways(self):
        """pairs(at, to) and the kinds of both ends, of each relation in both directions."""
        for x in self.relations:
            for at, to, ka, kb in (("a", "b", x.a, x.b), ("b", "a", x.b, x.a)):
                if KINDS[kb] in self.least:
                    yield x.pairs.select(F.col(at).alias("at"), F.col(to).alias("to")), KINDS[ka], KINDS[kb]

    def _known(self, nodes: DataFrame, name: str) -> DataFrame:
        """nodes(node_id, d) with their degrees and kinds; nodes without edges go."""
        few = nodes.count() <= BROADCAST
        return cut(self.deg.join(F.broadcast(nodes) if few else nodes, "node_id").select("node_id", "d", "deg", _kind().alias("kind")), name)

    def _out(self, front: DataFrame, r: int) -> DataFrame | None:
        """at, to, w: edges of front(node_id, d) that end within r; None if there can be none."""
        front, out, ways = self._known(front, "front"), None, list(self._ways())
        near = [(F.col("kind") == ka) & (F.col("d") + _weight("deg", F.lit(self.least[kb])) <= r) for _, ka, kb in ways]
        if not near:
            return None
        sizes = front.agg(*[F.count(F.when(ok, 1)).alias(f"n{n}") for n, ok in enumerate(near)]).first()
        for n, ((pairs, _, _), ok) in enumerate(zip(ways, near)):
            if sizes[n]:
                own = front.where(ok).select(F.col("node_id").alias("at"), "d", "deg")
                met = pairs.join(F.broadcast(own) if sizes[n] <= BROADCAST else own, "at")
                out = met if out is None else out.unionByName(met)
        if out is None:
            return None
        far = self.deg.select(F.col("node_id").alias("to"), F.col("deg").alias("deg_to"))
        return out.join(far, "to").withColumn("w", _weight("deg", "deg_to")).where(F.col("d") + F.col("w") <= r).select("at", "to", "w")

    def index(self, sources: DataFrame, r: int, keep: bool = False) -> tuple[DataFrame, DataFrame | None]:
        """distance.bounded_index() from sources(node_id) up to r, and with keep the edges(src, dst, w) that its rounds used."""
        with passing(self.nodes.sparkSession) as stay:
            start = sources.select("node_id").distinct()
            zero = start.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"), F.lit(0).cast("long").alias("d"), F.col("node_id").alias("pred"), F.lit(0).alias("hops"))
            frontier = reached = cut(zero, "dist")
            used = zero.select("src", "dst", F.col("d").alias("w")).where("false") if keep else None
            while True:
                step = self._out(frontier.groupBy(F.col("dst").alias("node_id")).agg(F.min("d").alias("d")), r)
                if step is None:
                    break
                if keep:
                    step = cut(step, "near")
                    used = used.unionByName(step.select(F.col("at").alias("src"), F.col("to").alias("dst"), "w"))
                reach = frontier.join(step, frontier["dst"] == step["at"]).select("src", F.col("to").alias("dst"), (F.col("d") + F.col("w")).alias("d"), F.col("at").alias("pred"), (F.col("hops") + 1).alias("hops")).where(F.col("d") <= r)
                frontier = cut(distance.better(reach, reached), "frontier")
                if frontier.isEmpty():
                    break
                reached = reached.unionByName(frontier)
            return stay(distance.least(reached), "dist"), stay(used, "near") if keep else None

    def edges(self, sources: DataFrame, r: int) -> DataFrame:
        """src, dst, w in both directions: every edge that a path of at most r from sources(node_id) can use."""
        return self.two_ways(self.index(sources, r, keep=True)[1])

    def two_ways(self, used: DataFrame) -> DataFrame:
        """The edges of index(.., keep=True) in both directions, each once."""
        back = used.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
        return cut(used.unionByName(back).groupBy("src", "dst").agg(F.min("w").alias("w")), "edges")

    def _crossing(self, half: DataFrame, r: int) -> DataFrame:
        """src, dst, w in both directions: edges between nodes of half balls over which a path of at most r can go."""
        held = self._known(half.groupBy(F.col("dst").alias("node_id")).agg(F.min("d").alias("d")), "held")
        kinds = {x["kind"]: (x["n"], x["d"]) for x in held.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.min("d").alias("d")).collect()}
        out = None
        for x in self.relations:
            a, b = KINDS[x.a], KINDS[x.b]
            if a not in kinds or b not in kinds:
                continue
            at, to, ka, kb = ("a", "b", a, b) if kinds[a][0] <= kinds[b][0] else ("b", "a", b, a)
            bound = _weight("deg", F.lit(self.least[kb])) + F.lit(kinds[kb][1])
            own = held.where((F.col("kind") == ka) & (F.col("d") + bound <= r)).select(F.col("node_id").alias("src"), F.col("d").alias("d_src"), F.col("deg").alias("deg_src"))
            n = own.count()
            if not n:
                continue
            other = held.where(F.col("kind") == kb).select(F.col("node_id").alias("dst"), F.col("d").alias("d_dst"), F.col("deg").alias("deg_dst"))
            met = x.pairs.select(F.col(at).alias("src"), F.col(to).alias("dst")).join(F.broadcast(own) if n <= BROADCAST else own, "src").join(other, "dst")
            met = met.withColumn("w", _weight("deg_src", "deg_dst")).where(F.col("d_src") + F.col("w") + F.col("d_dst") <= r).select("src", "dst", "w")
            out = met if out is None else out.unionByName(met)
        if out is None:
            return half.select("src", "dst", F.col("d").alias("w")).where("false")
        out = cut(out, "crossing")
        return out.unionByName(out.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))

    def between(self, nodes: DataFrame, r: int, half: DataFrame | None = None) -> DataFrame:
        """src, dst, d of all pairs of nodes(node_id) within r, by half balls, which are made unless given."""
        half = self.index(nodes, (r + 1) // 2)[0].select("src", "dst", "d") if half is None else half
        edges = self._crossing(half, r)
        if half.count() <= BROADCAST:
            return distance.from_half_balls(half, edges, r)
        with passing(self.nodes.sparkSession) as stay:  # the shuffles of large half balls go step by step
            left = stay(distance.over_middle(half, edges, r), "left")
        with passing(self.nodes.sparkSession) as stay:
            return stay(distance.meet(left, half, r), "met")
