"""Star sets: answers found from a centre and the nodes nearest to it, ranked, without enumerating products.

A star set couples each keyword with a node so that one of the nodes, the centre, is within r of all others. Its
star cost is the least sum of distances from such a centre. Pairs are at most 2r apart.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from copy import copy

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closeset.model import answer_columns
from closeset.operators.spaces import Space, split, whole
from closeset.plans.stages import cut

#: Tables of so many centres are broadcast.
SMALL = 100_000
#: Answers whose weights are asked for together with the head's of a queue.
MORE = 8


def with_own(content: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs and each content node with itself at its own position."""
    own = content.select(F.col("pos").alias("i"), F.col("node_id").alias("u"), F.col("pos").alias("j"), F.col("node_id").alias("v"), F.lit(0).cast("long").alias("d"))
    return pairs.select("i", "u", "j", "v", "d").unionByName(own)


def best_batch(reach: DataFrame, spaces: list[Space], l: int) -> DataFrame:  # noqa: E741
    """space_id, star, v1..vl, center: the best star of each space, all in one job; spaces without one give no row.

    reach(ci, c, pos, v, d) tells what centres reach. For each centre the nearest allowed node of each keyword by
    (distance, id); a centre must reach all, and a content centre only itself at its own position.
    """
    rules = reach.sparkSession.createDataFrame([r for n, s in enumerate(spaces) for r in s.rows(n)], "space_id int, pos int, fixed long, banned array<long>")
    ok = F.when(F.col("fixed").isNotNull(), F.col("fixed") == F.col("v")).otherwise(~F.array_contains("banned", F.col("v")))
    near = reach.join(F.broadcast(rules), "pos").where(ok).groupBy("space_id", "ci", "c", "pos").agg(F.min(F.struct("d", "v")).alias("n"))
    stars = near.groupBy("space_id", "ci", "c").agg(F.sum("n.d").alias("star"), F.count(F.lit(1)).alias("reached"), *[F.max(F.when(F.col("pos") == p, F.col("n.v"))).alias(f"v{p}") for p in range(1, l + 1)])
    key = F.struct("star", *answer_columns(l), "c")
    best = stars.where(F.col("reached") == l).groupBy("space_id").agg(F.min(key).alias("x"))
    return best.select("space_id", "x.star", *[f"x.{c}" for c in answer_columns(l)], F.col("x.c").alias("center"))


class LocalReach:
    """What the centres of a search reach, on the driver: columns sorted by centre, position and nearness."""

    #: So many rows are held (some 50 bytes each).
    ROWS = 4_000_000

    def __init__(self, reach: DataFrame):
        rows = reach.select("ci", "c", "pos", "v", "d").toArrow()
        ci, c, pos, v, d = (rows.column(x).to_numpy() for x in ("ci", "c", "pos", "v", "d"))
        by = np.lexsort((v, d, pos, c, ci))
        ci, self.c, self.pos, self.v, self.d = ci[by], c[by], pos[by].astype(np.int16), v[by], d[by]
        new = _changes(ci, self.c)
        self.centre = np.cumsum(new) - 1
        self.start = np.append(np.flatnonzero(new), len(new))  # where each centre's rows begin
        order = np.lexsort((self.v, self.pos))
        self.at = {int(p): order[self.pos[order] == p] for p in np.unique(self.pos)}  # the rows of a position by node
        self.nodes = {p: self.v[rows] for p, rows in self.at.items()}
        self.r = None

    def within(self, r: int) -> "LocalReach":
        """The same rows for a smaller radius."""
        out = copy(self)
        out.r = r
        return out

    def _holding(self, p: int, v: int):
        """The rows in which a node is reached at a position."""
        if p not in self.at:
            return np.empty(0, np.int64)
        low, high = (np.searchsorted(self.nodes[p], v, side) for side in ("left", "right"))
        return self.at[p][low:high]

    def best(self, space: Space):
        """(star, answer, center) or None."""
        held = [self._holding(p, v) for p, v in enumerate(space.fixed, 1) if v is not None]
        rows = slice(None)
        if held:
            some = np.unique(self.centre[min(held, key=len)])
            rows = np.concatenate([np.arange(self.start[n], self.start[n + 1]) for n in some]) if len(some) else np.empty(0, np.int64)
        centre, c, pos, v, d = (x[rows] for x in (self.centre, self.c, self.pos, self.v, self.d))
        ok = np.ones(len(v), bool) if self.r is None else d <= self.r
        for p, (fixed, banned) in enumerate(zip(space.fixed, space.banned), 1):
            if fixed is not None:
                ok &= (pos != p) | (v == fixed)
            elif banned:
                ok &= (pos != p) | ~np.isin(v, list(banned))
        l, at = len(space.fixed), np.flatnonzero(ok)  # noqa: E741
        at = at[_changes(centre[at], pos[at])]  # the nearest of each centre and position
        if not len(at):
            return None
        first = np.flatnonzero(_changes(centre[at]))
        full = first[np.diff(np.append(first, len(at))) == l]
        if not len(full):
            return None
        costs = sum(d[at[full + n]] for n in range(l))
        full = full[costs == costs.min()]
        answers, own = [v[at[full + n]] for n in range(l)], c[at[full]]
        n = np.lexsort((own, *reversed(answers)))[0]
        return int(costs.min()), tuple(int(x[n]) for x in answers), int(own[n])


def _changes(*columns):
    """Where sorted columns differ from the row before; the first row does."""
    out = np.ones(len(columns[0]), bool)
    if len(out):
        out[1:] = np.logical_or.reduce([x[1:] != x[:-1] for x in columns])
    return out


class PairDistances:
    """d of pairs (src, dst) like a dictionary: many in sorted columns, and what is learnt later beside them."""

    def __init__(self, rows: DataFrame):
        rows = rows.select("src", "dst", "d").toArrow()
        src, dst, d = (rows.column(x).to_numpy() for x in ("src", "dst", "d"))
        by = np.lexsort((dst, src))
        self.src, self.dst, self.d, self.later = src[by], dst[by], d[by], {}

    def get(self, pair, default=None):
        if pair in self.later:
            return self.later[pair]
        low, high = (np.searchsorted(self.src, pair[0], side) for side in ("left", "right"))
        n = low + np.searchsorted(self.dst[low:high], pair[1])
        return int(self.d[n]) if n < high and self.dst[n] == pair[1] else default

    def __contains__(self, pair) -> bool:
        return self.get(pair) is not None

    def __getitem__(self, pair) -> int:
        found = self.get(pair)
        if found is None:
            raise KeyError(pair)
        return found

    def __setitem__(self, pair, d: int) -> None:
        self.later[pair] = d


def _ends(answer) -> list[tuple[int, int]]:
    return [(min(a, b), max(a, b)) for n, a in enumerate(answer) for b in answer[n + 1 :] if a != b]


class LocalWeights:
    """Pair weights of answers from content distances up to 2r on the driver, for small searches."""

    def __init__(self, wide: DataFrame):
        self.d = {(r["src"], r["dst"]): r["d"] for r in wide.where("src < dst").select("src", "dst", "d").collect()}

    def __call__(self, answers: list) -> list[int]:
        return [sum(self.d[e] for e in _ends(a)) for a in answers]


class WideWeights:
    """The same from a distributed table: a job looks up the pairs of the few new answers of a step."""

    def __init__(self, wide: DataFrame):
        self.wide = wide.select("src", "dst", "d")

    def __call__(self, answers: list) -> list[int]:
        asked = [(n, a, b) for n, answer in enumerate(answers) for a, b in _ends(answer)]
        if not asked:
            return [0] * len(answers)
        rows = self.wide.sparkSession.createDataFrame(asked, "n int, src long, dst long")
        got = {r["n"]: r["d"] for r in self.wide.join(F.broadcast(rows), ["src", "dst"]).groupBy("n").agg(F.sum("d").alias("d")).collect()}
        return [got.get(n, 0) for n in range(len(answers))]


class AskedWeights:
    """The same where no table of distances is stored. pairs(u, v, d) has those within r; between(nodes, r) gives longer
    ones, for all nodes of a query where these are at most FEW, else for the nodes of the answers that ask.

    A pair beyond r is no farther apart than by way of another node of its answer that is near both, so between() needs
    no more than that, which for the first answers is far less than 2r. The answers that are likely to come ask first.
    """

    FEW = 3000

    def __init__(self, pairs: DataFrame, between, likely: list, every: list | None = None):
        self.pairs = pairs.where("u < v").select(F.col("u").alias("src"), F.col("v").alias("dst"), "d")
        self.between, self.every, self.d = between, every, {}
        self.known: set = set()  # nodes whose pairs within r are in d
        self.reach = 0  # every pair of `every` up to this is in d
        if every:
            self._near(set(every))
        self._ask(likely)

    def _near(self, nodes: set) -> None:
        rows = self.pairs.sparkSession.createDataFrame([(n,) for n in sorted(nodes | self.known)], "n long")
        a, b = F.broadcast(rows.withColumnRenamed("n", "src")), F.broadcast(rows.withColumnRenamed("n", "dst"))
        for x in self.pairs.join(a, "src").join(b, "dst").groupBy("src", "dst").agg(F.min("d").alias("d")).collect():
            self.d[x["src"], x["dst"]] = x["d"]
        self.known |= nodes

    def _ask(self, answers: list) -> None:
        new = {v for a in answers for v in a} - self.known
        if new:
            self._near(new)
        at = lambda a, b: 0 if a == b else self.d.get((min(a, b), max(a, b)))
        far: dict = {}
        for answer in answers:
            for a, b in _ends(answer):
                if (a, b) not in self.d:
                    most = min(at(a, c) + at(c, b) for c in answer if c not in (a, b) and at(a, c) is not None and at(c, b) is not None)
                    far[a, b] = min(most, far.get((a, b), most))
        if not far:
            return
        most = max(far.values())
        if self.every:
            most = self.reach = max(most, self.reach + self.reach // 10)
        for x in self.between(sorted(self.every or {v for e in far for v in e}), most).where("src < dst").select("src", "dst", "d").collect():
            self.d[x["src"], x["dst"]] = x["d"]

    def __call__(self, answers: list) -> list[int]:
        self._ask(answers)
        return [sum(self.d[e] for e in _ends(a)) for a in answers]


class BoundedWeights(AskedWeights):
    """AskedWeights that a search need not ask for every answer: bounds() tells between what an answer's weight lies from the
    pairs within r, and only an answer that comes to the head of the queue is asked for exactly.

    Pairs up to LocalReach.ROWS are held on the driver. One object serves searches at all radii up to r.
    """

    def __init__(self, pairs: DataFrame, between, r: int):
        super().__init__(pairs, between, [])
        self.r, self.held = r, self.pairs.count() <= LocalReach.ROWS // 2
        if self.held:
            self.d = PairDistances(self.pairs.groupBy("src", "dst").agg(F.min("d").alias("d")))

    def _near(self, nodes: set) -> None:
        if not self.held:
            super()._near(nodes)

    def bounds(self, answers: list) -> list[tuple[int, int]]:
        """The least and the most that each answer can weigh; the same where it is known."""
        new = {v for a in answers for v in a} - self.known
        if new and not self.held:
            self._near(new)
        at = lambda a, b: 0 if a == b else self.d.get((min(a, b), max(a, b)))
        out = []
        for answer in answers:
            least = most = 0
            for a, b in _ends(answer):
                d = at(a, b)
                least += self.r + 1 if d is None else d
                most += min(at(a, c) + at(c, b) for c in answer if c not in (a, b) and at(a, c) is not None and at(c, b) is not None) if d is None else d
            out.append((least, most))
        return out

    def least(self, answers: list) -> list[int]:
        return [low for low, _ in self.bounds(answers)]

    def settle(self, likely: list[list], k: int) -> None:
        """Ask together for those of some lists of answers that may be among the first k of their list."""
        asked = set()
        for answers in likely:
            got = self.bounds(answers)
            most = sorted(high for _, high in got)[:k]
            asked |= {a for a, (low, high) in zip(answers, got) if low < high and low <= most[-1]}
        self._ask(sorted(asked))


def enumerate_loop(reach: DataFrame | LocalReach, l: int, k: int | None, rank_by: str = "pair", weights=None, mode: str = "local", batch: int = 1, work: dict | None = None) -> Iterator[tuple]:  # noqa: E741
    """Yields (queue key, star, answer, center): the best of the queue, then its space split, and so on.

    rank_by 'pair' orders the queue by pair weight (weights gives those of answers), 'star' by star cost. mode
    'batched' finds the best stars of all new spaces in one Spark job; batch > 1 splits that many heads of the queue
    together, which changes neither answers nor order, since an answer is only given out while it is the head. work
    counts spaces searched ("calls") and the longest queue ("queue").
    """
    work = {} if work is None else work
    work.update(calls=0, queue=0)
    local = None if mode != "local" else reach if isinstance(reach, LocalReach) else LocalReach(reach)

    def find(spaces: list[Space]) -> list:
        """(best star or None, its pair weight, space) of each space."""
        if not spaces:
            return []
        work["calls"] += len(spaces)
        if local is not None:
            got = {n: local.best(s) for n, s in enumerate(spaces)}
        else:
            got = {r["space_id"]: (r["star"], tuple(r[c] for c in answer_columns(l)), r["center"]) for r in best_batch(reach, spaces, l).collect()}
        hits = [n for n in range(len(spaces)) if got.get(n)]
        if rank_by != "pair":
            keys = [got[n][0] for n in hits]
        elif lazy:
            keys = weights.bounds([got[n][1] for n in hits])
        else:
            keys = weights([got[n][1] for n in hits])
        return [(got[n], key, spaces[n], n) for n, key in zip(hits, keys)]

    def entry(found, key, space):
        """An entry whose weight is not known stands at the least that it can be."""
        star, answer, center = found
        at = next(tick)
        if lazy:
            if key[0] < key[1]:
                loose[at] = key[1]
            key = key[0]
        return (key, answer, star, center, at, space)

    lazy = rank_by == "pair" and isinstance(weights, BoundedWeights)
    loose: dict[int, int] = {}
    tick = iter(range(1 << 62))
    queue: list = []
    children: dict[int, list] = {}
    for found, key, s, _ in find([whole(l)]):
        heapq.heappush(queue, entry(found, key, s))
    n = 0
    while queue and (k is None or n < k):
        head = heapq.heappop(queue)
        if head[4] in loose:
            some = [head, *(e for e in queue if e[4] in loose and e[0] <= min(loose[head[4]], loose[e[4]]))][:MORE]
            asked = {e[4]: w for e, w in zip(some, weights([e[1] for e in some]))}
            for at in asked:
                del loose[at]
            queue = [(asked.get(e[4], e[0]), *e[1:]) for e in [head, *queue]]
            heapq.heapify(queue)
            continue
        if head[4] not in children:
            some = [head, *(e for e in heapq.nsmallest(batch - 1, queue) if e[4] not in children)]
            parts = [(e[4], s) for e in some for s in split(e[5], e[1])]
            for e in some:
                children[e[4]] = []
            for found, key, s, at in find([s for _, s in parts]):
                children[parts[at][0]].append(entry(found, key, s))
        for child in children.pop(head[4]):
            heapq.heappush(queue, child)
        work["queue"] = max(work["queue"], len(queue))
        n += 1
        yield head[0], head[2], head[1], head[3]


def reach_content(content: DataFrame, pairs: DataFrame) -> DataFrame:
    """ci, c, pos, v, d: nodes that a centre c of keyword ci reaches; at its own position only itself."""
    return with_own(content, pairs).select(F.col("i").alias("ci"), F.col("u").alias("c"), F.col("j").alias("pos"), "v", "d")


def reach_all(content: DataFrame, dist: DataFrame, r: int) -> DataFrame:
    """The same for centres that are any node of the graph (ci is 0); dist goes out from the content nodes."""
    near = dist.where(F.col("d") <= r).select(F.col("src").alias("node_id"), F.col("dst").alias("c"), "d")
    return near.join(content, "node_id").select(F.lit(0).alias("ci"), "c", "pos", F.col("node_id").alias("v"), "d")


def _full_centres(reach: DataFrame, l: int) -> DataFrame:  # noqa: E741
    held = reach.groupBy("ci", "c").agg(F.count_distinct("pos").alias("n")).where(F.col("n") == l).select("ci", "c")
    return reach.join(held, ["ci", "c"], "left_semi")


def first_centres(reach: DataFrame, l: int, k: int) -> DataFrame:  # noqa: E741
    """The rows of reach that the first k star sets by star cost can come from; nothing else goes.

    The best stars of single centres, without repeats, give k costs that the k-th answer cannot exceed. A row whose
    own best star at its centre is dearer than the k-th of them is in none of the first k; ties stay.
    """
    near = reach.groupBy("ci", "c", "pos").agg(F.min(F.struct("d", "v")).alias("b"))
    own = near.groupBy("ci", "c").agg(F.count(F.lit(1)).alias("n"), F.sum("b.d").alias("best"), F.sort_array(F.collect_list(F.struct("pos", "b.v"))).alias("answer")).where(F.col("n") == l)
    own = cut(own.select("ci", "c", "best", "answer"), "centres")
    costs = [x["best"] for x in own.groupBy("answer").agg(F.min("best").alias("best")).orderBy("best").limit(k).collect()]
    most = costs[-1] if len(costs) == k else None
    if most is None:
        return reach.join(own.select("ci", "c"), ["ci", "c"], "left_semi")
    kept = own.where(F.col("best") <= most).select("ci", "c", "best")
    kept = F.broadcast(kept) if kept.count() <= SMALL else kept
    some = cut(reach.join(kept, ["ci", "c"]), "reach")
    least = some.groupBy("ci", "c", "pos").agg(F.min("d").alias("least"))
    return some.join(least, ["ci", "c", "pos"]).where(F.col("best") - F.col("least") + F.col("d") <= most).select(*reach.columns)


def all_setwise(reach: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """v1..vl, star, center of every star set: the product of what each full centre reaches, the best centre of each."""
    reach = _full_centres(reach, l)
    out = None
    for p in range(1, l + 1):
        side = reach.where(F.col("pos") == p).select("ci", "c", F.col("v").alias(f"v{p}"), F.col("d").alias("__d"))
        out = side.withColumnRenamed("__d", "star") if out is None else out.join(side, ["ci", "c"]).withColumn("star", F.col("star") + F.col("__d")).drop("__d")
    v = answer_columns(l)
    return out.groupBy(*v).agg(F.min(F.struct("star", "c")).alias("b")).select(*v, "b.star", F.col("b.c").alias("center"))


def cheapest(reach: DataFrame, l: int, k: int) -> DataFrame:  # noqa: E741
    """v1..vl, star, center of the first k star sets by (star, v1..vl), in one job and without a loop.

    Of each centre only the k nearest nodes per keyword and, keyword by keyword, the k cheapest partial answers can
    be among the first k; window group limits cut both before the shuffle's sort.
    """
    v = answer_columns(l)
    near = Window.partitionBy("ci", "c", "pos").orderBy("d", "v")
    reach = _full_centres(reach, l).withColumn("n", F.row_number().over(near)).where(F.col("n") <= k).drop("n")
    out = None
    for p in range(1, l + 1):
        side = reach.where(F.col("pos") == p).select("ci", "c", F.col("v").alias(f"v{p}"), F.col("d").alias("__d"))
        if out is None:
            out = side.withColumnRenamed("__d", "star")
            continue
        out = out.join(side, ["ci", "c"]).withColumn("star", F.col("star") + F.col("__d")).drop("__d")
        cheap = Window.partitionBy("ci", "c").orderBy("star", *v[:p])
        out = out.withColumn("n", F.row_number().over(cheap)).where(F.col("n") <= k).drop("n")
    out = out.groupBy(*v).agg(F.min(F.struct("star", "c")).alias("b")).select(*v, "b.star", F.col("b.c").alias("center"))
    return out.orderBy("star", *v).limit(k)


def topk_setwise(reach: DataFrame, l: int, k: int) -> DataFrame:  # noqa: E741
    """rank, v1..vl, star, center of the first k star sets."""
    v = answer_columns(l)
    return cheapest(reach, l, k).withColumn("rank", F.row_number().over(Window.orderBy("star", *v)).cast("int")).select("rank", *v, "star", "center")


def with_weights(answers: DataFrame, dist: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """answers with weight and max_pair from dist(src, dst, d); null where dist does not reach a pair."""
    v = answer_columns(l)
    out = answers.withColumns({"weight": F.lit(0).cast("long"), "max_pair": F.lit(0).cast("long")})
    for n, a in enumerate(v):
        for b in v[n + 1 :]:
            side = dist.select(F.col("src").alias("__a"), F.col("dst").alias("__b"), F.col("d").alias("__d"))
            out = out.join(side, (F.col(a) == F.col("__a")) & (F.col(b) == F.col("__b")), "left").withColumn("__d", F.when(F.col(a) == F.col(b), F.lit(0)).otherwise(F.col("__d")))
            out = out.withColumns({"weight": F.col("weight") + F.col("__d"), "max_pair": F.when(F.col("__d").isNotNull() & F.col("max_pair").isNotNull(), F.greatest("max_pair", "__d"))}).drop("__a", "__b", "__d")
    return out


def close_only(answers: DataFrame, pairs: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """The answers all of whose pairs are within r, with weight and max_pair."""
    near = pairs.groupBy(F.col("u").alias("src"), F.col("v").alias("dst")).agg(F.min("d").alias("d"))
    return with_weights(answers, near, l).where("max_pair is not null and weight is not null")


def dedupe(answers: DataFrame, l: int) -> DataFrame:  # noqa: E741
    """Of answers (with rank) of one node set the first by rank stays."""
    nodes = F.array_sort(F.array_distinct(F.array(*answer_columns(l))))
    first = Window.partitionBy("__set").orderBy("rank")
    return answers.withColumn("__set", nodes).withColumn("__n", F.row_number().over(first)).where("__n = 1").drop("__set", "__n")
