"""Quality rules with robust multivariate outliers, in DataFrame functions only.

Each text gives exact counts; its transformed, fixed-point statistic vector is held against a minimum covariance
determinant estimate for its language and source. The estimates come from concentration steps: from two robust
starts, moments of the nearest share H of a group are taken again and again, and the start of the smaller
determinant wins. All sums are of integers and quantiles are of integers of a bounded range, so that results do
not hang on the order of rows and no group is ever gathered: aggregates combine before they are shuffled.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import WORD_GAP, fresh, let, materialize

#: Share of a group that a concentration step keeps, and how many steps are taken.
H, STEPS = 0.75, 4
#: Spread (standard deviation) that is added to each statistic's own, in thousandths: finer differences are not evidence.
FLOORS = (120, 120, 150, 500, 550)
#: Groups of fewer documents take the estimate of their language; languages of fewer, that of all.
LEAST_GROUP = 200
MOST_GROUPS = 50_000
P = len(FLOORS)
#: Share of normal rows within the cut.
INSIDE = 0.975


def chi_square(x: float, odd: int) -> float:
    """Distribution function of the chi-square law of an odd number of degrees of freedom."""
    p, term = math.erf(math.sqrt(x / 2)), math.sqrt(2 * x / math.pi) * math.exp(-x / 2)
    for k in range(3, odd + 1, 2):
        p, term = p - term, term * x / k
    return p


def quantile(share: float, odd: int) -> float:
    low, high = 0.0, 1000.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi_square(mid, odd) < share else (low, mid)
    return high


def cut(inside: float = INSIDE, kept: float = H, p: int = P) -> float:
    """The distance that `inside` of normal rows keep to: a covariance over the nearest `kept` is too small by the
    factor P(chi2(p + 2) <= quantile of kept) / kept."""
    return math.sqrt(quantile(inside, p) * kept / chi_square(quantile(kept, p), p + 2))


#: A document is rejected beyond this Mahalanobis distance (of estimates over the nearest three quarters).
CUT = round(cut(), 6)
BLANKS = " \t\n\x0b\x0c\r"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _repeat_words(words: Column) -> Column:
    """Words that lie in a window of three found twice or more, by sorting (window, place) within the row."""

    def of(w: Column) -> Column:
        hashes = F.slice(F.transform(w, lambda x, i: F.xxhash64(x, F.get(w, i + 1), F.get(w, i + 2))), 1, F.greatest(F.size(w) - 2, F.lit(0)))
        return let(hashes, twice)

    def twice(h: Column) -> Column:
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(let(F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i")))), covered))

    def covered(s: Column) -> Column:
        again = F.filter(s, lambda x, k: (x["h"] == F.get(s, k + 1)["h"]) | ((k > 0) & (x["h"] == F.get(s, k - 1)["h"])))
        return let(F.sort_array(F.transform(again, lambda x: x["i"])), lambda at: F.aggregate(F.transform(at, lambda p, k: F.least(F.lit(3), F.coalesce(F.get(at, k + 1) - p, F.lit(3)))), F.lit(0), lambda x, y: x + y))

    return F.when(F.size(words) < 4, F.lit(0)).otherwise(of(words))


def counts(text: Column) -> Column:
    """A struct of the base counts and two more of a text; null counts as empty."""
    t = F.coalesce(text.cast("string"), F.lit(""))

    def of(t: Column) -> Column:
        body = F.btrim(t, F.lit(BLANKS))
        words = F.when(body == "", F.array().cast("array<string>")).otherwise(F.split(body, WORD_GAP, -1))
        lines = F.filter(F.split(t, "\n", -1), lambda x: F.btrim(x, F.lit(BLANKS)) != "")
        size = F.char_length(t)
        less = lambda chars: sum((size - F.char_length(F.replace(t, F.lit(c), F.lit(""))) for c in chars), F.lit(0))

        def from_words(w: Column) -> Column:
            return let(
                lines,
                lambda rows: F.struct(
                    F.size(w).cast("long").alias("n_words"),
                    (size - less(BLANKS)).cast("long").alias("word_chars"),
                    less("#*$%&|<>").cast("long").alias("n_symbols"),
                    (F.size(rows) - F.size(F.array_distinct(rows))).cast("long").alias("n_dup_lines"),
                    _repeat_words(w).cast("long").alias("n_repeat_words"),
                    (size - F.char_length(F.regexp_replace(t, "[A-Z!]+", ""))).cast("long").alias("n_loud"),
                    F.size(rows).cast("long").alias("n_lines"),
                ),
            )

        return let(words, from_words)

    return let(t, of)


def vector(c: Column) -> Column:
    """The transformed statistics of a text with words, as integers in thousandths: word length, shares of
    symbols, of capitals and exclamation marks, of repeated words and of repeated lines."""
    share = lambda part, whole: F.log(F.lit(1.0) + F.lit(20.0) * part / whole)
    parts = [F.log(c["word_chars"] / c["n_words"]), share(c["n_symbols"], c["word_chars"]), share(c["n_loud"], c["word_chars"]), share(c["n_repeat_words"], c["n_words"]), share(c["n_dup_lines"], c["n_lines"])]
    return F.struct(*[F.round(x * 1000).cast("long").alias(f"q{j}") for j, x in enumerate(parts)])


def _moments(rows: DataFrame) -> DataFrame:
    """Centres and a Cholesky factor of the covariance of q0.. by (g, start), and its log determinant."""
    pairs = [(j, k) for j in range(P) for k in range(j + 1)]
    m = rows.groupBy("g", "start").agg(F.count(F.lit(1)).alias("n"), *[F.sum(f"q{j}").alias(f"s{j}") for j in range(P)], *[F.sum(F.col(f"q{j}") * F.col(f"q{k}")).alias(f"s{j}_{k}") for j, k in pairs])
    n = F.col("n").cast("double")
    m = m.select("g", "start", "n", *[(F.col(f"s{j}") / n).alias(f"m{j}") for j in range(P)], *[(F.col(f"s{j}_{k}") / n - (F.col(f"s{j}") / n) * (F.col(f"s{k}") / n) + F.lit(float(FLOORS[j] ** 2) if j == k else 0.0)).alias(f"c{j}_{k}") for j, k in pairs])
    for j in range(P):
        inner = sum((F.col(f"l{j}_{i}") * F.col(f"l{j}_{i}") for i in range(j)), F.lit(0.0))
        m = m.withColumn(f"l{j}_{j}", F.sqrt(F.greatest(F.col(f"c{j}_{j}") - inner, F.lit(1.0))))
        m = m.withColumns({f"l{k}_{j}": (F.col(f"c{k}_{j}") - sum((F.col(f"l{k}_{i}") * F.col(f"l{j}_{i}") for i in range(j)), F.lit(0.0))) / F.col(f"l{j}_{j}") for k in range(j + 1, P)})
    det = sum((F.log(F.col(f"l{j}_{j}")) for j in range(P)), F.lit(0.0))
    return m.select("g", "start", *[f"m{j}" for j in range(P)], *[f"l{j}_{k}" for j, k in pairs], det.alias("det"))


def _distance(q: Column | None = None, p: Column | None = None) -> Column:
    """Squared Mahalanobis distance of q0.. under the centre and factor, by forward substitution; from two structs or from columns."""
    x = lambda name: F.col(name) if q is None else q[name]
    y = lambda name: F.col(name) if p is None else p[name]

    def step(j: int, done: list[Column]) -> Column:
        if j == P:
            return sum((d * d for d in done), F.lit(0.0))
        here = (x(f"q{j}") - y(f"m{j}") - sum((y(f"l{j}_{i}") * done[i] for i in range(j)), F.lit(0.0))) / y(f"l{j}_{j}")
        return let(here, lambda d: step(j + 1, [*done, d]))

    return step(0, [])


def _coarse(d2: Column) -> Column:
    """Squared distances as integers of a bounded range, so that exact quantiles stay small."""
    return F.least(F.floor(d2 * 64), F.lit(65535)).cast("long")


def _nearest(far: DataFrame, few: bool) -> DataFrame:
    """Of rows (g, start, d, q..) the share H of each (g, start) with the least d; ties all stay."""
    reach = far.groupBy("g", "start").agg(F.expr(f"percentile_disc({H}) WITHIN GROUP (ORDER BY d)").alias("t"))
    return far.join(F.broadcast(reach) if few else reach, ["g", "start"]).where("d <= t")


def estimate(base: DataFrame) -> DataFrame:
    """base(g, q0..) -> centre m, factor l and log determinant of each g, by concentration steps from two starts.

    Up to MOST_GROUPS groups, which are counted, what belongs to a group (some 200 bytes) is broadcast, so that the
    rows of a large group stay where they are; beyond, the joins shuffle.
    """
    q = [f"q{j}" for j in range(P)]
    mid = lambda x: F.expr(f"percentile_disc(0.5) WITHIN GROUP (ORDER BY {x})")
    centre = materialize(base.groupBy("g").agg(*[mid(x).cast("long").alias(f"m{x}") for x in q]), "centres")
    few = centre.limit(MOST_GROUPS + 1).count() <= MOST_GROUPS
    by_g = lambda rows, t: rows.join(F.broadcast(t) if few else t, "g")
    off = by_g(base, centre).select("g", *q, *[F.abs(F.col(x) - F.col(f"m{x}")).alias(f"a{x}") for x in q])
    scale = materialize(off.groupBy("g").agg(*[F.greatest(mid(f"a{x}") * F.lit(1.4826), F.lit(float(f))).alias(f"w{x}") for x, f in zip(q, FLOORS)]), "scales")
    z = [F.col(f"a{x}") / F.col(f"w{x}") for x in q]
    starts = F.array(sum((x * x for x in z), F.lit(0.0)), F.greatest(*z) * F.greatest(*z))
    far = by_g(off, scale).select("g", *q, F.posexplode(starts).alias("start", "d2")).select("g", "start", *q, _coarse(F.col("d2")).alias("d"))
    now = materialize(_moments(_nearest(far, few)), "estimates")
    for _ in range(STEPS):
        far = by_g(base, now).select("g", "start", *q, _coarse(_distance()).alias("d"))
        now = materialize(_moments(_nearest(far, few)), "estimates")
    best = now.groupBy("g").agg(F.min(F.struct(F.col("det"), F.col("start"))).alias("x")).select("g", F.col("x.start").alias("start"))
    return now.join(best, ["g", "start"]).drop("start")


def _with_small(table: DataFrame, small: DataFrame, on: Column, most_rows: int = MOST_GROUPS) -> DataFrame:
    """A left join that is broadcast if the other side has at most most_rows rows of a few hundred bytes."""
    return table.join(F.broadcast(small) if small.limit(most_rows + 1).count() <= most_rows else small, on, "left")


def judge(docs: DataFrame, columns: list[str]) -> tuple[DataFrame, str]:
    """(`columns` of docs and a struct, its name): the struct has counts, failed, far (Mahalanobis distance) and kept."""
    c, failed, v, gl, gs = fresh(docs, "__c", "__failed", "__v", "__gl", "__gs")
    part = lambda name: F.coalesce(F.col(name).cast("string"), F.lit("")) if name in docs.columns else F.lit("")
    lang = F.concat(F.lit("l:"), part("lang"))
    table = docs.select(*columns, counts(F.col("text")).alias(c), lang.alias(gl), F.concat(lang, F.lit("\ns:"), part("source")).alias(gs))
    fails = (F.col(f"{c}.n_words") < 50) | (100 * F.col(f"{c}.n_repeat_words") > 50 * F.col(f"{c}.n_words"))
    table = materialize(table.withColumn(failed, fails), "counts").withColumn(v, F.when(~F.col(failed), vector(F.col(c))))

    usable = table.where(~F.col(failed)).select(F.col(gl).alias("gl"), F.col(gs).alias("gs"), *[F.col(f"{v}.q{j}").alias(f"q{j}") for j in range(P)])
    sizes = materialize(usable.groupBy("gl", "gs").agg(F.count(F.lit(1)).alias("n")), "sizes")
    langs = sizes.groupBy("gl").agg(F.sum("n").alias("nl"))
    level = F.when(F.col("n") >= LEAST_GROUP, F.col("gs")).when(F.col("nl") >= LEAST_GROUP, F.col("gl")).otherwise("")
    place = materialize(sizes.join(langs, "gl").select("gs", "gl", level.alias("g")), "levels")
    need = place.select("g").distinct()
    base = usable.select(F.explode(F.array("gs", "gl", F.lit(""))).alias("g"), *[f"q{j}" for j in range(P)])
    found = estimate(materialize(_with_small(base, need.withColumnRenamed("g", "need"), F.col("g") == F.col("need")).where("need is not null").drop("need"), "vectors"))
    params = materialize(place.select(F.col("gs").alias("of"), "g").join(found, "g").drop("g"), "params")

    of, p, verdict = fresh(table, "__of", "__p", "__verdict")
    names = [x for x in params.columns if x != "of"]
    joined = _with_small(table, params.select(F.col("of").alias(of), F.struct(*names).alias(p)), F.col(gs) == F.col(of))
    far = F.when(~F.col(failed), F.sqrt(_distance(F.col(v), F.col(p))))
    kept = ~F.col(failed) & (F.coalesce(far, F.lit(0.0)) <= CUT)
    return joined.select(*[F.col(f"`{x}`") for x in columns], F.struct(F.col(c).alias("counts"), F.col(failed).alias("failed"), far.alias("far"), kept.alias("kept")).alias(verdict)), verdict


def quality(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, distance of each row.

    Null or blank text has no words and fails the base rules; null language or source is a group of its own;
    repeated rows are judged alike; an empty table gives no rows; columns other than doc_id, text, lang and source
    are not read. distance is null where the base rules failed.
    """
    out, v = judge(docs.select("doc_id", "text", *[x for x in ("lang", "source") if x in docs.columns]), ["doc_id"])
    return out.select("doc_id", *[F.col(f"{v}.counts.{x}").alias(x) for x in COUNTS], F.col(f"{v}.failed").alias("base_failed"), F.col(f"{v}.kept").alias("kept"), F.round(f"{v}.far", 6).alias("distance"))


def keep_good(docs: DataFrame) -> DataFrame:
    """The rows of docs(doc_id, text, lang, source, ...) that quality() keeps, with the columns of docs, whatever their names.

    Null, empty and blank texts go, as they fail the base rules; repeated rows stay or go alike; an empty table stays empty.
    """
    out, v = judge(docs, docs.columns)
    return out.where(F.col(v)["kept"]).select(*[F.col(f"`{x}`") for x in docs.columns])
