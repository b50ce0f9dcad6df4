"""URL filter: path rules first, then trust and distrust that run over the graph of hosts. DataFrame functions only.

Host edges are the absolute links of pages, and an edge from each domain to its subdomains: a domain vouches for
them and answers for them, while they do not touch each other. Seeds come from the rules alone: trust starts at pages
that rules allow and runs along edges, distrust at pages that rules block and runs against them. Masses are integers
(UNIT is a page), so sums are the same in any order; they stay within 64 bits up to 46 billion pages, and a host of one
page with fifty million links still passes something on. A round moves half of a host's mass, and what started at a
host is never lost (the series form of personalised PageRank without its common factor). A host is blocked if its
distrust is over SHARE of its pages plus its trust.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import materialize

RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
#: Rounds, the mass of one page, and the share beyond which distrust blocks.
ROUNDS, UNIT, SHARE = 8, 100_000_000, 0.5
URL = "://([^/?#]*)([^?#]*)"
LINK = "href\\s*=\\s*[\"']?(?:https?:)?//([^/?#\\s\"'<>]+)"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, URL, 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, URL, 2), F.lit(""))


def rule_for(host: Column, path: Column, rules=RULES) -> Column:
    """A struct of the longest rule that fits and its verdict, or null; of equal lengths a blocking one wins."""
    out = F.lit(None).cast("struct<verdict:string,rule:string>")
    for verdict, rule in sorted(rules, key=lambda r: (len(r[1]), r[0] == "block", r[1])):  # a later one overrides
        name, _, rest = rule.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + rest)
        out = F.when(fits, F.struct(F.lit(verdict).alias("verdict"), F.lit(rule).alias("rule"))).otherwise(out)
    return out


def host_edges(pages: DataFrame) -> DataFrame:
    """src, dst, w: how often pages of one host link to another by absolute links, hosts lower-cased."""
    html = pages.where(F.contains(F.col("html"), F.lit("//"))).select(host_of(F.col("url")).alias("src"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(LINK), F.lit(1)))).alias("dst"))
    return html.select("src", F.translate("dst", UPPER, LOWER).alias("dst")).where("src <> '' and src <> dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))


def _parent(host: Column) -> Column:
    """The host without its first label, if two labels are left; else null."""
    labels = F.split(host, "\\.")
    return F.when(F.size(labels) > 2, F.array_join(F.slice(labels, F.lit(2), F.size(labels)), "."))


def _spread(seeds: DataFrame, edges: DataFrame, rounds: int) -> DataFrame:
    """host, mass: seeds(host, mass) plus what arrives over edges(src, dst, w, total) in so many rounds."""
    now = seeds
    for i in range(rounds):
        moved = edges.join(now, edges["src"] == now["host"]).select(F.col("dst").alias("host"), (F.expr("mass div (2 * total)") * F.col("w")).alias("mass"))
        now = seeds.unionByName(moved).groupBy("host").agg(F.sum("mass").alias("mass")).where("mass > 0")
        if i % 4 == 3:
            now = materialize(now, "mass")
    return now


def judge_hosts(pages: DataFrame, rules=RULES, share: float = SHARE) -> DataFrame:
    """host, n_pages, trust, distrust, blocked of each host with a page of pages(page_id, url, html).

    Pages without a host have none. A link found often on a page counts once, one to the page's own host not at all;
    null html has no links. Repeated rows count each. An empty table gives no rows; other columns are not read.
    """
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    verdict = rule_for(host, path, rules)["verdict"]
    hosts = pages.select(host.alias("host"), verdict.alias("v")).where("host <> ''").groupBy("host")
    hosts = materialize(hosts.agg(F.count(F.lit(1)).alias("n_pages"), F.count_if(F.col("v") == "allow").alias("n_allow"), F.count_if(F.col("v") == "block").alias("n_block")), "hosts")

    links = materialize(host_edges(pages), "links")
    chain = hosts.select("host").unionByName(links.select(F.col("dst").alias("host"))).distinct()
    ties = chain.select(F.col("host").alias("a"), _parent(F.col("host")).alias("b")).where("b is not null")
    tied = ties.select(F.col("b").alias("src"), F.col("a").alias("dst"))
    edges = materialize(links.unionByName(tied.withColumn("w", F.lit(1).cast("long"))).groupBy("src", "dst").agg(F.sum("w").alias("w")), "edges")
    out_of = edges.join(edges.groupBy("src").agg(F.sum("w").alias("total")), "src").select("src", "dst", "w", "total")
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    into = back.join(back.groupBy("src").agg(F.sum("w").alias("total")), "src").select("src", "dst", "w", "total")

    good, bad = (hosts.where(f"{n} > 0").select("host", (F.col(n) * UNIT).alias("mass")) for n in ("n_allow", "n_block"))
    trust, distrust = _spread(good, out_of, ROUNDS).withColumnRenamed("mass", "trust"), _spread(bad, into, ROUNDS).withColumnRenamed("mass", "distrust")
    out = hosts.select("host", "n_pages").join(trust, "host", "left").join(distrust, "host", "left").na.fill(0, ["trust", "distrust"])
    percent, big = round(100 * share), lambda x: F.col(x).cast("decimal(20,0)")
    return out.withColumn("blocked", big("distrust") * 100 > percent * (big("n_pages") * UNIT + big("trust")))


def filter_urls(pages: DataFrame, rules=RULES, share: float = SHARE) -> DataFrame:
    """page_id, host, path, rule, verdict of every row of pages(page_id, url, html).

    A null url, or one without ://, has an empty host and path, fits no rule and is allowed. Null html has no
    links. Repeated rows count each and are judged alike. An empty table gives no rows; other columns are not read.
    """
    judged = materialize(judge_hosts(pages.select("page_id", "url", "html"), rules, share).where("blocked").select(F.col("host").alias("__host")), "blocked")
    rows = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    rows = rows.withColumn("r", rule_for(F.col("host"), F.col("path"), rules))
    few = judged.limit(50_001).count() <= 50_000  # names of hosts: some megabytes at most
    joined = rows.join(F.broadcast(judged) if few else judged, F.col("host") == F.col("__host"), "left")
    verdict = F.coalesce(F.col("r.verdict"), F.when(F.col("__host").isNotNull(), "block").otherwise("allow"))
    return joined.select("page_id", "host", "path", F.col("r.rule").alias("rule"), verdict.alias("verdict"))


def oracle_sql() -> str:
    """The same in DuckDB SQL, its rounds written out."""
    fits = lambda r: f"(host = '{r.partition('/')[0]}' OR ends_with(host, '.{r.partition('/')[0]}')) AND starts_with(path, '/{r.partition('/')[2]}')"
    order = sorted(RULES, key=lambda r: (len(r[1]), r[0] == "block", r[1]), reverse=True)
    rule = "CASE " + " ".join(f"WHEN {fits(r)} THEN '{r}'" for _, r in order) + " END"
    verdict = "CASE " + " ".join(f"WHEN {fits(r)} THEN '{v}'" for v, r in order) + " END"
    rounds = []
    for kind, edge in (("good", "out_of"), ("bad", "into_")):
        for i in range(ROUNDS):
            was = kind if i == 0 else f"{kind}{i}"
            rounds.append(f"{kind}{i + 1} AS (SELECT host, sum(mass)::BIGINT AS mass FROM (SELECT * FROM {kind} UNION ALL SELECT e.dst, (m.mass // (2 * e.total)) * e.w FROM {edge} e JOIN {was} m ON e.src = m.host) GROUP BY host HAVING sum(mass) > 0)")
    lower = f"translate(regexp_extract(url, '{URL}', 1), '{UPPER}', '{LOWER}')"
    link = LINK.replace("'", "''")
    return f"""
WITH p AS (SELECT page_id, coalesce({lower}, '') AS host, coalesce(regexp_extract(url, '{URL}', 2), '') AS path, html FROM pages),
r AS (SELECT page_id, host, path, html, {rule} AS rule, {verdict} AS v FROM p),
hosts AS (SELECT host, count(*) AS n_pages, count(*) FILTER (v = 'allow') AS n_allow, count(*) FILTER (v = 'block') AS n_block FROM r WHERE host <> '' GROUP BY host),
hrefs AS (SELECT host AS src, translate(unnest(list_distinct(regexp_extract_all(html, '{link}', 1))), '{UPPER}', '{LOWER}') AS dst FROM p),
links AS (SELECT src, dst, count(*) AS w FROM hrefs WHERE src <> '' AND src <> dst GROUP BY ALL),
chain AS (SELECT host FROM hosts UNION SELECT dst FROM links),
ties AS (SELECT host AS a, array_to_string(string_split(host, '.')[2:], '.') AS b FROM chain WHERE len(string_split(host, '.')) > 2),
edges AS (SELECT src, dst, sum(w)::BIGINT AS w FROM (SELECT * FROM links UNION ALL SELECT b, a, 1 FROM ties) GROUP BY ALL),
out_of AS (SELECT src, dst, w, sum(w) OVER (PARTITION BY src)::BIGINT AS total FROM edges),
into_ AS (SELECT dst AS src, src AS dst, w, sum(w) OVER (PARTITION BY dst)::BIGINT AS total FROM edges),
good AS (SELECT host, n_allow * {UNIT} AS mass FROM hosts WHERE n_allow > 0),
bad AS (SELECT host, n_block * {UNIT} AS mass FROM hosts WHERE n_block > 0),
{", ".join(rounds)},
judged AS (SELECT h.host, 100 * coalesce(b.mass, 0)::HUGEINT > {round(100 * SHARE)} * (h.n_pages::HUGEINT * {UNIT} + coalesce(g.mass, 0)) AS blocked FROM hosts h LEFT JOIN good{ROUNDS} g USING (host) LEFT JOIN bad{ROUNDS} b USING (host))
SELECT page_id, r.host, path, rule, coalesce(v, CASE WHEN blocked THEN 'block' ELSE 'allow' END) AS verdict FROM r LEFT JOIN judged USING (host)
"""
