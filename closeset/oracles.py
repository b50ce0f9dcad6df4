"""DuckDB SQL of the same results, put together from common table expressions. Written apart from the engine's plans."""

from __future__ import annotations

K = 10**15

TRADE_NODES = f"""
SELECT 'region' AS kind, 1*{K}+r_regionkey AS node_id FROM region UNION ALL SELECT 'nation', 2*{K}+n_nationkey FROM nation
UNION ALL SELECT 'customer', 3*{K}+c_custkey FROM customer UNION ALL SELECT 'supplier', 4*{K}+s_suppkey FROM supplier
UNION ALL SELECT 'part', 5*{K}+p_partkey FROM part UNION ALL SELECT 'order', 6*{K}+o_orderkey FROM orders"""

TRADE = f"""
raw AS (SELECT DISTINCT 6*{K}+l_orderkey AS a, 5*{K}+l_partkey AS b, 'order_part' AS etype FROM lineitem
  UNION ALL SELECT DISTINCT 6*{K}+l_orderkey, 4*{K}+l_suppkey, 'order_supplier' FROM lineitem
  UNION ALL SELECT 3*{K}+o_custkey, 6*{K}+o_orderkey, 'customer_order' FROM orders
  UNION ALL SELECT 3*{K}+c_custkey, 2*{K}+c_nationkey, 'customer_nation' FROM customer
  UNION ALL SELECT 4*{K}+s_suppkey, 2*{K}+s_nationkey, 'supplier_nation' FROM supplier
  UNION ALL SELECT 2*{K}+n_nationkey, 1*{K}+n_regionkey, 'nation_region' FROM nation),
deg AS (SELECT n, count(*) AS deg FROM (SELECT a AS n FROM raw UNION ALL SELECT b FROM raw) GROUP BY n),
tedge AS MATERIALIZED (SELECT a, b, etype, round(1000*log2(1+greatest(x.deg, y.deg)))::BIGINT AS w FROM raw JOIN deg x ON a=x.n JOIN deg y ON b=y.n),
ways AS MATERIALIZED (SELECT a AS src, b AS dst, w, etype FROM tedge UNION ALL SELECT b, a, w, etype FROM tedge)"""

LINE_GRAPH = """
SELECT etype, n, (SELECT count(*) FROM lineitem) + (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM customer) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM part) + (SELECT count(*) FROM orders) AS n_nodes
FROM (SELECT unnest(['line_order','line_part','line_supplier']) AS etype, 2*(SELECT count(*) FROM lineitem) AS n
 UNION ALL SELECT 'customer_order', 2*count(*) FROM orders UNION ALL SELECT 'customer_nation', 2*count(*) FROM customer
 UNION ALL SELECT 'supplier_nation', 2*count(*) FROM supplier UNION ALL SELECT 'nation_region', 2*count(*) FROM nation)"""

WEB_EDGES = f"""
WITH p AS (SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, html FROM pages),
h AS (SELECT host, min(page_id) AS key FROM p GROUP BY host),
x AS (SELECT page_id, host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href, generate_subscripts(regexp_extract_all(html, 'href="([^"]*)"', 1), 1)-1 AS pos FROM p),
k AS (SELECT host, href, min(page_id*1000+pos) AS key FROM x GROUP BY host, href),
e AS (SELECT 9*{K}+page_id AS a, 10*{K}+key AS b, 'page_host' AS etype FROM p JOIN h USING (host)
 UNION ALL SELECT DISTINCT 9*{K}+page_id, 11*{K}+key, 'page_link' FROM x JOIN k USING (host, href))
SELECT a AS src, b AS dst, 1000::BIGINT AS w, etype FROM e UNION ALL SELECT b, a, 1000, etype FROM e"""

DOC = f"""
dl AS (SELECT doc_id, line, min(pos) AS pos FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1)-1 AS pos FROM documents) WHERE length(line) >= 20 GROUP BY doc_id, line),
held AS (SELECT line, count(*) AS n, min(doc_id*1000 + pos%1000 + (pos//1000)*20*{K}) AS key FROM dl GROUP BY line HAVING count(*) > 1),
tie AS MATERIALIZED (SELECT 8*{K}+doc_id AS a, 18*{K}+key AS b, round(500*log2(n))::BIGINT AS w FROM dl JOIN held USING (line)),
ways AS MATERIALIZED (SELECT a AS src, b AS dst, w FROM tie UNION ALL SELECT b, a, w FROM tie)"""

TURN = f"""
tn AS MATERIALIZED (SELECT conv_id, turn, 12*{K}+conv_id*1000+turn AS id, role, text FROM conversations),
tways AS (SELECT a.id AS src, b.id AS dst, 1000::BIGINT AS w FROM tn a JOIN tn b ON a.conv_id=b.conv_id AND abs(a.turn-b.turn)=1)"""

DIRECTED = f"""
refs AS (SELECT DISTINCT 6*{K}+l_orderkey AS a, 5*{K}+l_partkey AS b FROM lineitem
  UNION ALL SELECT DISTINCT 6*{K}+l_orderkey, 4*{K}+l_suppkey FROM lineitem
  UNION ALL SELECT 6*{K}+o_orderkey, 3*{K}+o_custkey FROM orders
  UNION ALL SELECT 3*{K}+c_custkey, 2*{K}+c_nationkey FROM customer
  UNION ALL SELECT 4*{K}+s_suppkey, 2*{K}+s_nationkey FROM supplier
  UNION ALL SELECT 2*{K}+n_nationkey, 1*{K}+n_regionkey FROM nation),
dways AS MATERIALIZED (SELECT a AS src, b AS dst, 1000::BIGINT AS w FROM refs UNION ALL
  SELECT b, a, round(1000*log2(1+n))::BIGINT FROM refs JOIN (SELECT b AS t, count(*) AS n FROM refs GROUP BY b) ON b=t)"""

POSTINGS = f"SELECT DISTINCT keyword, node_id FROM (SELECT 5*{K}+p_partkey AS node_id, unnest(string_split(lower(p_name || ' ' || p_brand || ' ' || p_type), ' ')) AS keyword FROM part) WHERE keyword <> ''"

RECURSIVE = f"""
WITH RECURSIVE {DOC},
walk AS (SELECT DISTINCT src AS s, src AS t, 0::BIGINT AS d FROM ways UNION SELECT s, dst, d+w FROM walk JOIN ways ON t=src WHERE d+w <= 2000)
SELECT d, count(*) AS n FROM (SELECT s, t, min(d) AS d FROM walk GROUP BY s, t) GROUP BY d"""


def content(l: int = 4) -> str:  # noqa: E741
    """content(pos, n): parts of Brand#1 .. Brand#l."""
    return f"content AS MATERIALIZED (SELECT i AS pos, 5*{K}+p_partkey AS n FROM part, range(1, {l + 1}) t(i) WHERE p_brand = 'Brand#' || i)"


def turn_content(terms) -> str:
    parts = " UNION ALL ".join(f"SELECT {i} AS pos, id AS n FROM tn WHERE list_contains(string_split_regex(lower(role || ' ' || text), '\\s+'), '{t}')" for i, t in enumerate(terms, 1))
    return f"content AS MATERIALIZED ({parts})"


def pairs_from(dist: str) -> str:
    """pr(i, u, j, v, d) from a relation dist(u, v, d) over content nodes."""
    return f"pr AS MATERIALIZED (SELECT a.pos AS i, u, b.pos AS j, v, d FROM {dist} JOIN content a ON u=a.n JOIN content b ON v=b.n WHERE a.pos <> b.pos)"


def pairs(r: int) -> str:
    """Two hops over a shared order: enough for part pairs up to 12000."""
    return f"""
po AS (SELECT a AS o, b AS p, w FROM tedge WHERE etype = 'order_part' AND b IN (SELECT n FROM content)),
dist2 AS MATERIALIZED (SELECT u, v, min(d)::BIGINT AS d FROM (SELECT x.p AS u, y.p AS v, x.w+y.w AS d FROM po x JOIN po y ON x.o=y.o WHERE x.p <> y.p UNION ALL SELECT DISTINCT n, n, 0 FROM content) GROUP BY u, v HAVING min(d) <= {r}),
{pairs_from('dist2')}"""


def turn_pairs(r: int) -> str:
    return f"""
tdist AS (SELECT a.id AS u, b.id AS v, 1000*abs(a.turn-b.turn) AS d FROM tn a JOIN tn b ON a.conv_id=b.conv_id WHERE abs(a.turn-b.turn) <= {r} AND a.id IN (SELECT n FROM content) AND b.id IN (SELECT n FROM content)),
{pairs_from('tdist')}"""


def _v(l: int) -> str:  # noqa: E741
    return ", ".join(f"v{i}" for i in range(1, l + 1))


def exact(l: int) -> str:  # noqa: E741
    """SELECT v1..vl, weight, max_pair of all close sets from pr."""
    if l == 1:
        return "SELECT n AS v1, 0::BIGINT AS weight, 0::BIGINT AS max_pair FROM content"
    names = [(i, j) for j in range(2, l + 1) for i in range(1, j)]
    froms = []
    for i, j in names:
        on = [f"p{i}{j}.i={i}", f"p{i}{j}.j={j}"]
        if i > 1:
            on.append(f"p{i}{j}.u=p1{i}.v")
            on.append(f"p{i}{j}.v=p1{j}.v")
        elif j > 2:
            on.append(f"p1{j}.u=p12.u")
        froms.append(f"pr p{i}{j}" + (f" ON {' AND '.join(on)}" if (i, j) != (1, 2) else ""))
    v = ["p12.u AS v1"] + [f"p1{j}.v AS v{j}" for j in range(2, l + 1)]
    total = "+".join(f"p{i}{j}.d" for i, j in names)
    most = f"greatest({', '.join(f'p{i}{j}.d' for i, j in names)})" if len(names) > 1 else "p12.d"
    return f"SELECT {', '.join(v)}, {total} AS weight, {most} AS max_pair FROM {' JOIN '.join(froms)} WHERE p12.i=1 AND p12.j=2"


def _product(reach: str, l: int, name: str, cost: str, center: str) -> str:  # noqa: E741
    v = _v(l)
    froms = f"{reach} r1 " + " ".join(f"JOIN {reach} r{p} ON r{p}.ci=r1.ci AND r{p}.c=r1.c AND r{p}.pos={p}" for p in range(2, l + 1))
    cols = ", ".join(f"r{p}.v AS v{p}" for p in range(1, l + 1))
    total = "+".join(f"r{p}.d" for p in range(1, l + 1))
    return f"""
{name}x AS (SELECT {cols}, {total} AS cost, r1.c AS c FROM {froms} WHERE r1.pos=1),
{name} AS MATERIALIZED (SELECT {v}, cost AS {cost}, min(c) AS {center} FROM (SELECT *, min(cost) OVER (PARTITION BY {v}) AS least FROM {name}x) WHERE cost=least GROUP BY {v}, cost)"""


def stars(l: int) -> str:  # noqa: E741
    """st(v1..vl, star, center): the product of what each content centre reaches."""
    return f"""
sreach AS MATERIALIZED (SELECT i AS ci, u AS c, j AS pos, v, d FROM pr UNION ALL SELECT pos, n, pos, n, 0 FROM content),
{_product('sreach', l, 'st', 'star', 'center')}"""


def balls(r: int, rounds: int = 5) -> str:
    """ball(s, t, d): any node t within r of a content node s, by so many rounds of relaxation."""
    out = "ball0 AS (SELECT DISTINCT n AS s, n AS t, 0::BIGINT AS d FROM content)"
    for k in range(1, rounds + 1):
        out += f", ball{k} AS MATERIALIZED (SELECT s, t, min(d)::BIGINT AS d FROM (SELECT * FROM ball{k - 1} UNION ALL SELECT s, dst, d+w FROM ball{k - 1} JOIN ways ON t=src WHERE d+w <= {r}) GROUP BY s, t)"
    return f"{out}, ball AS MATERIALIZED (SELECT * FROM ball{rounds})"


def directed_balls(r: int, rounds: int = 5) -> str:
    """dball(s, t, d) between content nodes, along directed edges of at least 1000."""
    return balls(r, rounds).replace("ways", "dways") + ", dball AS MATERIALIZED (SELECT * FROM ball WHERE t IN (SELECT n FROM content))"


def communities(l: int) -> str:  # noqa: E741
    """com(v1..vl, cost, best_center): the product of what any node reaches."""
    return f"""
creach AS MATERIALIZED (SELECT 0 AS ci, t AS c, pos, s AS v, d FROM ball JOIN content ON s=n),
{_product('creach', l, 'com', 'cost', 'best_center')}"""


def core_members(k: int, l: int = 3) -> str:  # noqa: E741
    """mem(rank, node_id, is_core) of the k best."""
    return f"""
top AS (SELECT row_number() OVER (ORDER BY cost, {_v(l)})::INTEGER AS rank, {_v(l)} FROM com ORDER BY cost, {_v(l)} LIMIT {k}),
core AS (SELECT DISTINCT rank, unnest([{_v(l)}]) AS v FROM top),
near AS (SELECT rank, t AS node_id FROM core JOIN ball ON v=s GROUP BY rank, t HAVING count(*) = (SELECT count(*) FROM core c WHERE c.rank=core.rank)),
mem AS (SELECT rank, node_id, (rank, node_id) IN (SELECT (rank, v) FROM core) AS is_core FROM (SELECT * FROM near UNION SELECT rank, v FROM core))"""


def turn_weighted(k: int = 20) -> str:
    """tw: the k best star sets of three keywords over turns, with weight and max_pair."""
    d = [f"1000*abs(v{i}-v{j})" for i, j in ((1, 2), (1, 3), (2, 3))]
    return f"tw AS MATERIALIZED (SELECT row_number() OVER (ORDER BY star, v1, v2, v3)::INTEGER AS rank, v1, v2, v3, star, center, {'+'.join(d)} AS weight, greatest({', '.join(d)}) AS max_pair FROM st ORDER BY star, v1, v2, v3 LIMIT {k})"


TURN_COMMUNITY = f"""
WITH b AS (SELECT x.id AS s, t.id AS t, 1000*abs(t.turn-x.turn) AS d FROM tn x JOIN tn t ON t.conv_id=x.conv_id AND abs(t.turn-x.turn) <= 2 WHERE x.id IN (SELECT n FROM content)),
cr AS (SELECT 0 AS ci, t AS c, pos, s AS v, d FROM b JOIN content ON s=n),
{_product('cr', 3, 'cm', 'cost', 'best_center')},
top AS (SELECT row_number() OVER (ORDER BY cost, v1, v2, v3)::INTEGER AS rank, v1, v2, v3 FROM cm ORDER BY cost, v1, v2, v3 LIMIT 20)
SELECT rank, id, turn FROM (SELECT DISTINCT rank, unnest([v1, v2, v3]) AS id FROM top UNION
 SELECT rank, t.id FROM top JOIN tn a ON a.id=v1 JOIN tn b ON b.id=v2 JOIN tn c ON c.id=v3 JOIN tn t ON t.conv_id=a.conv_id AND abs(t.turn-a.turn) <= 2 AND abs(t.turn-b.turn) <= 2 AND abs(t.turn-c.turn) <= 2) JOIN tn USING (id)"""

SPLIT = """
SELECT s.i::INTEGER AS space_id, c.pos AS pos, count(*) AS n, min(c.n) AS lo FROM range(1, 5) s(i), content c, a
WHERE CASE WHEN c.pos < s.i THEN c.n = [v1, v2, v3, v4][c.pos] WHEN c.pos = s.i THEN c.n <> [v1, v2, v3, v4][c.pos] ELSE true END GROUP BY 1, 2"""

DEDUPE = """
, top AS (SELECT row_number() OVER (ORDER BY star, v1, v2, v3)::INTEGER AS rank, v1, v2, v3, star FROM st ORDER BY star, v1, v2, v3 LIMIT 40)
SELECT rank, v1, v2, v3, star FROM (SELECT *, row_number() OVER (PARTITION BY list_sort(list_distinct([v1, v2, v3])) ORDER BY rank) AS n FROM top) WHERE n = 1"""


def partial_cover(r: int) -> str:
    """The 5 lightest close sets of every two of three brands."""
    out = []
    for a, b in ((1, 2), (1, 3), (2, 3)):
        cols = ", ".join(f"{'u' if p == a else 'v' if p == b else 'NULL::BIGINT'} AS v{p}" for p in (1, 2, 3))
        out.append(f"(SELECT 'Brand#{a}+Brand#{b}' AS cover, {cols}, row_number() OVER (ORDER BY d, u, v)::INTEGER AS rank, d AS weight FROM pr WHERE i={a} AND j={b} ORDER BY d, u, v LIMIT 5)")
    return f"WITH {TRADE}, {content(3)}, {pairs(r)} " + " UNION ALL ".join(out)


def doc_content(terms) -> str:
    hold = " UNION ALL ".join(f"SELECT {i} AS pos, 8*{K}+doc_id AS n FROM documents WHERE list_contains(string_split_regex(lower(text), '\\s+'), '{t}')" for i, t in enumerate(terms, 1))
    return f"content AS MATERIALIZED ({hold})"


def ball_pairs(r: int, rounds: int) -> str:
    """pr from balls around the content nodes."""
    return f"{balls(r, rounds)}, bd AS (SELECT s AS u, t AS v, d FROM ball WHERE t IN (SELECT n FROM content)), {pairs_from('bd')}"


JUDGED = f"jud AS (SELECT 8*{K}+doc_id AS node_id, 'quality' AS rater, quality::DOUBLE AS score FROM labels UNION ALL SELECT 8*{K}+doc_id, 'clean', 1.0-toxic FROM labels)"


def doc_search(terms, r: int) -> str:
    """content, ball, pr, st over documents."""
    return f"{DOC}, {doc_content(terms)}, {ball_pairs(r, r // 500)}, {stars(len(terms))}"


def doc_answers(terms, k: int, r: int, method: str = "star") -> str:
    """dmem(rank, node_id) of the best star sets over documents, or of the best communities, and jud(node_id, rater, score)."""
    l = len(terms)  # noqa: E741
    if method == "star":
        found = f"dtop AS (SELECT row_number() OVER (ORDER BY star, {_v(l)})::INTEGER AS rank, {_v(l)} FROM st ORDER BY star, {_v(l)} LIMIT {k}), dmem AS MATERIALIZED (SELECT DISTINCT rank, unnest([{_v(l)}]) AS node_id FROM dtop)"
    else:
        found = f"{communities(l)}, {core_members(k, l)}, dmem AS MATERIALIZED (SELECT rank, node_id FROM mem)"
    return f"WITH {doc_search(terms, r)}, {found}, {JUDGED}"


def precision(terms, k: int, r: int, method: str = "star") -> str:
    """rank, precision from the judgements of nodes."""
    return f"{doc_answers(terms, k, r, method)}, rel AS (SELECT rank, rater, avg(score) AS s FROM dmem JOIN jud USING (node_id) GROUP BY rank, rater), per AS (SELECT rank, avg(s) AS s FROM rel GROUP BY rank), al AS (SELECT DISTINCT rank FROM dmem) SELECT rank, round(sum(coalesce(s, 0)) OVER (ORDER BY rank)/rank, 6) AS precision FROM al LEFT JOIN per USING (rank)"


def precision_whole(terms, k: int, r: int, method: str = "star") -> str:
    """The same from one score a rater for the whole answer."""
    return f"{doc_answers(terms, k, r, method)}, cnt AS (SELECT rank, count(*) AS n FROM dmem GROUP BY rank), rel AS (SELECT rank, rater, min(score)*least(1.0, 8.0/any_value(n)) AS s FROM dmem JOIN jud USING (node_id) JOIN cnt USING (rank) GROUP BY rank, rater), per AS (SELECT rank, avg(s) AS s FROM rel GROUP BY rank) SELECT rank, round(sum(s) OVER (ORDER BY rank)/rank, 6) AS precision FROM per"


def part_content(terms) -> str:
    """content(pos, n): parts that hold all words of each term."""
    words = "string_split(lower(p_name || ' ' || p_brand || ' ' || p_type), ' ')"
    one = lambda i, t: f"SELECT {i} AS pos, 5*{K}+p_partkey AS n FROM part WHERE " + " AND ".join(f"list_contains({words}, '{w}')" for w in t.lower().split("+"))
    return f"content AS MATERIALIZED ({' UNION ALL '.join(one(i, t) for i, t in enumerate(terms, 1))})"


def wide(r: int, rounds: int = 5) -> str:
    """wd(u, v, d): distances between content nodes up to 2r, through a node within r of both or an edge beyond it."""
    return f"""{balls(r, rounds)},
walk AS (SELECT s, t, min(d) AS d FROM (SELECT * FROM ball UNION ALL SELECT s, dst, d+w FROM ball JOIN ways ON t=src) GROUP BY s, t),
wd AS MATERIALIZED (SELECT x.s AS u, y.s AS v, min(x.d+y.d) AS d FROM walk x JOIN ball y ON x.t=y.t WHERE x.d+y.d <= {2 * r} GROUP BY x.s, y.s)"""


def pair_order(l: int, k: int) -> str:  # noqa: E741
    """rank, v1..vl, star, key: k pops of the queue ordered by pair weight, each written out: the best star set of a space
    is the first of st (with weight w in stw) that the space holds."""
    ps, v = range(1, l + 1), _v(l)
    state = ", ".join([*(f"f{p}" for p in ps), *(f"b{p}" for p in ps)])
    weights = " + ".join(f"CASE WHEN v{i}=v{j} THEN 0 ELSE d{i}{j}.d END" for j in ps for i in range(1, j))
    joins = " ".join(f"LEFT JOIN wd d{i}{j} ON d{i}{j}.u=v{i} AND d{i}{j}.v=v{j}" for j in ps for i in range(1, j))
    empty = ", ".join([*(f"NULL::BIGINT AS f{p}" for p in ps), *(f"[]::BIGINT[] AS b{p}" for p in ps)])
    out = [f"stw AS MATERIALIZED (SELECT {v}, star, ({weights})::BIGINT AS w FROM st {joins})", f"q0 AS MATERIALIZED (SELECT {empty}, {v}, star, w FROM stw ORDER BY star, {v} LIMIT 1)"]
    for n in range(k):
        out.append(f"h{n} AS MATERIALIZED (SELECT * FROM q{n} ORDER BY w, {v} LIMIT 1)")
        kids = []
        for p in ps:
            fixed = ", ".join(f"v{j} AS f{j}" if j < p else f"NULL::BIGINT AS f{j}" if j == p else f"f{j} AS f{j}" for j in ps)
            banned = ", ".join(f"[]::BIGINT[] AS b{j}" if j < p else f"list_append(b{j}, v{j}) AS b{j}" if j == p else f"b{j} AS b{j}" for j in ps)
            kids.append(f"SELECT {p} AS p, {fixed}, {banned} FROM h{n} WHERE f{p} IS NULL")
        inside = " AND ".join(f"(x.f{j} IS NULL OR s.v{j}=x.f{j}) AND NOT list_contains(x.b{j}, s.v{j})" for j in ps)
        best = f"SELECT {state}, {v}, star, w, row_number() OVER (PARTITION BY p ORDER BY star, {v}) AS n FROM ({' UNION ALL '.join(kids)}) x JOIN stw s ON {inside}"
        out.append(f"q{n + 1} AS MATERIALIZED (SELECT * FROM q{n} WHERE ({v}) NOT IN (SELECT ({v}) FROM h{n}) UNION ALL SELECT {state}, {v}, star, w FROM ({best}) WHERE n = 1)")
    heads = " UNION ALL ".join(f"SELECT {n + 1}::INTEGER AS rank, {v}, star, w AS key FROM h{n}" for n in range(k))
    return f"{', '.join(out)}, popped AS MATERIALIZED ({heads})"


def rollup_report() -> str:
    parts = []
    for l in (2, 3):  # noqa: E741
        for r in (10_000, 10_500, 11_000):
            parts.append(f"SELECT {l} AS l, {r} AS r, weight FROM ({exact(l)}) WHERE max_pair <= {r}")
    return f"WITH {TRADE}, {content(3)}, {pairs(11_000)}, x AS ({' UNION ALL '.join(parts)}) SELECT l, r, count(*) AS n, min(weight) AS lightest FROM x GROUP BY ROLLUP (l, r)"
