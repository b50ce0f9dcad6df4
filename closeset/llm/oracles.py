"""DuckDB SQL of what these operators return, where SQL can say it. Written apart from the operators' plans."""

from __future__ import annotations

from closeset.llm.quality_rules import CUT, FLOORS, LEAST_GROUP, STEPS, H, P

WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def near_duplicates(k: int, percent: int) -> str:
    words = WORDS.format(f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')")
    return f"""
WITH RECURSIVE t AS (SELECT doc_id, {words} AS w FROM documents),
sh AS MATERIALIZED (SELECT doc_id, unnest(list_distinct(CASE WHEN len(w) >= {k} THEN [array_to_string(w[i:i+{k - 1}], ' ') for i in range(1, len(w)-{k - 2})] WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END)) AS s FROM t),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
meet AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b USING (s) WHERE a.doc_id < b.doc_id GROUP BY ALL),
links AS MATERIALIZED (SELECT x, y FROM meet JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100*c >= {percent}*(p.n+q.n-c)),
e AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (SELECT doc_id AS x, doc_id AS y FROM t UNION SELECT r.x, e.y FROM reach r JOIN e ON r.y = e.x)
SELECT t.doc_id, coalesce(n.n, 0) AS n_shingles, c.c AS component_id, t.doc_id = c.c AS kept
FROM t LEFT JOIN n USING (doc_id) JOIN (SELECT x, min(y) AS c FROM reach GROUP BY x) c ON c.x = t.doc_id"""


def warc_round_trip() -> str:
    return """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, octet_length(encode(h)) AS payload_bytes, sha256(h) AS payload_digest FROM p),
f AS (SELECT payload_digest, min(page_id) AS first FROM d WHERE payload_bytes >= 100 GROUP BY payload_digest)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id <> first THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to
FROM d LEFT JOIN f USING (payload_digest)"""


def _middle(table: str, keys: str, values: list[str], share: float) -> str:
    """The value at the least place of at least `share` of each group's rows, in order, for each of values."""
    parts = []
    for v in values:
        parts.append(f"SELECT {keys}, '{v}' AS name, min({v}) FILTER (rn >= {share}*n) AS m FROM (SELECT {keys}, {v}, row_number() OVER (PARTITION BY {keys} ORDER BY {v}) AS rn, count(*) OVER (PARTITION BY {keys}) AS n FROM {table}) GROUP BY {keys}")
    picks = ", ".join(f"max(m) FILTER (name = '{v}') AS m{v}" for v in values)
    return f"SELECT {keys}, {picks} FROM ({' UNION ALL '.join(parts)}) GROUP BY {keys}"


def robust_outliers() -> str:
    q = [f"q{j}" for j in range(P)]
    pairs = [(j, k) for j in range(P) for k in range(j + 1)]
    share = lambda part, whole: f"round(1000*ln(1.0+20.0*{part}/{whole}))::BIGINT"
    vector = ["round(1000*ln(word_chars::DOUBLE/n_words))::BIGINT AS q0", f"{share('n_symbols', 'word_chars')} AS q1", f"{share('n_loud', 'word_chars')} AS q2", f"{share('n_repeat_words', 'n_words')} AS q3", f"{share('n_dup_lines', 'n_lines')} AS q4"]

    def moments(near: str) -> str:
        sums = ", ".join([f"sum({x})::DOUBLE AS s{j}" for j, x in enumerate(q)] + [f"sum({q[j]}*{q[k]})::DOUBLE AS s{j}_{k}" for j, k in pairs])
        cols = [f"s{j}/n AS m{j}" for j in range(P)] + [f"s{j}_{k}/n-(s{j}/n)*(s{k}/n)+{float(FLOORS[j] ** 2) if j == k else 0.0} AS c{j}_{k}" for j, k in pairs]
        chol = []
        for j in range(P):
            chol.append(f"sqrt(greatest(c{j}_{j}-({'+'.join(['0.0'] + [f'l{j}_{i}*l{j}_{i}' for i in range(j)])}), 1.0)) AS l{j}_{j}")
            chol += [f"(c{k}_{j}-({'+'.join(['0.0'] + [f'l{k}_{i}*l{j}_{i}' for i in range(j)])}))/l{j}_{j} AS l{k}_{j}" for k in range(j + 1, P)]
        det = "+".join(f"ln(l{j}_{j})" for j in range(P))
        return f"SELECT *, {det} AS det FROM (SELECT *, {', '.join(chol)} FROM (SELECT *, {', '.join(cols)} FROM (SELECT g, start, count(*)::DOUBLE AS n, {sums} FROM {near} GROUP BY g, start)))"

    steps = [f"(q{j}-m{j}-({'+'.join(['0.0'] + [f'l{j}_{i}*h{i}' for i in range(j)])}))/l{j}_{j} AS h{j}" for j in range(P)]
    d2 = "+".join(f"h{j}*h{j}" for j in range(P))
    coarse = lambda x: f"least(floor(({x})*64), 65535)::BIGINT"
    near = lambda far: f"SELECT f.* FROM {far} f JOIN ({_middle(far, 'g, start', ['d'], H)}) USING (g, start) WHERE d <= md"
    ctes = [f"e0 AS MATERIALIZED ({moments('near0')})"]
    for s in range(1, STEPS + 1):
        ctes.append(f"far{s} AS MATERIALIZED (SELECT g, start, {', '.join(q)}, {coarse(d2)} AS d FROM (SELECT b.*, e.start, {', '.join(steps)} FROM base b JOIN e{s - 1} e USING (g)))")
        ctes.append(f"near{s} AS MATERIALIZED ({near(f'far{s}')})")
        ctes.append(f"e{s} AS MATERIALIZED ({moments(f'near{s}')})")
    z = [f"a{x}/w{x}" for x in q]
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS t, coalesce(lang, '') AS lang, coalesce(source, '') AS source, {WORDS.format("coalesce(text, '')")} AS w FROM documents),
win AS (SELECT doc_id, unnest(range(1, len(w)-1)) AS i, unnest([w[i:i+2] for i in range(1, len(w)-1)]) AS g FROM t),
again AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1),
cover AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i+1, i+2]) AS p FROM again) GROUP BY doc_id),
li AS (SELECT doc_id, [x for x in string_split(t, chr(10)) if regexp_matches(x, '[^\\x20\\x09-\\x0D]')] AS l FROM t),
c AS MATERIALIZED (SELECT doc_id, lang, source, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(t)-length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols,
  len(l)-len(list_distinct(l)) AS n_dup_lines, coalesce(cover.n, 0) AS n_repeat_words, length(t)-length(regexp_replace(t, '[A-Z!]', '', 'g')) AS n_loud, len(l) AS n_lines FROM t JOIN li USING (doc_id) LEFT JOIN cover USING (doc_id)),
f AS (SELECT *, n_words < 50 OR 100*n_repeat_words > 50*n_words AS failed FROM c),
v AS MATERIALIZED (SELECT doc_id, lang, source, {', '.join(vector)} FROM f WHERE NOT failed),
sizes AS (SELECT lang, source, count(*) AS n, sum(count(*)) OVER (PARTITION BY lang) AS nl FROM v GROUP BY lang, source),
place AS (SELECT lang, source, CASE WHEN n >= {LEAST_GROUP} THEN lang || '/' || source WHEN nl >= {LEAST_GROUP} THEN lang || '//' ELSE '' END AS g FROM sizes),
base AS MATERIALIZED (SELECT x.g, {', '.join(q)} FROM (SELECT unnest([lang || '/' || source, lang || '//', '']) AS g, {', '.join(q)} FROM v) x WHERE x.g IN (SELECT g FROM place)),
mid AS MATERIALIZED ({_middle('base', 'g', q, 0.5)}),
dev AS MATERIALIZED (SELECT base.*, {', '.join(f'abs({x}-m{x}) AS a{x}' for x in q)} FROM base JOIN mid USING (g)),
mad AS ({_middle('dev', 'g', [f'a{x}' for x in q], 0.5)}),
far0 AS MATERIALIZED (SELECT g, start, {', '.join(q)}, {coarse('d2')} AS d FROM (SELECT g, {', '.join(q)}, unnest([0, 1]) AS start, unnest([{'+'.join(f'({x})*({x})' for x in z)}, greatest({', '.join(z)})*greatest({', '.join(z)})]) AS d2
  FROM (SELECT dev.*, {', '.join(f'greatest(ma{x}*1.4826::DOUBLE, {float(fl)}::DOUBLE) AS w{x}' for x, fl in zip(q, FLOORS))} FROM dev JOIN mad USING (g)))),
near0 AS MATERIALIZED ({near('far0')}),
{', '.join(ctes)},
best AS (SELECT * FROM e{STEPS} QUALIFY row_number() OVER (PARTITION BY g ORDER BY det, start) = 1),
dist AS (SELECT doc_id, sqrt({d2}) AS far FROM (SELECT v.*, {', '.join(steps)} FROM v JOIN place USING (lang, source) JOIN best USING (g)))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, failed AS base_failed, NOT failed AND coalesce(far, 0) <= {CUT} AS kept, round(far, 6) AS distance FROM f LEFT JOIN dist USING (doc_id)"""
