"""DuckDB SQL that gives the same rows as some of the queries."""

from __future__ import annotations

from . import secrets, urlfilter

EXACT_SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(d.t) AS text_sha256
FROM d JOIN g ON d.t = g.t
"""


def _quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def _urls() -> str:
    order = sorted(urlfilter.RULES, key=lambda r: -len(r[1] + r[2]))
    fits = lambda r: f"((host = '{r[1]}' OR host LIKE '%.{r[1]}') AND starts_with(path, '{r[2]}'))"
    rule = "CASE " + " ".join(f"WHEN {fits(r)} THEN '{r[1]}{r[2]}'" for r in order) + " END"
    said = "CASE " + " ".join(f"WHEN {fits(r)} THEN '{r[0]}'" for r in order) + " END"
    low = f"translate({{}}, '{urlfilter.UPPER}', '{urlfilter.LOWER}')"
    steps = [f"""
p AS (SELECT page_id, html, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages),
q AS (SELECT page_id, html, coalesce({low.format("regexp_extract(rest, '^([^/?#]*)', 1)")}, '') AS host, coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM p),
j AS (SELECT page_id, html, host, path, {rule} AS rule, {said} AS said FROM q),
e AS (SELECT source, target, count(*) AS weight FROM (SELECT host AS source, {low.format(f"unnest(regexp_extract_all(html, {_quoted(urlfilter.LINK)}, 1))")} AS target FROM j) WHERE source <> '' AND source <> target GROUP BY ALL),
v AS (SELECT host, count(*) AS n, count(*) FILTER (said = 'allow') AS allowed, count(*) FILTER (said = 'block') AS blocked FROM j WHERE host <> '' GROUP BY host)"""]
    steps.append("s AS (SELECT source, target, weight / sum(weight) OVER (PARTITION BY source) AS share FROM e)")
    steps.append(f"good AS (SELECT host FROM v WHERE allowed > n * {urlfilter.SEED_SHARE}), bad AS (SELECT host FROM v WHERE blocked > n * {urlfilter.SEED_SHARE})")
    steps.append("t0 AS (SELECT host, 1.0::DOUBLE AS rank FROM good), d0 AS (SELECT host, 1.0::DOUBLE AS rank FROM bad), free AS (SELECT * FROM s WHERE source NOT IN (SELECT host FROM bad))")
    last = urlfilter.rounds_needed()
    for k in range(last):  # both as fixed points: what stays at the seeds, and what comes from neighbours
        steps.append(f"t{k + 1} AS MATERIALIZED (SELECT host, sum(rank) AS rank FROM (SELECT s.target AS host, r.rank * s.share * {urlfilter.DAMPING} AS rank FROM s JOIN t{k} r ON r.host = s.source UNION ALL SELECT host, 1.0::DOUBLE FROM good) GROUP BY host)")
        steps.append(f"d{k + 1} AS MATERIALIZED (SELECT host, sum(rank) AS rank FROM (SELECT f.source AS host, r.rank * f.share * {urlfilter.DAMPING} AS rank FROM free f JOIN d{k} r ON r.host = f.target UNION ALL SELECT host, 1.0::DOUBLE FROM bad) GROUP BY host)")
    return "WITH " + ",\n".join(x.strip() for x in steps) + f"""
SELECT page_id, j.host, path, rule, coalesce(said, CASE WHEN coalesce(d{last}.rank, 0) > coalesce(t{last}.rank, 0) * {1 - urlfilter.DAMPING} AND coalesce(d{last}.rank, 0) >= {urlfilter.LEAST_DISTRUST} THEN 'block' ELSE 'allow' END) AS verdict
FROM j LEFT JOIN t{last} ON j.host = t{last}.host LEFT JOIN d{last} ON j.host = d{last}.host
"""


def _spans(kind: str, order: int, pattern: str) -> str:
    """CTE rows (doc_id, start, ord, stop, kind, token, secret) of the matches: positions are sums of the pieces' lengths."""
    second = 2 if kind == "assign" else 1
    return f"""{kind}_p AS (SELECT doc_id, rn, regexp_extract_all(t, {_quoted(pattern)}, 1) AS m, regexp_extract_all(t, {_quoted(pattern)}, {second}) AS i, string_split_regex(t, {_quoted(pattern.replace("(", "(?:").replace("(?:?:", "(?:"))}) AS b FROM docs),
{kind} AS (SELECT doc_id, rn, list_sum(list_transform(b[1:k], lambda x: length(x)))::BIGINT + coalesce(list_sum(list_transform(m[1:k - 1], lambda x: length(x)))::BIGINT, 0) AS start, {order} AS ord, m[k] AS token, i[k] AS secret, '{kind}' AS kind FROM (SELECT *, unnest(range(1, len(m) + 1)) AS k FROM {kind}_p))"""


def _secrets() -> str:
    size, alphabet = len(secrets.ALPHABET), secrets.ALPHABET
    ordinary = ", ".join(f"({_quoted(w)}, 20)" for w in secrets.ORDINARY)
    counted = lambda src: f"(SELECT strpos('{alphabet}', substr(token, i, 1)) - 1 AS a, strpos('{alphabet}', substr(token, i + 1, 1)) - 1 AS b, sum(n) AS n FROM (SELECT token, n, unnest(range(1, length(token))) AS i FROM {src}) GROUP BY ALL HAVING a >= 0 AND b >= 0)"
    kinds = [(k, i, p) for i, (k, p, _) in enumerate(secrets.KINDS)]
    return f"""
WITH docs AS (SELECT doc_id, coalesce(text, '') AS t, row_number() OVER (ORDER BY doc_id) AS rn FROM documents),
good AS (SELECT DISTINCT doc_id FROM labels WHERE quality = 1 AND doc_id IS NOT NULL ORDER BY doc_id LIMIT {secrets.MOST_DOCUMENTS}),
ordinary AS (SELECT token, count(*) AS n FROM (SELECT unnest(regexp_extract_all(text, '[A-Za-z]{{4,}}')) AS token FROM documents WHERE doc_id IN (SELECT doc_id FROM good)) GROUP BY token UNION ALL SELECT * FROM (VALUES {ordinary})),
digests AS (SELECT sha256('sample ' || i) AS h FROM range({secrets.RANDOM_STRINGS}) x(i)),
chance AS (SELECT unnest([substr(to_base64(unhex(h)), 1, 42), h]) AS token, 1 AS n FROM digests),
co AS {counted("ordinary")}, cr AS {counted("chance")},
model AS (SELECT p.a, p.b, floor((ln((coalesce(cr.n, 0) + 1) / (coalesce(sr.n, 0) + {size})) - ln((coalesce(co.n, 0) + 1) / (coalesce(so.n, 0) + {size}))) * 1000 + 0.5)::INT AS weight
  FROM (SELECT i // {size} AS a, i % {size} AS b FROM range({size * size}) x(i)) p
  LEFT JOIN cr ON cr.a = p.a AND cr.b = p.b LEFT JOIN co ON co.a = p.a AND co.b = p.b
  LEFT JOIN (SELECT a, sum(n) AS n FROM cr GROUP BY a) sr ON sr.a = p.a LEFT JOIN (SELECT a, sum(n) AS n FROM co GROUP BY a) so ON so.a = p.a),
{", ".join(_spans(k, i, p) for k, i, p in kinds)},
base AS (SELECT * FROM assign WHERE length(secret) >= {secrets.LEAST_ASSIGNED} UNION ALL SELECT * FROM access UNION ALL SELECT * FROM hex),
maybe AS (SELECT * FROM markov m WHERE regexp_matches(token, '[0-9]') AND regexp_matches(token, '[A-Za-z]') AND NOT EXISTS (SELECT 1 FROM base b WHERE b.rn = m.rn AND b.start < m.start + length(m.token) AND m.start < b.start + length(b.token))),
scored AS (SELECT c.rn, c.start, sum(w.weight) AS total FROM (SELECT rn, start, token, unnest(range(1, length(token))) AS i FROM maybe) c
  JOIN model w ON w.a = strpos('{alphabet}', substr(c.token, i, 1)) - 1 AND w.b = strpos('{alphabet}', substr(c.token, i + 1, 1)) - 1 GROUP BY ALL),
added AS (SELECT m.* FROM maybe m JOIN scored s ON s.rn = m.rn AND s.start = m.start WHERE total >= {secrets.LEAST_SUM} AND total >= {secrets.LEAST_MEAN} * (length(token) - 1)),
everything AS (SELECT *, kind || ':' || start || ':' || (start + length(token)) AS said FROM (SELECT * FROM base UNION ALL SELECT * FROM added))
SELECT d.doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex,
  sha256(coalesce(string_agg(said, ',' ORDER BY start, ord) FILTER (kind <> 'markov'), '')) AS base_sha256, coalesce(string_agg(said, ',' ORDER BY start, ord), '') AS spans
FROM docs d LEFT JOIN everything e ON e.rn = d.rn GROUP BY d.rn, d.doc_id
"""


URLS_SQL, SECRETS_SQL = _urls(), _secrets()
