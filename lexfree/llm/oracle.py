"""SQL that gives the rows of the operators' queries in a second engine, where SQL can express them."""

from __future__ import annotations

from .mixing import FEW, MANY, MOST_MEAN
from .secrets import BASE, KINDS, LEAST, LONG, PATTERNS
from .topk import SCALE


def warc() -> str:
    return """WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
 g AS (SELECT payload_digest, min(page_id) AS first_page FROM p WHERE payload_bytes >= 100 GROUP BY payload_digest)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id <> first_page THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id <> first_page THEN first_page END AS refers_to
 FROM p LEFT JOIN g USING (payload_digest)"""


def _unit(*parts: str) -> str:
    return "('0x' || substr(md5(concat_ws('|', " + ", ".join(f"coalesce(({p})::VARCHAR, '')" for p in parts) + f")), 1, 13))::BIGINT / {2.0**52!r}::DOUBLE"


def mixing(seed: int = 3, temperature: float = 0.5) -> str:
    """Poisson quantiles as counts of partial sums; means over MOST_MEAN are sums of several draws."""
    return f"""WITH sizes AS (SELECT source, sum(strlen(coalesce(text, '')) + 1)::DOUBLE AS size FROM documents GROUP BY source),
 rates AS (SELECT source, round(pow(size, {temperature}) / (SELECT sum(pow(size, {temperature})) FROM sizes) * (SELECT sum(size) FROM sizes) / size, 12) AS rate FROM sizes),
 split AS (SELECT source, rate, ceil(rate / {MOST_MEAN})::INT AS parts FROM rates),
 steps AS (SELECT source, k, sum(p) OVER (PARTITION BY source ORDER BY k) AS s FROM (SELECT source, k, exp(k * ln(rate / parts) - rate / parts - lgamma(k + 1)) AS p FROM split, range(0, {MANY}) t(k) WHERE rate / parts > 2 OR k < {FEW})),
 draws AS (SELECT d.rowid AS r, d.doc_id, d.text, d.source, s.rate, CASE WHEN s.parts = 1 THEN {_unit("d.doc_id", str(seed))} ELSE {_unit("d.doc_id", str(seed), "j")} END AS u
 FROM (SELECT row_number() OVER () AS rowid, * FROM documents) d JOIN split s ON s.source IS NOT DISTINCT FROM d.source, unnest(range(1, s.parts + 1)) t(j)),
 counts AS (SELECT r, doc_id, text, source, rate, sum(n)::INT AS n_copies FROM (SELECT w.*, (SELECT count(*) FROM steps p WHERE p.source IS NOT DISTINCT FROM w.source AND p.s <= w.u) AS n FROM draws w) GROUP BY ALL),
 rows AS (SELECT doc_id, text, source, rate, n_copies, unnest(range(n_copies))::INT AS copy_no FROM counts)
SELECT *, {_unit("doc_id", "copy_no", str(seed + 1))} AS shuffle_key FROM rows"""


def near_dedup(link_at: int = 85) -> str:
    """Links by counting shared shingles of distinct sets, then labels by reachability."""
    letters = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
    return rf"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {letters}), '[^\x20\x09-\x0D]+') AS w FROM documents),
 sets AS (SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END)) AS s FROM w),
 classes AS MATERIALIZED (SELECT s, min(doc_id) AS rep, len(s) AS n FROM sets WHERE len(s) > 0 GROUP BY s),
 shingles AS MATERIALIZED (SELECT rep, n, unnest(s) AS x FROM classes),
 links AS MATERIALIZED (SELECT a.rep AS a, b.rep AS b FROM shingles a JOIN shingles b ON a.x = b.x AND a.rep < b.rep AND 100 * least(a.n, b.n) >= {link_at} * greatest(a.n, b.n) GROUP BY a.rep, b.rep, a.n, b.n HAVING 100 * count(*) >= {link_at} * (a.n + b.n - count(*))),
 both_ways AS MATERIALIZED (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
 reach AS (SELECT rep AS a, rep AS b FROM classes UNION SELECT r.a, l.b FROM reach r JOIN both_ways l ON r.b = l.a),
 low AS (SELECT a AS rep, min(b) AS low FROM reach GROUP BY a),
 named AS (SELECT c.s, l.low FROM classes c JOIN low l USING (rep))
SELECT t.doc_id, len(t.s)::BIGINT AS n_shingles, coalesce(n.low, t.doc_id) AS component_id, coalesce(n.low, t.doc_id) = t.doc_id AS kept FROM sets t LEFT JOIN named n ON n.s = t.s"""


def top_k(k: int = 20, every: int = 20) -> str:
    return f"""WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor({SCALE}::DOUBLE * x::DOUBLE)::BIGINT) AS q FROM embeddings
 WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0)
SELECT query_id, rank::INT AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM
 (SELECT a.vec_id AS query_id, b.vec_id, list_sum(list_transform(range(1, len(a.q) + 1), lambda i: a.q[i] * b.q[i]))::BIGINT AS score FROM v a, v b WHERE a.vec_id % {every} = 0 AND a.vec_id <> b.vec_id AND len(a.q) = len(b.q))) WHERE rank <= {k}"""


def secrets(example_owners: int = 3, example_repositories: int = 4) -> str:
    def spans(kind: str) -> str:
        pattern = LONG.get(kind, PATTERNS[kind]).replace("'", "''")
        value = f"regexp_extract_all(t, '{pattern}', 2)" if kind == "assign" else f"regexp_extract_all(t, '{pattern}')"
        looks = " AND regexp_matches(v, '[a-z]') AND regexp_matches(v, '[A-Z]') AND regexp_matches(v, '[0-9]')" if kind == "opaque" else ""
        return f"""SELECT r, owner, repository, '{kind}' AS kind, {KINDS.index(kind)} AS rank, before::BIGINT AS start, (before + length(m))::BIGINT AS stop, v FROM
 (SELECT *, sum(length(g)) OVER w + sum(length(m)) OVER w - length(m) AS before FROM (SELECT r, owner, repository, unnest(m) AS m, unnest(v) AS v, unnest(string_split_regex(t, '{pattern}')[1:len(m)]) AS g, unnest(range(len(m))) AS i FROM
 (SELECT *, regexp_extract_all(t, '{pattern}') AS m, {value} AS v FROM d)) WINDOW w AS (PARTITION BY r ORDER BY i)) WHERE length(v) >= {LEAST[kind]}{looks}"""

    base = "kind IN (" + ", ".join(f"'{k}'" for k in BASE) + ")"
    named = "string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rank)"
    count = lambda test: f"coalesce(count(*) FILTER ({test}), 0)"
    per = ", ".join(f"{count(f"kind = '{k}'")} AS n_{k}" for k in KINDS)
    return f"""WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, coalesce(source, '') AS owner, coalesce(source, '') || '/' || coalesce(lang, '') AS repository FROM documents),
 found AS ({" UNION ALL ".join(f"({spans(k)})" for k in KINDS)}),
 owned AS (SELECT v, count(DISTINCT owner) AS owners, count(DISTINCT repository) AS repositories FROM found GROUP BY v),
 judged AS (SELECT f.*, NOT (owners >= {example_owners} OR (owners > 1 AND repositories >= {example_repositories})) AS live FROM found f JOIN owned USING (v)),
 told AS (SELECT r, {per}, {named} FILTER ({base}) AS base, {named} AS spans, {count("live")} AS n_live, {count("NOT live")} AS n_examples FROM judged WHERE {base} OR live GROUP BY r)
SELECT doc_id, {", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in KINDS)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(n_live, 0) AS n_live, coalesce(n_examples, 0) AS n_examples FROM d LEFT JOIN told USING (r)"""
