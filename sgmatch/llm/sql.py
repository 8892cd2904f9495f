"""DuckDB twins of what SQL can express of the operators: whole results, or the contract's columns that don't hang on a model."""

from __future__ import annotations

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"

#: Near-duplicate components over all pairs that share a shingle.
OP7_SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, {WORDS.format(f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')")} AS w FROM documents),
s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' ')) END) AS s FROM w),
n AS (SELECT doc_id, len(s) AS n, md5(array_to_string(list_sort(s), chr(10))) AS k FROM s),
c AS (SELECT k, min(doc_id) AS doc_id, any_value(n) AS n FROM n WHERE n > 0 GROUP BY k),
u AS (SELECT c.doc_id, unnest(s) AS item FROM c JOIN s ON s.doc_id = c.doc_id),
i AS MATERIALIZED (SELECT doc_id, item FROM u WHERE item IN (SELECT item FROM u GROUP BY 1 HAVING count(*) > 1)),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM i a JOIN i b ON a.item = b.item AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT p.a, p.b FROM p JOIN c x ON x.doc_id = p.a JOIN c y ON y.doc_id = p.b WHERE 100 * common >= 80 * (x.n + y.n - common)),
e AS MATERIALIZED (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM c UNION SELECT r.a, e.b FROM r JOIN e ON e.a = r.b),
m AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY 1)
SELECT n.doc_id, CAST(n.n AS BIGINT) AS n_shingles, coalesce(m.component_id, n.doc_id) AS component_id, coalesce(m.component_id, n.doc_id) = n.doc_id AS kept
FROM n LEFT JOIN c ON c.k = n.k LEFT JOIN m ON m.doc_id = c.doc_id
"""

#: Sizes and targets of the mix; the water level is that of the first source that it doesn't fill.
MIX_TARGETS_SQL = rf"""
WITH d AS (SELECT doc_id, source, CAST(len({WORDS.format("coalesce(text, '')")}) AS BIGINT) AS size FROM documents),
s AS (SELECT source, sum(size) AS size FROM d GROUP BY 1),
k AS (SELECT *, [5.0, 2.0, 1.0][CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS INT)] AS weight, 3.0 * size AS most FROM s),
o AS (SELECT *, row_number() OVER (ORDER BY most / weight, source) AS i FROM k),
b AS (SELECT *, coalesce(sum(most) OVER (ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS filled, sum(weight) OVER (ORDER BY i ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open,
  sum(size) OVER () AS total FROM o),
t AS (SELECT coalesce((SELECT (total - filled) / open FROM b WHERE most / weight > (total - filled) / open ORDER BY i LIMIT 1), 1e300) AS level)
SELECT d.doc_id, d.size, CAST(k.size AS BIGINT) AS source_size, round(CAST(least(k.most, k.weight * level) AS DOUBLE), 3) AS target
FROM d JOIN k ON k.source IS NOT DISTINCT FROM d.source, t
"""

_KINDS = {
    "assign": r"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?""",
    "access": "AKIA[A-Z0-9]+",
    "hex": "[0-9a-f]+",
}


def _spans(kind: str, at: int) -> str:
    """Matches with their places: what is between them and their own lengths add up."""
    whole = _KINDS[kind] + ("[A-Za-z0-9+/_.=-]+" if kind == "assign" else "")
    value = f"regexp_replace(m, '^{_KINDS[kind]}', '')" if kind == "assign" else "m"
    least = {"assign": 8, "access": 16, "hex": 32}[kind]
    return f"""SELECT doc_id, {at} AS k, '{kind}' AS kind, start, start + length(m) AS stop FROM (
    SELECT doc_id, m, sum(length(gap)) OVER o + coalesce(sum(length(m)) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM (
      SELECT doc_id, unnest(ms) AS m, unnest(gaps[:len(ms)]) AS gap, generate_subscripts(ms, 1) AS i FROM (
        SELECT doc_id, regexp_extract_all(text, '{whole}') AS ms, regexp_split_to_array(text, '{whole}') AS gaps FROM documents WHERE text IS NOT NULL))
    WINDOW o AS (PARTITION BY doc_id ORDER BY i)) WHERE length({value}) >= {least}"""


#: The base spans of the secret scan.
SECRET_BASE_SQL = f"""
WITH s AS ({" UNION ALL ".join(_spans(k, i) for i, k in enumerate(_KINDS))}),
g AS (SELECT doc_id, {", ".join(f"count(*) FILTER (WHERE kind = '{k}') AS n_{k}" for k in _KINDS)}, string_agg(kind || ':' || CAST(start AS BIGINT) || ':' || CAST(stop AS BIGINT), ',' ORDER BY start, k) AS spans FROM s GROUP BY 1)
SELECT d.doc_id, {", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in _KINDS)}, sha256(coalesce(spans, '')) AS base_sha256 FROM documents d LEFT JOIN g USING (doc_id)
"""

#: Lengths and digests of the edited texts.
EDITED_SQL = """
WITH n AS (
  SELECT doc_id, coalesce(text, '') AS text, coalesce(coalesce(lead(text) OVER (ORDER BY doc_id), first_value(text) OVER (ORDER BY doc_id)), '') AS following FROM documents)
SELECT doc_id, length(text) AS n_chars, sha256(substr(text, 1, length(text) - length(text) // 2) || substr(following, 1, length(text) // 2)) AS edited_sha256 FROM n
"""
