"""Shared beginnings of the DuckDB twins: the chunk tables, written without any of the engine's code."""

from __future__ import annotations

BASE, MODULUS, WINDOW = 263, 2**31 - 1, 16


def _fingerprint() -> str:
    """The window fingerprint as a weighted sum of lags."""
    terms, weight = [], 1
    for j in range(WINDOW):
        terms.append(f"{weight} * (lag(v, {j}) OVER w)" if j else "v")
        weight = weight * BASE % MODULUS
    return "(" + " + ".join(terms) + f") % {MODULUS}"


def bytes_cte(source: str) -> str:
    """files_ (file_id, h hex content, n bytes) and fp_ (file_id, e, f) of a SELECT of file_id and t (text)."""
    return f"""
files_ AS (SELECT file_id, lower(hex(encode(t))) AS h, octet_length(encode(t)) AS n FROM ({source}) src_),
byte_ AS (SELECT file_id, e, 1 + 16 * (strpos('0123456789abcdef', substr(x, 1, 1)) - 1) + strpos('0123456789abcdef', substr(x, 2, 1)) - 1 AS v
  FROM (SELECT file_id, unnest(regexp_extract_all(h, '..')) AS x, generate_subscripts(regexp_extract_all(h, '..'), 1) AS e FROM files_)),
fp_ AS (SELECT file_id, e, f FROM (SELECT file_id, e, CAST({_fingerprint()} AS BIGINT) AS f FROM byte_ WINDOW w AS (PARTITION BY file_id ORDER BY e)) WHERE e >= {WINDOW})"""


def two_threshold(source: str, average: int = 100, name: str = "chunks") -> str:
    """WITH list that ends in ``name`` (file_id, ord, off, len, digest); needs WITH RECURSIVE."""
    least, most, main, backup = spec_numbers(average)
    return f"""{bytes_cte(source)},
cand_ AS (SELECT files_.file_id, n, h, list(e ORDER BY e) FILTER (f % {main} = {main - 1}) AS m, list(e ORDER BY e) FILTER (f % {backup} = {backup - 1}) AS b
  FROM files_ LEFT JOIN fp_ ON files_.file_id = fp_.file_id AND f % {backup} = {backup - 1} GROUP BY ALL),
cut_ AS (
  SELECT file_id, n, m, b, -1 AS ord, CAST(0 AS BIGINT) AS s, CAST(0 AS BIGINT) AS e FROM cand_
  UNION ALL
  SELECT file_id, n, m, b, ord + 1, e, CAST(coalesce(
    list_min(list_filter(m, lambda x: x >= e + {least} AND x <= e + {most})),
    CASE WHEN n < e + {most} THEN n ELSE coalesce(list_max(list_filter(b, lambda x: x >= e + {least} AND x <= e + {most})), e + {most}) END) AS BIGINT)
  FROM cut_ WHERE e < n),
{name} AS (SELECT cut_.file_id, ord, s AS off, e - s AS len, md5(unhex(substr(h, CAST(2 * s + 1 AS BIGINT), CAST(2 * (e - s) AS BIGINT)))) AS digest
  FROM cut_ JOIN files_ ON cut_.file_id = files_.file_id WHERE ord >= 0)"""


def basic(source: str, divisor: int = 100, name: str = "chunks") -> str:
    return f"""{bytes_cte(source)},
end_ AS (SELECT file_id, e FROM fp_ WHERE f % {divisor} = {divisor - 1} UNION SELECT file_id, n FROM files_ WHERE n > 0),
{name} AS (SELECT c_.file_id, ord, s AS off, e - s AS len, md5(unhex(substr(h, CAST(2 * s + 1 AS BIGINT), CAST(2 * (e - s) AS BIGINT)))) AS digest FROM (
  SELECT file_id, e, coalesce(lag(e) OVER (PARTITION BY file_id ORDER BY e), 0) AS s, CAST(row_number() OVER (PARTITION BY file_id ORDER BY e) - 1 AS INTEGER) AS ord FROM end_) c_
  JOIN files_ ON c_.file_id = files_.file_id)"""


def fixed(source: str, size: int = 100, name: str = "chunks") -> str:
    return f"""
files_ AS (SELECT file_id, lower(hex(encode(t))) AS h, octet_length(encode(t)) AS n FROM ({source}) src_),
{name} AS (SELECT file_id, CAST(k AS INTEGER) AS ord, k * {size} AS off, least({size}, n - k * {size}) AS len, md5(unhex(substr(h, CAST(2 * k * {size} + 1 AS BIGINT), {2 * size}))) AS digest
  FROM (SELECT file_id, h, n, unnest(range((n + {size - 1}) // {size})) AS k FROM files_))"""


def lines(source: str, name: str = "chunks") -> str:
    """Each line with its newline."""
    return f"""
files_ AS (SELECT file_id, lower(hex(encode(t))) AS h, octet_length(encode(t)) AS n FROM ({source}) src_),
part_ AS (SELECT file_id, t, string_split(t, chr(10)) AS p FROM ({source}) src_),
line_ AS (SELECT file_id, k, CASE WHEN k < len(p) THEN p[k] || chr(10) ELSE p[k] END AS x FROM (SELECT file_id, p, unnest(range(1, len(p) + 1)) AS k FROM part_ WHERE t IS NOT NULL)),
{name} AS (SELECT file_id, CAST(k - 1 AS INTEGER) AS ord, coalesce(sum(l) OVER (PARTITION BY file_id ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off, l AS len, md5(x) AS digest
  FROM (SELECT file_id, k, x, octet_length(encode(x)) AS l FROM line_) WHERE l > 0)"""


def spec_numbers(average: int) -> tuple[int, int, int, int]:
    """least, most, main and backup divisor for a mean chunk of about ``average`` bytes."""
    backup = max(1, round(average * 0.27))
    return round(average * 0.46), round(average * 2.8), 2 * backup, backup


DOCUMENTS = "SELECT doc_id AS file_id, coalesce(text, '') AS t FROM documents"
PAGES = "SELECT page_id AS file_id, coalesce(html, '') AS t FROM pages"
