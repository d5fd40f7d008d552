"""SQL for the operators' queries, where another engine can say the same."""

from __future__ import annotations

from planpress.llm.mixing import BUCKETS, LIMIT, WEIGHTS

_SPACE = r"[\x20\x09-\x0D]+"

_WHEEL = "CASE place % 3 WHEN 0 THEN {} WHEN 1 THEN {} ELSE {} END".format(*WEIGHTS)

#: The water level by repeated resharing is the first source, by size over weight, that is not above its limit.
MIX = f"""
WITH records AS (
  SELECT doc_id, source, CAST(LEN(REGEXP_EXTRACT_ALL(COALESCE(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size FROM documents
), sizes AS (
  SELECT source, SUM(size)::BIGINT AS source_size FROM records GROUP BY source
), ranked AS (
  SELECT *, ROW_NUMBER() OVER (ORDER BY source NULLS LAST) - 1 AS place FROM sizes
), weighted AS (
  SELECT *, {_WHEEL} AS weight FROM ranked
), sums AS (
  SELECT *, SUM(source_size) OVER () - {LIMIT} * COALESCE(SUM(source_size) OVER before, 0) AS rest,
    SUM(weight) OVER () - COALESCE(SUM(weight) OVER before, 0) AS weights
  FROM weighted WINDOW before AS (ORDER BY source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), level AS (
  SELECT rest AS r, weights AS w FROM sums WHERE NOT weight * rest > {LIMIT} * source_size * weights
  ORDER BY source_size / weight, place LIMIT 1
), goals AS (
  SELECT source, source_size, CASE WHEN r IS NOT NULL AND weight * r <= {LIMIT} * source_size * w
    THEN CAST(weight * r AS DOUBLE) / CAST(w AS DOUBLE) ELSE CAST({LIMIT} * source_size AS DOUBLE) END AS target
  FROM sums LEFT JOIN level ON true
), celled AS (
  SELECT *, LENGTH(BIN(size)) * 16 + (size >> GREATEST(LENGTH(BIN(size)) - 5, 0)) % 16 AS class,
    COALESCE((doc_id % {BUCKETS} + {BUCKETS}) % {BUCKETS}, 0) AS bucket FROM records
), placed AS (
  SELECT *, ROW_NUMBER() OVER (PARTITION BY source ORDER BY class DESC, bucket, doc_id, size) AS k FROM celled
), copied AS (
  SELECT p.doc_id, p.source, p.size, g.source_size, g.target, CASE WHEN p.size > 0 THEN LEAST({LIMIT},
      CAST(FLOOR(k * (target / source_size) + u) - FLOOR((k - 1) * (target / source_size) + u) AS BIGINT)) ELSE 0 END AS copies
  FROM (SELECT *, CAST(('0x' || SUBSTR(MD5('7:' || COALESCE(source, CHR(0) || 'null')), 1, 5)) AS INTEGER) / 1048576.0::DOUBLE AS u FROM placed) p
  JOIN goals g ON p.source IS NOT DISTINCT FROM g.source
)
SELECT doc_id, size, source_size, target, CAST(copies * size AS BIGINT) AS taken, source, CAST(copies AS BIGINT) AS copies FROM copied
"""

_BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

#: Five hexadecimal digits are twenty bits, four characters of base32.
WARC = f"""
WITH p AS (SELECT page_id, COALESCE(html, '') AS h FROM pages),
d AS (SELECT page_id, OCTET_LENGTH(ENCODE(h)) AS n, SHA1(h) AS s, MIN(page_id) OVER (PARTITION BY h) AS first FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes,
  ARRAY_TO_STRING(LIST_TRANSFORM(RANGE(32), lambda i: SUBSTR('{_BASE32}',
    CAST(((CAST(('0x' || SUBSTR(s, CAST(i // 4 * 5 + 1 AS INTEGER), 5)) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS INTEGER)) & 31) + 1 AS INTEGER), 1)), '') AS payload_digest,
  CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id = first THEN NULL ELSE first END AS refers_to
FROM d
"""

_LOWER = "TRANSLATE(COALESCE(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = rf"REGEXP_EXTRACT_ALL({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

#: Windows of items against runs of as many words of documents.
LEAKS = rf"""
WITH i AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, LEAST(10, LEN(w)) AS n, ARRAY_TO_STRING(w[k:k + LEAST(10, LEN(w)) - 1], ' ') AS g
  FROM (SELECT item_id, w, UNNEST(RANGE(1, LEN(w) - LEAST(10, LEN(w)) + 2)) AS k FROM i WHERE LEN(w) > 0) x
), d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
lengths AS (SELECT DISTINCT n FROM windows),
runs AS (
  SELECT doc_id, n, k, ARRAY_TO_STRING(w[k:k + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, UNNEST(RANGE(1, LEN(w) - n + 2)) AS k FROM d, lengths WHERE LEN(w) >= n) x
), hits AS (SELECT doc_id, item_id, k, r.n AS n FROM runs r JOIN windows USING (g) WHERE r.n = windows.n),
marks AS (SELECT doc_id, COUNT(DISTINCT pos) AS n_hit FROM (SELECT doc_id, UNNEST(RANGE(k, k + n)) AS pos FROM hits) m GROUP BY doc_id),
named AS (SELECT doc_id, COUNT(*) AS n_items, SHA256(STRING_AGG(item_id, ',' ORDER BY item_id)) AS items_sha256
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM hits) h GROUP BY doc_id)
SELECT d.doc_id AS doc_id, CAST(LEN(w) AS BIGINT) AS n_words, CAST(COALESCE(n_hit, 0) AS BIGINT) AS n_hit,
  CAST(COALESCE(n_items, 0) AS BIGINT) AS n_items, COALESCE(items_sha256, SHA256('')) AS items_sha256, COALESCE(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN marks USING (doc_id) LEFT JOIN named USING (doc_id)
"""


def _hits(kind: str, order: int, pattern: str, test: str) -> str:
    """Matches of a kind with their places: lengths of the text between matches add up."""
    return (
        f"SELECT doc_id, '{kind}' AS kind, {order} AS ord, hits[i] AS hit, gaps[i] AS before, gaps[i + 1] AS behind,"
        " LIST_SUM(LIST_TRANSFORM(gaps[1:i], lambda x: LENGTH(x))) + COALESCE(LIST_SUM(LIST_TRANSFORM(hits[1:i - 1], lambda x: LENGTH(x))), 0) AS start"
        f" FROM (SELECT doc_id, hits, gaps, UNNEST(RANGE(1, LEN(hits) + 1)) AS i FROM (SELECT doc_id, REGEXP_EXTRACT_ALL(t, '{pattern}') AS hits,"
        f" STRING_SPLIT_REGEX(t, '{pattern}') AS gaps FROM d) a WHERE LEN(hits) > 0) b WHERE {test}"
    )


_DIGITS = "REGEXP_REPLACE(hits[i], '[^0-9]', '', 'g')"
_PART = "LTRIM(x, '0')"
_IP = f"LIST_BOOL_AND(LIST_TRANSFORM(STRING_SPLIT(hits[i], '.'), lambda x: LENGTH({_PART}) <= 3 AND COALESCE(TRY_CAST({_PART} AS INTEGER), 0) <= 255))"
_DIGIT = f"CAST(SUBSTR({_DIGITS}, CAST(LENGTH({_DIGITS}) - k AS INTEGER), 1) AS INTEGER)"
_LUHN = (
    f"LENGTH({_DIGITS}) BETWEEN 13 AND 19 AND LIST_SUM(LIST_TRANSFORM(RANGE(LENGTH({_DIGITS})), lambda k: CASE WHEN k % 2 = 0 THEN {_DIGIT}"
    f" WHEN {_DIGIT} > 4 THEN 2 * {_DIGIT} - 9 ELSE 2 * {_DIGIT} END)) % 10 = 0"
)

_TERM = r"\p{L}{3,}"
_NEAR = (
    "SELECT doc_id, entity, LOWER(words[i]) AS term, base + LIST_SUM(LIST_TRANSFORM(gaps[1:i], lambda x: LENGTH(x)))"
    " + COALESCE(LIST_SUM(LIST_TRANSFORM(words[1:i - 1], lambda x: LENGTH(x))), 0) AS a, LENGTH(words[i]) AS n"
    " FROM (SELECT doc_id, entity, base, words, gaps, UNNEST(RANGE(1, LEN(words) + 1)) AS i FROM"
    f" (SELECT doc_id, entity, base, REGEXP_EXTRACT_ALL(c, '{_TERM}') AS words, STRING_SPLIT_REGEX(c, '{_TERM}') AS gaps FROM contexts) x WHERE LEN(words) > 0) y"
)

#: Identifiers by pattern, then the terms beside them that disclose them.
PII = rf"""
WITH d AS (SELECT doc_id, COALESCE(text, '') AS t FROM documents),
spans AS (
  {_hits("email", 1, r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true")} UNION ALL
  {_hits("ip", 2, r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", _IP)} UNION ALL
  {_hits("card", 3, r"[0-9](?:[ -]?[0-9])+", _LUHN)} UNION ALL
  {_hits("phone", 4, r"\+[0-9][ ().0-9-]+[0-9]", f"LENGTH({_DIGITS}) BETWEEN 9 AND 15")}
), named AS (
  SELECT *, start + LENGTH(hit) AS stop, kind || ':' || CASE kind WHEN 'email' THEN LOWER(hit) WHEN 'ip' THEN hit
    ELSE REGEXP_REPLACE(hit, '[^0-9]', '', 'g') END AS entity FROM spans
), contexts AS (
  SELECT doc_id, entity, start - LENGTH(c) AS base, c FROM (SELECT *, REGEXP_REPLACE(RIGHT(before, 65), '^\p{{L}}*', '') AS c FROM named) l
  UNION ALL SELECT doc_id, entity, stop AS base, REGEXP_REPLACE(LEFT(behind, 65), '\p{{L}}*$', '') AS c FROM named
), near AS (
  SELECT * FROM ({_NEAR}) z WHERE NOT EXISTS (SELECT 1 FROM named s WHERE s.doc_id = z.doc_id AND s.start < z.a + z.n AND z.a < s.stop)
), pairs AS (SELECT entity, term, COUNT(DISTINCT doc_id) AS together FROM near GROUP BY entity, term HAVING COUNT(DISTINCT doc_id) >= 3),
entities AS (SELECT entity, COUNT(DISTINCT doc_id) AS with_entity FROM named GROUP BY entity),
terms AS (SELECT term, COUNT(*) AS with_term FROM (SELECT UNNEST(LIST_DISTINCT(REGEXP_EXTRACT_ALL(LOWER(t), '{_TERM}'))) AS term FROM d) w GROUP BY term),
disclosing AS (
  SELECT entity, term FROM pairs JOIN entities USING (entity) JOIN terms USING (term)
  WHERE (SELECT COUNT(*) FROM d)::DOUBLE * (together::DOUBLE * together) >= (with_term::DOUBLE * with_term) * with_entity
), widened AS (
  SELECT doc_id, STRING_AGG('term:' || CAST(a AS VARCHAR) || ':' || CAST(a + n AS VARCHAR), ',' ORDER BY a, a + n) AS extra
  FROM (SELECT DISTINCT doc_id, a, n FROM near JOIN disclosing USING (entity, term)) e GROUP BY doc_id
), found AS (
  SELECT doc_id, COUNT(*) FILTER (WHERE kind = 'email') AS e, COUNT(*) FILTER (WHERE kind = 'ip') AS i, COUNT(*) FILTER (WHERE kind = 'card') AS c,
    COUNT(*) FILTER (WHERE kind = 'phone') AS p, STRING_AGG(kind || ':' || CAST(start AS VARCHAR) || ':' || CAST(stop AS VARCHAR), ',' ORDER BY ord, start) AS base
  FROM named GROUP BY doc_id
)
SELECT d.doc_id AS doc_id, COALESCE(e, 0) AS n_email, COALESCE(i, 0) AS n_ip, COALESCE(c, 0) AS n_card, COALESCE(p, 0) AS n_phone,
  SHA256(COALESCE(base, '')) AS base_sha256, COALESCE(base, '') || COALESCE(',' || extra, '') AS spans
FROM d LEFT JOIN found USING (doc_id) LEFT JOIN widened USING (doc_id)
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_personal_data": PII, "op4_seekable_warc": WARC, "op7_systematic_mix": MIX, "op9_item_automaton": LEAKS}
