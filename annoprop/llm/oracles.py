"""SQL for the operators whose results it can express.

Language identification, token counts, license detections, spans of personal
data, mixes and shards are learned, drawn, iterated or need places of matches;
tests hold those against brute force.
"""

from __future__ import annotations

_WORDS = r"regexp_extract_all(translate(coalesce({t}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
_SPACED = r"regexp_extract_all(coalesce({t}, ''), '[^\x20\x09-\x0D]+')"

CONTAMINATION = f"""
WITH dw AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS.format(t='text')} AS w FROM documents),
iw AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS.format(t='text')} AS w FROM benchmark),
win AS (
  SELECT DISTINCT item, k, list_slice(w, i, i + k - 1) AS x
  FROM (SELECT item, w, least(10, len(w)) AS k, unnest(generate_series(1, greatest(1, len(w) - 9))) AS i FROM iw WHERE len(w) > 0)
),
ks AS (SELECT DISTINCT k FROM win),
dwin AS (
  SELECT rid, i, k, list_slice(w, i, i + k - 1) AS x
  FROM (SELECT rid, w, k, unnest(generate_series(1, len(w) - k + 1)) AS i FROM dw JOIN ks ON len(w) >= k)
),
hit AS (SELECT rid, i, win.k, item FROM dwin JOIN win ON dwin.k = win.k AND dwin.x = win.x),
covered AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(generate_series(i, i + k - 1)) AS p FROM hit) GROUP BY rid),
found AS (SELECT rid, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS ids FROM hit GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN covered USING (rid) LEFT JOIN found USING (rid)
"""

# The measurements, and a place for the bits of a version's thresholds.
_MEASURED = rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, {_SPACED.format(t='text')} AS w FROM documents),
cut AS (SELECT rid, regexp_replace(regexp_replace(line, '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', '') AS s, line FROM (SELECT rid, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
lines AS (
  SELECT rid, count(*) AS n_lines, count(*) - count(DISTINCT line) AS n_dup, count(*) FILTER (regexp_matches(s, '^[-*•]')) AS n_bullets,
    count(*) FILTER (regexp_matches(s, '(\.\.\.|…)$')) AS n_ellipses, count(*) FILTER (regexp_matches(s, '[.!?":;…]$')) AS n_ended
  FROM cut GROUP BY rid
),
win AS (SELECT rid, i, list_slice(w, i, i + 2) AS x FROM (SELECT rid, w, unnest(generate_series(1, len(w) - 2)) AS i FROM d WHERE len(w) > 2)),
twice AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, x) AS n FROM win) WHERE n > 1),
rep AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM twice) GROUP BY rid),
m AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(length(array_to_string(w, '')), 0) AS BIGINT) AS word_chars,
    CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols, coalesce(n_dup, 0) AS n_dup_lines, coalesce(n_lines, 0) AS n_lines,
    coalesce(rep.n, 0) AS n_repeat_words, regexp_matches(t, '\p{{L}}') AS letters, len(list_distinct(w)) AS n_distinct, coalesce(list_max(list_transform(w, lambda x: strlen(x))), 0) AS longest_word,
    len(regexp_extract_all(t, '[A-Za-z]|[^\x00-\x7F]')) AS n_letters, len(regexp_extract_all(t, '[0-9]')) AS n_digits, len(regexp_extract_all(t, '[A-Z]')) AS n_capitals,
    coalesce(n_bullets, 0) AS n_bullets, coalesce(n_ellipses, 0) AS n_ellipses, coalesce(n_ended, 0) AS n_ended, len(regexp_extract_all(t, '://')) AS n_links,
    len(regexp_extract_all(t, '[{{}}]')) AS n_braces, len(regexp_extract_all(t, '[\x00-\x08\x0E-\x1F\x7F]')) AS n_control
  FROM d LEFT JOIN lines USING (rid) LEFT JOIN rep USING (rid)
)"""


def _conditions(few: int, windows: int, symbols: int, repeated: int, digits: int, capitals: int) -> list[str]:
    """What each rule fails, in the order of the bits; thresholds that differ between versions are parameters."""
    several = "n_lines >= 5"
    return [
        f"n_words < {few}", f"100 * n_repeat_words > {windows} * n_words", f"100 * n_symbols > {symbols} * n_words", "word_chars < 2 * n_words OR word_chars > 15 * n_words",
        f"n_dup_lines >= 3 AND 100 * n_dup_lines > {repeated} * n_lines", "NOT letters", "n_words > 10000000", "longest_word > 1000", f"100 * n_digits > {digits} * word_chars",
        f"100 * n_capitals > {capitals} * n_letters", f"{several} AND 100 * n_bullets > 90 * n_lines", f"{several} AND 100 * n_ellipses > 50 * n_lines", f"{several} AND n_ended = 0",
        "n_words >= 500 AND 100 * n_distinct < 3 * n_words", "100 * n_links > 20 * n_words", "100 * n_braces > 20 * n_words", "100 * n_control > 5 * word_chars",
    ]


def _bits(conditions: list[str]) -> str:
    return "CAST(" + " + ".join(f"{1 << i} * ({c})::INT" for i, c in enumerate(conditions)) + " AS BIGINT)"


_FIRST, _SECOND = _conditions(50, 50, 30, 50, 50, 70), _conditions(100, 30, 10, 30, 20, 30)
QUALITY = f"""{_MEASURED},
b AS (SELECT *, {_bits(_FIRST)} AS failed_bits FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, failed_bits % 4 > 0 AS base_failed, failed_bits = 0 AS kept, failed_bits FROM b
"""
# Names of the rules in the order of their bits.
_RULES = "few_words repeated_windows symbols word_length repeated_lines no_letters many_words long_word digits capitals bullets ellipses open_lines few_distinct links braces control".split()
ABLATION = f"{_MEASURED}, b AS (SELECT 'corpus-2' AS policy, {_bits(_FIRST)} AS bits FROM m UNION ALL SELECT 'strict-1', {_bits(_SECOND)} FROM m), r AS (SELECT * FROM (VALUES " + ", ".join(f"('{r}', {1 << i})" for i, r in enumerate(_RULES)) + """) v(rule, bit))
SELECT rule, policy, count(*) FILTER (bits & bit > 0) AS n_failed, count(*) FILTER (bits = bit) AS n_failed_alone, count(*) FILTER (bits & ~bit = 0) AS n_kept_without
FROM b CROSS JOIN r GROUP BY rule, policy
"""

LINKED = rf"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
),
s AS (SELECT DISTINCT doc_id, list_slice(w, i, i + 3) AS x FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(1, len(w) - 3))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS k FROM s GROUP BY doc_id),
common AS (SELECT a.doc_id AS p, b.doc_id AS q, count(*) AS c FROM s a JOIN s b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT p, q FROM common JOIN n a ON a.doc_id = p JOIN n b ON b.doc_id = q WHERE 100 * c >= 85 * (a.k + b.k - c)),
e AS (SELECT p, q FROM link UNION ALL SELECT q, p FROM link),
reach(doc_id, r) AS (SELECT doc_id, doc_id FROM d UNION SELECT e.p, reach.r FROM reach JOIN e ON e.q = reach.doc_id)
SELECT d.doc_id, CAST(coalesce(n.k, 0) AS BIGINT) AS n_shingles, min(reach.r) AS component_id
FROM d LEFT JOIN n USING (doc_id) JOIN reach USING (doc_id) GROUP BY d.doc_id, n.k
"""

ARCHIVES = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, strlen(coalesce(html, '')) AS n FROM pages),
k AS (SELECT *, max(page_id) OVER (PARTITION BY h) AS keeper FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, sha1(h) AS payload_digest,
  CASE WHEN n >= 1000 AND keeper <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= 1000 AND keeper <> page_id THEN keeper END AS refers_to
FROM k
"""

ORACLES = {"op1_decontaminate": CONTAMINATION, "op6_quality_rules": QUALITY, "quality_ablation": ABLATION, "op7_ngram_join": LINKED, "op10_warc": ARCHIVES}
