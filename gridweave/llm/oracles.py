"""DuckDB SQL for the operators' queries that SQL can express over whole tables."""

from __future__ import annotations

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PLAIN = r"regexp_extract_all({0}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP4 = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce('1' || source, '0') AS host, coalesce(text, '') AS t, {_WORDS} AS w,
  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM documents),
x AS (SELECT r, unnest(range(1, greatest(len(w) - 1, 1))) AS p, w FROM d WHERE len(w) >= 3),
g AS (SELECT r, p, count(*) OVER (PARTITION BY r, w[p], w[p + 1], w[p + 2]) AS n FROM x),
h AS (SELECT r, count(DISTINCT p + k) AS n FROM g, range(0, 3) s(k) WHERE n > 1 GROUP BY r),
c AS (SELECT d.r, doc_id, host, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars,
  length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS n_symbols, len(l) AS n_lines, len(l) - len(list_distinct(l)) AS n_dup_lines, coalesce(h.n, 0) AS n_repeat_words
  FROM d LEFT JOIN h ON d.r = h.r),
f AS (SELECT *, n_words < 50 AS f1, 100 * n_repeat_words > 50 * n_words AS f2, 100 * n_symbols > 10 * word_chars AS f3, 100 * n_dup_lines > 30 * n_lines AS f4,
  n_words > 0 AND (word_chars / greatest(n_words, 1) < 2 OR word_chars / greatest(n_words, 1) > 15) AS f5 FROM c),
u AS (SELECT host, count(*)::DOUBLE AS n, rule, count(*) FILTER (WHERE failed)::DOUBLE AS k FROM (
  SELECT host, unnest([1, 2, 3, 4, 5]) AS rule, unnest([f1, f2, f3, f4, f5]) AS failed FROM f) GROUP BY host, rule),
m AS (SELECT rule, least(greatest(sum(k) / sum(n), 1e-9), 1 - 1e-9) AS p, sum(k * k / n) / sum(n) AS q, count(*) AS hosts, sum(n) AS n FROM u GROUP BY rule),
b AS (SELECT rule, p, greatest(0, q - p * p) - p * (1 - p) * hosts / n AS between_hosts FROM m),
a AS (SELECT rule, p, CASE WHEN between_hosts <= 0 THEN 1e6 ELSE least(1e6, greatest(1, p * (1 - p) / between_hosts - 1)) END AS weight FROM b),
v AS (SELECT host, max((k + p * weight) / (n + weight)) >= 0.5 AS rejected FROM u JOIN a USING (rule) GROUP BY host)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
  n_repeat_words::BIGINT AS n_repeat_words, (f1 OR f2) AS base_failed, rejected AS host_rejected, NOT (f1 OR f2) AND NOT rejected AS kept
FROM f JOIN v USING (host)"""

_URL = r"regexp_replace(regexp_replace(url, '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '')"
OP6 = rf"""
WITH p AS (SELECT page_id, url, coalesce(html, '') AS h FROM pages),
d AS (SELECT *, strlen(h)::BIGINT AS n, sha1(h) AS s FROM p),
f AS (SELECT *, min(page_id) OVER (PARTITION BY s, n) AS first FROM d),
k AS (SELECT s, string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(s, 1 + 10 * i::INTEGER, 10))::BIGINT >> (35 - 5 * j::INTEGER)) & 31)::INTEGER, 1), '' ORDER BY i, j) AS digest
  FROM (SELECT DISTINCT s FROM d), range(0, 4) a(i), range(0, 8) b(j) GROUP BY s),
u AS (SELECT page_id, regexp_replace(regexp_replace(lower(regexp_extract({_URL}, '^[^/?]*')), '^.*@|:[0-9]*$', '', 'g'), '^www[0-9]*\.', '') AS host, regexp_replace({_URL}, '^[^/?]*', '') AS rest FROM p)
SELECT f.page_id, n AS payload_bytes, digest AS payload_digest, CASE WHEN f.page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN f.page_id = first THEN NULL ELSE first END AS refers_to, array_to_string(list_reverse(string_split(host, '.')), ',') || ')' || CASE WHEN rest = '' THEN '/' ELSE rest END AS url_key,
  strftime(TIMESTAMP '2020-01-01' + to_seconds(f.page_id), '%Y-%m-%dT%H:%M:%SZ') AS date
FROM f JOIN k USING (s) JOIN u ON u.page_id = f.page_id"""

OP8 = f"""
WITH b AS (SELECT item_id, {_PLAIN.format(_LOWER)} AS w FROM benchmark),
g AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[i : i + least(len(w), 10) - 1], ' ') AS gram FROM b, range(1, 100000) r(i) WHERE len(w) > 0 AND i <= len(w) - least(len(w), 10) + 1),
d AS (SELECT doc_id, {_PLAIN.format(_LOWER)} AS w FROM documents),
x AS (SELECT doc_id, n, p, array_to_string(w[p : p + n - 1], ' ') AS gram FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, (SELECT DISTINCT n FROM g) WHERE len(w) >= n)),
h AS (SELECT doc_id, n, p, item_id FROM x JOIN g USING (n, gram)),
c AS (SELECT doc_id, count(DISTINCT p + k) AS hit FROM (SELECT DISTINCT doc_id, n, p FROM h), range(0, 10) s(k) WHERE k < n GROUP BY doc_id),
i AS (SELECT doc_id, count(*) AS items, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM h) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(hit, 0)::BIGINT AS n_hit, coalesce(items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c ON c.doc_id = d.doc_id LEFT JOIN i ON i.doc_id = d.doc_id"""

OP9 = r"""
WITH l AS (SELECT doc_id, site, unnest(range(0, len(t))) AS i, unnest(t) AS line FROM (SELECT doc_id, coalesce('1' || source, '0') AS site, string_split(coalesce(text, ''), chr(10)) AS t FROM documents)),
b AS (SELECT *, regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS bare FROM l),
s AS (SELECT bare, count(DISTINCT site) AS sites, min({'d': doc_id, 'i': i}) AS first FROM b WHERE bare <> '' GROUP BY bare),
m AS (SELECT b.*, coalesce(sites >= 10 AND first <> {'d': doc_id, 'i': i}, false) AS gone FROM b LEFT JOIN s ON s.bare = b.bare)
SELECT doc_id, count(*) FILTER (WHERE bare <> '') AS n_lines, count(*) FILTER (WHERE gone) AS n_removed, sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id"""

OP3 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, strlen(coalesce(text, ''))::BIGINT AS n FROM documents),
p AS (SELECT doc_id, h, n, unnest(range(0, n)) AS i FROM d),
w AS (SELECT doc_id, i, CASE WHEN i + 100 <= n THEN substr(h, 2 * i + 1, 200) END AS s, substr(h, 2 * i + 1, 2) AS b FROM p),
f AS (SELECT doc_id, i, b, s IS NOT NULL AND row_number() OVER (PARTITION BY s ORDER BY doc_id, i) > 1 AS dup FROM w),
c AS (SELECT doc_id, i, b, max(CASE WHEN dup THEN i END) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 99 PRECEDING AND CURRENT ROW) IS NOT NULL AS gone FROM f),
g AS (SELECT *, gone AND NOT coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), false) AS opens FROM c),
r AS (SELECT doc_id, count(*) FILTER (WHERE gone) AS n_removed, count(*) FILTER (WHERE opens) AS n_spans, string_agg(b, '' ORDER BY i) FILTER (WHERE NOT gone) AS kept FROM g GROUP BY doc_id)
SELECT d.doc_id, n AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256 FROM d LEFT JOIN r ON r.doc_id = d.doc_id"""

ORACLES = {"op3_substring_dedup": OP3, "op4_quality_rules": OP4, "op6_warc_archives": OP6, "op8_benchmark_decontamination": OP8, "op9_line_dedup": OP9}
