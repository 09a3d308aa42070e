"""DuckDB SQL for the queries that SQL can express over the whole tables."""

ORACLE_SQL: dict[str, str] = {}

ORACLE_SQL["op1_mixing"] = r"""
WITH docs AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
    CAST(CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'null') || ':mix-1'), 1, 13) AS BIGINT) AS DOUBLE)
      / 4503599627370496.0::DOUBLE AS draw
  FROM documents),
ranked AS (
  SELECT source, source_size, source_size * 2.0::DOUBLE AS cap,
    CASE (place - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight, place
  FROM (SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
          row_number() OVER (ORDER BY source IS NULL, encode(source)) AS place
        FROM docs GROUP BY source)),
total AS (SELECT CAST(sum(source_size) AS BIGINT) * 1.5::DOUBLE AS wanted FROM ranked),
fill AS (
  SELECT r.source, r.source_size, r.cap, r.weight, r.cap / r.weight AS ratio, row_number() OVER (ORDER BY cap / weight, place) AS step,
    (t.wanted - coalesce(sum(cap) OVER (ORDER BY cap / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE))
      / sum(weight) OVER (ORDER BY cap / weight, place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM ranked r, total t),
best AS (SELECT coalesce(arg_min(level, step) FILTER (level <= ratio), max(ratio)) AS level FROM fill),
goal AS (
  SELECT f.source, f.source_size, least(f.weight * b.level, f.cap) AS target,
    CASE WHEN f.source_size > 0 THEN least(f.weight * b.level, f.cap) / f.source_size ELSE 0.0::DOUBLE END AS rate
  FROM fill f, best b)
SELECT d.doc_id, d.size, g.source_size, g.target,
  CAST(d.size * (floor(rate) + CASE WHEN d.draw < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken,
  CAST(floor(rate) + CASE WHEN d.draw < rate - floor(rate) THEN 1 ELSE 0 END AS BIGINT) AS copies
FROM docs d JOIN goal g ON d.source IS NOT DISTINCT FROM g.source
"""


def _secret_parts() -> str:
    from .secrets import KINDS

    quoted = lambda p: "'" + p.replace("'", "''") + "'"
    one = """
  SELECT row, {i} AS kind, found, text,
    CAST(sum(before + len(found)) OVER (PARTITION BY row ORDER BY i) AS BIGINT) - len(found) AS start
  FROM (SELECT row, text, unnest(matches) AS found, generate_subscripts(matches, 1) AS i,
          unnest(list_transform(pieces[1:len(matches)], lambda x: len(x))) AS before
        FROM (SELECT row, text, regexp_extract_all(text, {p}) AS matches, string_split_regex(text, {p}) AS pieces FROM docs)
        WHERE len(matches) > 0)"""
    return "\n  UNION ALL".join(one.format(i=i, p=quoted(p)) for i, p in enumerate(KINDS.values()))


def _op2() -> str:
    from .secrets import ASSIGN, COMPLEMENTS, KINDS, SCOPE, STRONG

    names = list(KINDS)
    assign = ASSIGN.replace("'", "''")
    fits = " OR ".join(
        f"(x.kind = {names.index(k)} AND y.kind IN ({', '.join(str(names.index(c)) for c in cs)}))" for k, cs in COMPLEMENTS.items()
    )
    name = "[" + ", ".join(f"'{k}'" for k in names) + "][kind + 1]"
    line = f"{name} || ':' || start || ':' || stop"
    counts = ",\n  ".join(f"CAST(count(*) FILTER (kind = {i}) AS BIGINT) AS n_{k}" for i, k in enumerate(names))
    return rf"""
WITH docs AS (SELECT row_number() OVER () AS row, doc_id, coalesce(text, '') AS text FROM documents),
raw AS ({_secret_parts()}),
parts AS (
  SELECT row, kind, start, start + len(found) AS stop, text FROM raw
  WHERE (kind <> 0 OR len(regexp_extract(found, '{assign}', 2)) >= 6)
    AND (kind <> {names.index("blob")} OR (regexp_matches(found, '[0-9]') AND regexp_matches(found, '[A-Z]') AND regexp_matches(found, '[a-z]')))),
kept AS (
  SELECT row, kind, start, stop FROM parts x
  WHERE kind < {len(STRONG)} OR EXISTS (
    SELECT 1 FROM parts y WHERE y.row = x.row AND ({fits}) AND abs(y.start - x.start) <= {SCOPE}
      AND NOT contains(substr(x.text, least(x.start, y.start) + 1, abs(y.start - x.start)), chr(10) || chr(10)))),
grouped AS (
  SELECT row,
  {counts},
  string_agg({line}, ',' ORDER BY start, kind) FILTER (kind < {len(STRONG)}) AS base,
  string_agg({line}, ',' ORDER BY start, kind) AS spans
  FROM kept GROUP BY row)
SELECT d.doc_id, {", ".join(f"coalesce(g.n_{k}, 0) AS n_{k}" for k in names)},
  sha256(coalesce(g.base, '')) AS base_sha256, coalesce(g.spans, '') AS spans
FROM docs d LEFT JOIN grouped g USING (row)
"""


ORACLE_SQL["op2_secrets"] = _op2()

ORACLE_SQL["op3_host_rules"] = r"""
WITH docs AS (SELECT row_number() OVER () AS row, doc_id, source, coalesce(text, '') AS text FROM documents),
words AS (SELECT row, unnest(ws) AS w, generate_subscripts(ws, 1) AS i
  FROM (SELECT row, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM docs)),
grams AS (SELECT row, i, w, lead(w) OVER o AS w2, lead(w, 2) OVER o AS w3 FROM words WINDOW o AS (PARTITION BY row ORDER BY i)),
marked AS (SELECT row, i, w3 IS NOT NULL AND count(*) OVER (PARTITION BY row, w, w2, w3) > 1 AS again, w FROM grams),
covered AS (SELECT row, w, again OR coalesce(lag(again) OVER o, false) OR coalesce(lag(again, 2) OVER o, false) AS repeated
  FROM marked WINDOW o AS (PARTITION BY row ORDER BY i)),
per_word AS (SELECT row, count(*) AS n_words, CAST(sum(len(w)) AS BIGINT) AS word_chars,
  CAST(sum(CAST(repeated AS INT)) AS BIGINT) AS n_repeat_words FROM covered GROUP BY row),
lines AS (SELECT row, count(*) - count(DISTINCT line) AS n_dup_lines
  FROM (SELECT row, unnest(string_split(text, chr(10))) AS line FROM docs)
  WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY row),
measures AS (
  SELECT d.doc_id, d.source, coalesce(p.n_words, 0) AS n_words, coalesce(p.word_chars, 0) AS word_chars,
    CAST(len(d.text) - len(translate(d.text, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
    CAST(coalesce(l.n_dup_lines, 0) AS BIGINT) AS n_dup_lines, coalesce(p.n_repeat_words, 0) AS n_repeat_words,
    coalesce(p.n_words, 0) < 50 OR 100 * coalesce(p.n_repeat_words, 0) > 50 * coalesce(p.n_words, 0) AS base_failed
  FROM docs d LEFT JOIN per_word p USING (row) LEFT JOIN lines l USING (row)),
judged AS (SELECT *, n_symbols * 20 > word_chars AS many_symbols, n_dup_lines * 20 > n_words AS many_dup_lines,
  word_chars > 9 * n_words OR word_chars < 2 * n_words AS odd_words FROM measures),
flags AS (SELECT source, rule, CASE rule WHEN 0 THEN base_failed WHEN 1 THEN many_symbols WHEN 2 THEN many_dup_lines ELSE odd_words END AS failed
  FROM judged, (SELECT unnest([0, 1, 2, 3]) AS rule)),
hosts AS (SELECT source, rule, count(*) AS n, sum(CAST(failed AS INT)) AS f FROM flags GROUP BY source, rule),
moments AS (SELECT rule, sum(f) / sum(n) AS m, avg(f / n * (f / n)) - avg(f / n) * avg(f / n)
  - sum(f) / sum(n) * (1 - sum(f) / sum(n)) * avg(1.0::DOUBLE / n) AS between_hosts FROM hosts GROUP BY rule),
prior AS (SELECT rule, m, CASE WHEN between_hosts * 1001 > m * (1 - m) THEN greatest(1.0::DOUBLE, m * (1 - m) / between_hosts - 1)
  ELSE 1000.0::DOUBLE END AS strength FROM moments),
verdicts AS (SELECT h.source, h.rule, (h.f + p.m * p.strength) / (h.n + p.strength) > CASE WHEN rule = 0 THEN 0.5::DOUBLE ELSE p.m * 1.05::DOUBLE END AS bad
  FROM hosts h JOIN prior p USING (rule)),
sides AS (SELECT source, bool_or(bad) FILTER (rule = 0) AS rejected, bool_or(bad) FILTER (rule = 1) AS bad_symbols,
  bool_or(bad) FILTER (rule = 2) AS bad_lines, bool_or(bad) FILTER (rule = 3) AS bad_words FROM verdicts GROUP BY source)
SELECT m.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT rejected AND NOT (many_symbols AND bad_symbols) AND NOT (many_dup_lines AND bad_lines) AND NOT (odd_words AND bad_words) AS kept
FROM judged m JOIN sides v ON m.source IS NOT DISTINCT FROM v.source
"""

ORACLE_SQL["op6_jaccard_join"] = r"""
WITH RECURSIVE docs AS (
  SELECT row_number() OVER () AS row, doc_id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
shingled AS (
  SELECT row, doc_id, CASE WHEN len(ws) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws) - 1), lambda i: array_to_string(ws[i:i + 2], ' '))) END AS s FROM docs),
sets AS (SELECT row, doc_id, len(s) AS n, md5(array_to_string(list_sort(s), chr(10))) AS set_key, s FROM shingled),
uniq AS (SELECT set_key, any_value(n) AS n, any_value(s) AS s, min(doc_id) AS least FROM sets WHERE n > 0 GROUP BY set_key),
items AS (SELECT set_key, n, unnest(s) AS g FROM uniq),
pairs AS (
  SELECT x.set_key AS u, y.set_key AS v FROM items x JOIN items y ON x.g = y.g AND x.set_key < y.set_key AND 100 * least(x.n, y.n) >= 90 * greatest(x.n, y.n)
  GROUP BY x.set_key, y.set_key, x.n, y.n HAVING 100 * count(*) >= 90 * (x.n + y.n - count(*))),
links AS (SELECT u, v FROM pairs UNION ALL SELECT v, u FROM pairs),
reach(u, v) AS (SELECT DISTINCT u, u FROM links UNION SELECT r.u, l.v FROM reach r JOIN links l ON l.u = r.v),
component AS (SELECT r.u AS set_key, min(q.least) AS component_id FROM reach r JOIN uniq q ON q.set_key = r.v GROUP BY r.u)
SELECT s.doc_id, CAST(s.n AS BIGINT) AS n_shingles,
  CASE WHEN s.n = 0 THEN s.doc_id ELSE coalesce(c.component_id, q.least) END AS component_id
FROM sets s LEFT JOIN uniq q ON q.set_key = s.set_key AND s.n > 0 LEFT JOIN component c ON c.set_key = s.set_key AND s.n > 0
"""

ORACLE_SQL["op7_contamination"] = r"""
WITH texts AS (
  SELECT row_number() OVER () AS row, doc_id AS id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents),
tests AS (
  SELECT row_number() OVER () AS row, item_id AS id,
    regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM (SELECT DISTINCT item_id, text FROM benchmark)),
item_sets AS (SELECT row, id, unnest(list_distinct(list_transform(range(1, greatest(len(ws) - 3, 2)), lambda i: array_to_string(ws[i:i + 4], ' ')))) AS g
  FROM tests WHERE len(ws) > 0),
text_sets AS (SELECT row, id, unnest(list_distinct(list_transform(range(1, greatest(len(ws) - 3, 2)), lambda i: array_to_string(ws[i:i + 4], ' ')))) AS g
  FROM texts WHERE len(ws) > 0),
sizes AS (SELECT row, count(*) AS n FROM item_sets GROUP BY row)
SELECT t.id AS doc_id, i.id AS item_id, s.n AS n_shingles, count(*) AS n_common, count(*) / s.n AS containment
FROM text_sets t JOIN item_sets i ON t.g = i.g JOIN sizes s ON s.row = i.row
GROUP BY t.row, t.id, i.row, i.id, s.n HAVING 100 * count(*) >= 80 * s.n
"""

ORACLE_SQL["op4_preference"] = r"""
WITH turns AS (
  SELECT conv_id // 2 AS pair_id, conv_id % 2 = 0 AS is_chosen, turn, role, text,
    '<|' || coalesce(role, '') || '|>' || chr(10) AS head, coalesce(text, '') || '<|end|>' || chr(10) AS body,
    row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS LAST, role NULLS FIRST, text NULLS FIRST) AS i
  FROM conversations WHERE conv_id IS NOT NULL),
sizes AS (SELECT pair_id, count(*) FILTER (is_chosen) AS nc, count(*) FILTER (NOT is_chosen) AS nr FROM turns GROUP BY pair_id),
first_difference AS (
  SELECT c.pair_id, min(c.i) AS i FROM turns c JOIN turns r ON c.pair_id = r.pair_id AND c.i = r.i AND c.is_chosen AND NOT r.is_chosen
  WHERE c.role IS DISTINCT FROM r.role OR c.text IS DISTINCT FROM r.text GROUP BY c.pair_id),
common AS (SELECT s.pair_id, nc > 0 AND nr > 0 AS paired, coalesce(d.i - 1, least(nc, nr)) AS k FROM sizes s LEFT JOIN first_difference d USING (pair_id)),
placed AS (
  SELECT t.pair_id, t.is_chosen, t.i, t.role, head, body, k, paired,
    CAST(sum(CASE WHEN t.i > k THEN len(head) + len(body) ELSE 0 END) OVER (PARTITION BY t.pair_id, t.is_chosen ORDER BY t.i) AS BIGINT) AS stop
  FROM turns t JOIN common USING (pair_id))
SELECT pair_id, any_value(paired) AS paired, any_value(k) AS n_common_turns,
  coalesce(string_agg(head || body, '' ORDER BY i) FILTER (is_chosen AND i <= k), '') AS prompt,
  coalesce(string_agg(head || body, '' ORDER BY i) FILTER (is_chosen AND i > k), '') AS chosen,
  coalesce(string_agg((stop - len(body)) || ':' || (stop - 1), ',' ORDER BY i) FILTER (is_chosen AND i > k AND role = 'assistant'), '') AS chosen_spans,
  coalesce(string_agg(head || body, '' ORDER BY i) FILTER (NOT is_chosen AND i > k), '') AS rejected,
  coalesce(string_agg((stop - len(body)) || ':' || (stop - 1), ',' ORDER BY i) FILTER (NOT is_chosen AND i > k AND role = 'assistant'), '') AS rejected_spans
FROM placed GROUP BY pair_id
"""
