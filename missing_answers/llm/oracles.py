"""DuckDB SQL for the operators that SQL can express."""

LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
WORDS = f"regexp_extract_all({LOWER}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP1 = f"""
WITH d AS (SELECT doc_id, {WORDS} AS w FROM documents),
p AS (
  SELECT doc_id, w, ' ' || array_to_string(w, ' ') || ' ' AS t,
    list_filter(range(1, len(w) + 1), lambda i: w[i] = 'cc' AND w[i + 1] = 'by') AS a,
    list_filter(range(1, len(w) + 1), lambda i: w[i] = 'general' AND w[i + 1] = 'public' AND w[i + 2] = 'license') AS b,
    list_filter(range(1, len(w) + 1), lambda i: w[i] = 'all' AND w[i + 1] = 'rights' AND w[i + 2] = 'reserved') AS c
  FROM d),
m AS (
  SELECT doc_id, len(w) AS n_words, list_concat(list_concat(a, b), c) AS places,
    list_filter([CASE WHEN len(a) > 0 THEN 'cc-by' END, CASE WHEN len(b) > 0 THEN 'gpl' END,
      CASE WHEN len(c) > 0 THEN 'reserved' END], lambda x: x IS NOT NULL) AS base,
    list_filter([
      CASE WHEN regexp_matches(t, ' licensed under the apache license (version )?2 0 ') THEN 'apache-2.0' END,
      CASE WHEN regexp_matches(t, ' redistribution and use in source and binary forms (with or without modification )?are permitted ') THEN 'bsd' END,
      CASE WHEN contains(t, ' cc by nc ') THEN 'cc-by-nc' END,
      CASE WHEN contains(t, ' cc by sa ') THEN 'cc-by-sa' END,
      CASE WHEN regexp_matches(t, ' copyright ([^ ]+ ){{1,8}}all rights reserved ') THEN 'copyright-notice' END,
      CASE WHEN regexp_matches(t, ' licensed under the (gnu )?general public license (as published by the free software foundation )?version 3 ') THEN 'gpl-3.0' END,
      CASE WHEN contains(t, ' under the mit license ') THEN 'mit' END,
      CASE WHEN regexp_matches(t, ' permission is hereby granted free of charge to any person obtaining a copy of ([^ ]+ ){{1,12}}to deal in the software without restriction ') THEN 'mit-text' END
      ], lambda x: x IS NOT NULL) AS own
  FROM p),
s AS (
  SELECT *, list_max(list_concat([0], list_transform(list_concat(base, own), lambda x: CASE x WHEN 'cc-by' THEN 2 WHEN 'gpl' THEN 3
    WHEN 'reserved' THEN 3 WHEN 'apache-2.0' THEN 7 WHEN 'bsd' THEN 10 WHEN 'cc-by-nc' THEN 3 WHEN 'cc-by-sa' THEN 3
    WHEN 'copyright-notice' THEN 4 WHEN 'gpl-3.0' THEN 8 WHEN 'mit' THEN 4 WHEN 'mit-text' THEN 19 END))) AS best
  FROM m)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(len(places) AS BIGINT) AS n_base,
  CAST(list_min(places) - 1 AS BIGINT) AS first_word, CAST(list_max(places) - 1 AS BIGINT) AS last_word,
  array_to_string(list_sort(base), ',') AS base_labels,
  array_to_string(list_sort(list_concat(base, own)), ',') AS labels,
  CAST(best AS DOUBLE) / (best + 2.0::DOUBLE) AS score
FROM s
"""

OP6 = f"""
WITH d AS (SELECT doc_id, {WORDS} AS w FROM documents),
b AS (SELECT item_id, {WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
i AS (SELECT item_id, w, least(10, len(w)) AS n FROM b WHERE len(w) > 0),
iw AS (
  SELECT DISTINCT item_id, n, list_slice(w, k, k + n - 1) AS s
  FROM (SELECT item_id, w, n, unnest(range(1, CAST(len(w) - n + 2 AS BIGINT))) AS k FROM i)),
lengths AS (SELECT DISTINCT n FROM iw),
dw AS (
  SELECT doc_id, n, k, list_slice(w, k, k + n - 1) AS s
  FROM (SELECT doc_id, w, n, unnest(range(1, CAST(len(w) - n + 2 AS BIGINT))) AS k FROM d, lengths WHERE len(w) >= n)),
hit AS (SELECT DISTINCT doc_id, item_id, dw.n, k FROM dw JOIN iw ON dw.n = iw.n AND dw.s = iw.s),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + n)) AS p FROM hit) GROUP BY doc_id),
items AS (
  SELECT doc_id, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS ids
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS x FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
  CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id)
"""

OP7 = """
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
g AS (SELECT text, max(doc_id) AS keep_id, count(*) AS n FROM t GROUP BY text)
SELECT doc_id, keep_id, CAST(n AS BIGINT) AS group_size, doc_id = keep_id AS kept, sha256(t.text) AS text_sha256
FROM t JOIN g ON t.text = g.text
"""

_MASK = "trim(regexp_replace(regexp_replace(line, '[^ \\t]*([0-9@]|://)[^ \\t]*', '<*>', 'g'), '[ \\t]+', ' ', 'g'), ' ')"

_SAME = (
    "list_sum(list_transform(range(1, CAST(c + 1 AS BIGINT)), "
    "lambda i: CASE WHEN t[i] = string_split(sm, ' ')[i] THEN 1 ELSE 0 END))"
)

OP9 = f"""
WITH raw AS (
  SELECT doc_id, k, line, {_MASK} AS m
  FROM (SELECT doc_id, generate_subscripts(ls, 1) AS k, unnest(ls) AS line
        FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents))),
rows AS (SELECT DISTINCT doc_id, m, string_split(m, ' ') AS t FROM raw WHERE m <> ''),
dist AS (SELECT m, t, len(t) AS c, list_slice(t, 1, 3) AS lead, list_slice(t, -3, len(t)) AS ending, count(*) AS n FROM rows GROUP BY m, t),
seed AS (
  SELECT c, lead, arg_max(m, struct_pack(n := n, m := m)) AS sm FROM dist GROUP BY c, lead HAVING sum(n) >= 5 AND count(*) > 1),
fits AS (
  SELECT m, sm FROM dist JOIN seed USING (c, lead) WHERE {_SAME} >= ceil(0.8 * c)),
left_over AS (SELECT * FROM dist WHERE m NOT IN (SELECT m FROM fits)),
seed2 AS (
  SELECT c, lead, ending, arg_max(m, struct_pack(n := n, m := m)) AS sm FROM left_over
  GROUP BY c, lead, ending HAVING sum(n) >= 5 AND count(*) > 1),
fits2 AS (
  SELECT m, sm FROM left_over JOIN seed2 USING (c, lead, ending) WHERE {_SAME} >= ceil(0.8 * c)),
tpl AS (SELECT m, sm AS template FROM fits UNION ALL SELECT m, sm AS template FROM fits2),
placed AS (SELECT doc_id, rows.m, coalesce(template, rows.m) AS template FROM rows LEFT JOIN tpl ON rows.m = tpl.m),
rec AS (SELECT template FROM placed GROUP BY template HAVING count(DISTINCT doc_id) >= 5),
gone AS (SELECT DISTINCT doc_id, m FROM placed JOIN rec USING (template))
SELECT raw.doc_id, count(*) AS n_lines, CAST(count(gone.m) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY k) FILTER (WHERE gone.m IS NULL), '')) AS kept_sha256
FROM raw LEFT JOIN gone ON raw.doc_id = gone.doc_id AND raw.m = gone.m
GROUP BY raw.doc_id
"""

ORACLES = {
    "op1_license_scan": OP1,
    "op6_decontamination": OP6,
    "op7_exact_dedup": OP7,
    "op9_line_dedup": OP9,
}
