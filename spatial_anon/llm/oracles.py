"""DuckDB SQL for the training-data queries that SQL can express."""

from __future__ import annotations

from .license_scan import TEMPLATES, THRESHOLD

_templates = ", ".join("({}, '{}', '{}')".format(n, i, t.replace("'", "''")) for n, (i, t) in enumerate(TEMPLATES))
_words = lambda text: f"regexp_extract_all(lower(coalesce({text}, '')), '[\\p{{L}}\\p{{N}}]+')"
_bigrams = lambda w: f"list_transform(range(1, len({w})), lambda i: {w}[i] || ' ' || {w}[i + 1])"

LICENSE = f"""
WITH t AS (SELECT n, id, len(w) AS n_words, list_distinct({_bigrams('w')}) AS g FROM (SELECT n, id, {_words('text')} AS w FROM (VALUES {_templates}) v(n, id, text)) WHERE len(w) > 1),
tg AS (SELECT n, unnest(g) AS gram FROM t),
d AS (SELECT doc_id, row_number() OVER () AS uid, text FROM documents),
w AS (SELECT uid, {_bigrams('w')} AS g FROM (SELECT uid, {_words('text')} AS w FROM d)),
starts AS (SELECT DISTINCT uid, n, pos FROM (SELECT uid, unnest(g) AS gram, generate_subscripts(g, 1) AS pos FROM w) JOIN tg USING (gram)),
busy AS (SELECT uid, n FROM starts JOIN t USING (n) GROUP BY uid, n, len(t.g) HAVING count(*) >= len(t.g) * {THRESHOLD / (2 - THRESHOLD)!r} - 1e-9),
units AS (
  SELECT uid, n, 'window' AS unit, pos - 1 AS place, list_distinct(w.g[pos : pos + t.n_words - 2]) AS g
  FROM busy JOIN starts USING (uid, n) JOIN w USING (uid) JOIN t USING (n)
  UNION ALL
  SELECT uid, n, 'line', place, list_distinct({_bigrams('lw')}) FROM busy JOIN (
    SELECT uid, place, {_words('line')} AS lw FROM (
      SELECT uid, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) - 1 AS place FROM d)) USING (uid)),
hits AS (SELECT uid, id, unit, place, 2.0::DOUBLE * len(list_intersect(units.g, t.g)) / (len(units.g) + len(t.g)) AS dice FROM units JOIN t USING (n) WHERE len(units.g) > 0),
best AS (SELECT * FROM hits WHERE dice >= {THRESHOLD!r})
SELECT d.doc_id, b.license, coalesce(b.dice, 0.0::DOUBLE) AS dice, b.b.unit AS unit, b.b.place::BIGINT AS place, coalesce(b.licenses, '') AS licenses
FROM d LEFT JOIN (
  SELECT uid, arg_min(id, (-dice, id, unit, place)) AS license, max(dice) AS dice,
         arg_min({{'unit': unit, 'place': place}}, (-dice, id, unit, place)) AS b, array_to_string(list_sort(list(DISTINCT id)), ',') AS licenses
  FROM best GROUP BY uid) b USING (uid)
"""

CHAT = """
WITH placed AS (
  SELECT conv_id, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS place,
         count(*) OVER (PARTITION BY conv_id) AS n FROM conversations),
keyed AS (
  SELECT *, string_agg(md5(coalesce('r' || role, '')) || md5(coalesce('t' || text, '')), '' ) OVER (PARTITION BY conv_id ORDER BY place) AS prefix FROM placed),
whole AS (SELECT n, prefix, min(conv_id) AS conv_id FROM keyed WHERE place = n GROUP BY n, prefix),
kept AS (SELECT conv_id FROM whole WHERE NOT EXISTS (SELECT 1 FROM keyed k WHERE k.place < k.n AND k.place = whole.n AND k.prefix = whole.prefix))
SELECT conv_id, n AS n_turns,
       string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || coalesce(text, '') || chr(10) || '<|end|>' || chr(10), '' ORDER BY place) AS rendered
FROM placed JOIN kept USING (conv_id) GROUP BY conv_id, n
"""

_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
_UPPER = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"

DECONTAMINATE = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {_UPPER}), '{_WORD}') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), {_UPPER}), '{_WORD}') AS w FROM benchmark),
win AS (
  SELECT DISTINCT item_id, l, array_to_string(w[i : i + l - 1], ' ') AS s
  FROM (SELECT item_id, w, least(len(w), 10) AS l, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM b WHERE len(w) > 0)),
lens AS (SELECT DISTINCT l FROM win),
hit AS (
  SELECT doc_id, i, p.l, item_id FROM (
    SELECT doc_id, i, l, array_to_string(w[i : i + l - 1], ' ') AS s
    FROM (SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS i FROM d, lens WHERE len(w) >= l)) p JOIN win USING (l, s)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + l)) AS p FROM (SELECT DISTINCT doc_id, i, l FROM hit)) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS id FROM hit) GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id)
"""

NGRAM = f"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {_UPPER}), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, least(len(w), 1)) + 1)) AS i FROM d)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
link AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id
  JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, na.n, nb.n HAVING 100 * count(*) >= 80 * (na.n + nb.n - count(*))),
reach(u, v) AS (SELECT u, v FROM link UNION SELECT r.u, l.v FROM reach r JOIN link l ON l.u = r.v)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(r.m, d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT u, min(v) AS m FROM reach GROUP BY u) r ON r.u = d.doc_id
"""

ORACLES = {"op1_license_scan": LICENSE, "op3_chat_collapse": CHAT, "op4_decontaminate": DECONTAMINATE, "op9_ngram_join": NGRAM}
