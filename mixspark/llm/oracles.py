"""SQL for DuckDB that the queries of this subpackage are held against, where SQL can express them."""

from __future__ import annotations

from .decontamination import UNITS

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

OP2 = r"""WITH calls AS (SELECT conv_id, turn, conv_id || ':' || turn AS call_id, text, count(*) OVER (PARTITION BY conv_id, turn) AS n_calls FROM conversations WHERE role = 'user'),
answers AS (SELECT conv_id, turn, conv_id || ':' || (turn - 1) AS call_id, text FROM conversations WHERE role = 'assistant'),
first AS (SELECT conv_id, call_id, count(*) AS n_results, min(turn) AS result_turn, min(text) AS content FROM answers GROUP BY conv_id, call_id),
linked AS (SELECT c.conv_id, c.call_id, c.turn, 'reply' AS name, CASE WHEN n_results IS NULL THEN 'orphan_call' WHEN n_calls > 1 THEN 'repeated' WHEN n_results > 1 THEN 'ambiguous' ELSE 'linked' END AS status, result_turn,
  concat_ws(',', CASE WHEN text IS NULL THEN 'type:prompt' END, CASE WHEN c.turn IS NULL THEN 'type:turn' END) AS errors, c.turn AS position, 'turn' AS ordered_by,
  '{"prompt":' || coalesce(CAST(to_json(text) AS VARCHAR), 'null') || ',"turn":' || coalesce(CAST(c.turn AS VARCHAR), 'null') || '}' AS arguments, content
  FROM calls c LEFT JOIN first f ON c.conv_id = f.conv_id AND c.call_id = f.call_id
  UNION ALL SELECT conv_id, call_id, NULL, NULL, 'orphan_result', turn, '', NULL, NULL, NULL, text FROM answers a WHERE NOT EXISTS (SELECT 1 FROM calls c WHERE c.conv_id = a.conv_id AND c.call_id = a.call_id))
SELECT conv_id, call_id, turn, name, status, result_turn, errors, position, ordered_by, arguments, errors = '' AS valid,
  '{"arguments":' || coalesce(arguments, 'null') || ',"content":' || coalesce(CAST(to_json(content) AS VARCHAR), 'null') || ',"id":' || coalesce(CAST(to_json(call_id) AS VARCHAR), 'null') || ',"name":' || coalesce(CAST(to_json(name) AS VARCHAR), 'null') || ',"status":"' || status || '"}' AS json FROM linked"""

_LETTERS = r"\p{L}\p{N}"
_UNITS = "|".join(sorted(UNITS, key=len, reverse=True))


def _template(table: str, ident: str, name: str) -> str:
    """<name>(id, r, t): raw and template words."""
    return rf"""{name}1 AS (SELECT {ident} AS id, string_split(trim(regexp_replace(coalesce(text, ''), '[ \t\n\x0B\f\r]+', ' ', 'g')), ' ') AS r FROM {table} WHERE {ident} IS NOT NULL),
{name}2 AS (SELECT id, r, list_transform(range(1, len(r) + 1), lambda i: regexp_replace(CASE WHEN i > 1 AND regexp_matches(r[i - 1], '[{_LETTERS},;]$') AND regexp_matches(r[i], '^\p{{Lu}}\p{{Ll}}') THEN regexp_replace(r[i], '^\p{{Lu}}[\p{{L}}\p{{M}}''-]*', '<name>') ELSE r[i] END, '(^|[^{_LETTERS}])[0-9]+([.,:/][0-9]+)*', '\1<num>', 'g')) AS t FROM {name}1),
{name}3 AS (SELECT id, r, list_transform(range(1, len(t) + 1), lambda i: regexp_replace(CASE WHEN i > 1 AND ends_with(t[i - 1], '<num>') THEN regexp_replace(t[i], '(?i)^({_UNITS})($|[^{_LETTERS}])', '<unit>\2') ELSE t[i] END, '(?i)<num>({_UNITS})($|[^{_LETTERS}])', '<num><unit>\2', 'g')) AS t FROM {name}2),
{name} AS MATERIALIZED (SELECT id, r, list_transform(t, lambda w: regexp_replace(lower(w), '[^\p{{L}}\p{{M}}\p{{N}}<>]+', '', 'g')) AS t FROM {name}3)"""


OP3 = rf"""WITH {_template('benchmark', 'item_id', 'b')},
{_template('documents', 'doc_id', 'd')},
items AS (SELECT id AS item_id, r, t, least(len(t), 8) AS width FROM b WHERE len(t) > 1 OR t[1] <> ''),
parts AS (SELECT item_id, r, t, width, unnest(range(1, len(t) - width + 2)) AS pos FROM items),
sized AS (SELECT *, list_aggregate(list_slice(t, pos, pos + width - 1), 'string_agg', ' ') AS win, len(list_filter(list_slice(t, pos, pos + width - 1), lambda w: contains(w, '<'))) * 2 > width AS mostly FROM parts),
used AS MATERIALIZED (SELECT item_id, r, t, width, pos, win, count(*) OVER (PARTITION BY item_id) AS n FROM (SELECT *, min(CAST(mostly AS INT)) OVER (PARTITION BY item_id) AS all_mostly FROM sized) WHERE NOT mostly OR all_mostly = 1),
widths AS (SELECT DISTINCT width FROM used),
spots AS (SELECT id AS doc_id, width, t, unnest(range(1, len(t) - width + 2)) AS place FROM d, widths WHERE len(t) >= width),
seen AS (SELECT doc_id, width, place, list_aggregate(list_slice(t, place, place + width - 1), 'string_agg', ' ') AS win FROM spots),
m AS MATERIALIZED (SELECT doc_id, item_id, n, pos, place FROM seen s JOIN used u ON s.win = u.win AND s.width = u.width),
covered AS (SELECT doc_id, item_id, n, count(DISTINCT pos) AS n_matched FROM m GROUP BY ALL HAVING count(DISTINCT pos) >= 0.5 * n),
slots AS (SELECT item_id, pos, k, lower(r[pos + k]) AS value FROM (SELECT item_id, r, t, pos, unnest(range(0, width)) AS k FROM used) WHERE contains(t[pos + k], '<')),
held AS MATERIALIZED (SELECT DISTINCT m.doc_id, m.item_id, place - m.pos AS shift, regexp_replace(value, '[^\p{{L}}\p{{M}}\p{{N}}]+', '', 'g') AS value, regexp_replace(lower(d.r[place + k]), '[^\p{{L}}\p{{M}}\p{{N}}]+', '', 'g') AS own FROM m JOIN slots s ON m.item_id = s.item_id AND m.pos = s.pos JOIN d ON d.id = m.doc_id),
judged AS (SELECT doc_id, item_id, count(*) FILTER (lo <> hi) AS broken, count(*) FILTER (lo = hi AND lo <> value) AS substituted FROM (SELECT doc_id, item_id, value, min(own) AS lo, max(own) AS hi FROM held GROUP BY ALL) GROUP BY ALL),
whole AS (SELECT c.*, coalesce(substituted, 0) AS substituted, coalesce(broken, 0) AS broken FROM covered c LEFT JOIN judged j ON c.doc_id = j.doc_id AND c.item_id = j.item_id),
torn AS (SELECT DISTINCT m.doc_id, m.item_id, m.n, place - pos AS shift, pos FROM m JOIN whole w ON m.doc_id = w.doc_id AND m.item_id = w.item_id WHERE broken > 0),
gaps AS (SELECT DISTINCT doc_id, item_id, shift, level, CASE level WHEN 0 THEN 0 ELSE n // level END AS gap FROM torn, (VALUES (0), (8), (4), (2)) AS l(level)),
steps AS (SELECT *, CASE WHEN shift - lag(shift) OVER (PARTITION BY doc_id, item_id, level ORDER BY shift) > gap THEN 1 ELSE 0 END AS begins FROM gaps),
runs AS MATERIALIZED (SELECT doc_id, item_id, shift, level, sum(begins) OVER (PARTITION BY doc_id, item_id, level ORDER BY shift) AS run FROM steps),
inside AS (SELECT t.doc_id, t.item_id, level, run, n, count(DISTINCT pos) AS n_matched FROM torn t JOIN runs r ON t.doc_id = r.doc_id AND t.item_id = r.item_id AND t.shift = r.shift GROUP BY ALL HAVING count(DISTINCT pos) >= 0.5 * n),
single AS (SELECT doc_id, item_id, level, run, count(*) FILTER (lo <> hi) AS broken, count(*) FILTER (lo = hi AND lo <> value) AS substituted FROM
  (SELECT h.doc_id, h.item_id, level, run, value, min(own) AS lo, max(own) AS hi FROM held h JOIN runs r ON h.doc_id = r.doc_id AND h.item_id = r.item_id AND h.shift = r.shift GROUP BY ALL) GROUP BY ALL),
fullest AS (SELECT i.doc_id, i.item_id, n, n_matched, coalesce(substituted, 0) AS substituted, row_number() OVER (PARTITION BY i.doc_id, i.item_id ORDER BY n_matched DESC, coalesce(substituted, 0)) AS place
  FROM inside i LEFT JOIN single s ON i.doc_id = s.doc_id AND i.item_id = s.item_id AND i.level = s.level AND i.run = s.run WHERE coalesce(broken, 0) = 0)
SELECT doc_id, item_id, n_matched, n AS n_windows, CAST(n_matched AS DOUBLE) / n AS coverage, substituted FROM whole WHERE broken = 0
UNION ALL SELECT doc_id, item_id, n_matched, n, CAST(n_matched AS DOUBLE) / n, substituted FROM fullest WHERE place = 1"""

OP6 = rf"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT doc_id, CASE WHEN len(ws) < 2 THEN ws ELSE list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) END AS sh FROM w),
sizes AS (SELECT doc_id, CAST(len(sh) AS BIGINT) AS n FROM s),
grams AS (SELECT doc_id, unnest(sh) AS g FROM s),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM pairs JOIN sizes a ON a.doc_id = x JOIN sizes b ON b.doc_id = y WHERE 100 * i >= 80 * (a.n + b.n - i)),
ways AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (SELECT doc_id AS id, doc_id AS seen FROM documents UNION SELECT y, seen FROM reach JOIN ways ON id = x)
SELECT doc_id, n AS n_shingles, min(seen) AS component_id, doc_id = min(seen) AS kept FROM sizes JOIN reach ON doc_id = id GROUP BY doc_id, n"""

OP9 = """WITH t AS (SELECT list_transform(range(256), lambda n: list_reduce(range(8), lambda c, i: CASE WHEN c & 1 = 1 THEN xor(3988292384::BIGINT, c >> 1) ELSE c >> 1 END, n)) AS tab),
bytes AS (SELECT doc_id, source, md5('mix:' || doc_id) AS digest, octet_length(encode(coalesce(text, ''))) AS len, hex(encode(coalesce(text, ''))) AS h FROM documents),
slim AS (SELECT doc_id, source, digest, len + 8 AS size, xor(list_reduce(list_transform(range(len), lambda i: ('0x' || substr(h, 2 * i + 1, 2))::BIGINT), lambda c, b: xor(t.tab[(xor(c, b) & 255) + 1], c >> 8), 4294967295), 4294967295) AS crc FROM bytes, t),
ranked AS (SELECT *, (2 * row_number() OVER (PARTITION BY source ORDER BY digest, doc_id NULLS FIRST, crc, size) - 1) / (2 * count(*) OVER (PARTITION BY source)) AS fraction FROM slim),
placed AS (SELECT *, row_number() OVER (ORDER BY fraction, source NULLS FIRST, digest, doc_id NULLS FIRST, crc, size) - 1 AS place, count(*) OVER () AS n FROM ranked)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(crc AS BIGINT) AS text_crc32, 'rows' AS law, CAST(place * 24 // n AS INT) AS shard, CAST(place - ((place * 24 // n) * n + 23) // 24 AS BIGINT) AS slot, CAST(NULL AS INT) AS grown_shard FROM placed"""

ORACLES = {"op2_tool_calls": OP2, "op3_decontamination": OP3, "op6_minhash": OP6, "op9_sharding": OP9}
