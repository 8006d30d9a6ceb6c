"""DuckDB SQL for the operators' queries that SQL can express."""

from __future__ import annotations

from .chat import ESCAPES
from .decontaminate import LOWER, UPPER

_LOW = f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')"
_ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_BLACK = r"[^\x20\x09-\x0D]+"

OP1 = f"""
WITH b AS (SELECT item_id, regexp_extract_all({_LOW}, '{_ALNUM}') AS ws FROM benchmark),
win AS MATERIALIZED (SELECT DISTINCT item_id, sz, array_to_string(ws[i:i+sz-1], ' ') AS t FROM (
  SELECT item_id, ws, least(13, len(ws)) AS sz, unnest(range(1, len(ws) - least(13, len(ws)) + 2)) AS i FROM b WHERE len(ws) > 0)),
d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOW}, '{_ALNUM}') AS ws FROM documents),
g AS (SELECT doc_id, sz, i, array_to_string(ws[i:i+sz-1], ' ') AS t FROM (
  SELECT doc_id, ws, sz, unnest(range(1, len(ws) - sz + 2)) AS i FROM d, (SELECT DISTINCT sz FROM win))),
hit AS MATERIALIZED (SELECT g.doc_id, g.i, g.sz, win.item_id FROM g JOIN win ON g.t = win.t AND g.sz = win.sz),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + sz)) AS p FROM hit) GROUP BY doc_id),
named AS (SELECT doc_id, count(DISTINCT item_id) AS n, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM hit GROUP BY doc_id)
SELECT d.doc_id, len(d.ws) AS n_words, coalesce(c.n, 0) AS n_hit, coalesce(m.n, 0) AS n_items, sha256(coalesce(m.ids, '')) AS items_sha256,
  coalesce(c.n, 0) > 0 AND 20 * coalesce(c.n, 0) >= len(d.ws) AS contaminated
FROM d LEFT JOIN covered c USING (doc_id) LEFT JOIN named m USING (doc_id)"""


def _escaped(text: str) -> str:
    for plain, safe in ESCAPES:
        text = f"replace({text}, '{plain}', '{safe}')"
    return text


OP3 = f"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]')
SELECT CAST(conv_id AS BIGINT) AS conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(string_agg(CASE WHEN role = 'assistant' THEN text ELSE '' END, '' ORDER BY turn, role, text)) AS loss_sha256,
  CAST(sum(length({_escaped('role')}) + length({_escaped('text')}) + 11) AS BIGINT) AS formatted_chars
FROM c GROUP BY conv_id"""

OP5 = f"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOW}, '{_BLACK}') AS ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(ws[i:i+2], ' ') AS t FROM (SELECT doc_id, ws, unnest(range(1, greatest(2, len(ws) - 1))) AS i FROM d WHERE len(ws) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.t = b.t AND a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 90 * (x.n + y.n - c)),
e AS MATERIALIZED (SELECT a AS src, b AS dst FROM l UNION ALL SELECT b, a FROM l),
cc(vid, component) USING KEY (vid) AS (
  SELECT doc_id, doc_id FROM d
  UNION
  SELECT e.dst, min(cc.component) FROM cc JOIN e ON e.src = cc.vid JOIN recurring.cc AS r ON r.vid = e.dst WHERE cc.component < r.component GROUP BY e.dst)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, cc.component AS component_id FROM d LEFT JOIN n USING (doc_id) JOIN cc ON cc.vid = d.doc_id"""

OP7 = f"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{_BLACK}') AS ws FROM documents),
w AS MATERIALIZED (SELECT doc_id, i, md5(array_to_string(ws[i:i+49], ' ')) AS t FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM d WHERE len(ws) >= 50)),
f AS (SELECT t, min(doc_id) AS first FROM w GROUP BY t),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, p FROM (SELECT w.doc_id, unnest(range(w.i, w.i + 50)) AS p FROM w JOIN f USING (t) WHERE f.first < w.doc_id)),
k AS (SELECT x.doc_id, string_agg(x.word, ' ' ORDER BY x.p) AS kept FROM (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS p FROM d) x
  LEFT JOIN gone g ON g.doc_id = x.doc_id AND g.p = x.p WHERE g.p IS NULL GROUP BY x.doc_id)
SELECT d.doc_id, len(d.ws) AS n_words, coalesce(g.n, 0) AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256
FROM d LEFT JOIN k USING (doc_id) LEFT JOIN (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id) g USING (doc_id)"""

OP10 = """
WITH v AS MATERIALIZED (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * CAST(x AS DOUBLE))) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND NOT list_bool_or(list_transform(embedding, lambda x: x IS NULL OR NOT isfinite(x)))),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 20"""
