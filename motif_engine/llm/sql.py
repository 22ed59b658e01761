"""DuckDB SQL for the queries that SQL can express, each by another route than the Spark plan."""

from __future__ import annotations

from .common import sql_words

MIXING = f"""
WITH d AS (SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len({sql_words('text')}) END AS size, md5(CAST(doc_id AS VARCHAR)) AS dg FROM documents),
s AS (SELECT source, CAST(SUM(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS weight FROM s),
f AS (SELECT *, source_size * 2.0::DOUBLE AS cap, source_size * 2.0::DOUBLE / weight AS fill, SUM(source_size) OVER () * 1.5::DOUBLE AS total FROM w),
l AS (SELECT *, coalesce(SUM(cap) OVER (ORDER BY fill, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
  SUM(weight) OVER (ORDER BY fill, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest FROM f),
t AS (SELECT source, source_size, round(least(cap, weight * MAX((total - before) / rest) OVER ()), 6) AS target,
  CAST('0x' || substr(md5('7|' || coalesce(source, 'null')), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE AS shift FROM l),
r AS (SELECT d.doc_id, d.size, t.source_size, t.target, t.shift, CASE WHEN t.source_size > 0 THEN least(t.target / t.source_size, 2.0::DOUBLE) ELSE 0 END AS rate,
  row_number() OVER (PARTITION BY d.source ORDER BY d.size, d.dg, d.doc_id) AS place FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, CAST((floor(shift + rate * place) - floor(shift + rate * (place - 1))) * size AS BIGINT) AS taken FROM r
"""

CHAT = """
WITH t AS (SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS place, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations),
c AS (SELECT conv_id, list('<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) ORDER BY place) AS turns FROM t GROUP BY conv_id),
k AS (SELECT a.* FROM c a WHERE NOT EXISTS (SELECT 1 FROM c b WHERE a.turns[1] = b.turns[1] AND len(b.turns) > len(a.turns) AND b.turns[:len(a.turns)] = a.turns)
  AND NOT EXISTS (SELECT 1 FROM c b WHERE b.turns = a.turns AND b.conv_id < a.conv_id)),
p AS (SELECT conv_id, unnest(range(0, CAST((len(turns) + 1023) // 1024 AS BIGINT))) AS part, turns FROM k)
SELECT conv_id, CAST(part AS BIGINT) AS part, CAST(len(turns[part * 1024 + 1:part * 1024 + 1024]) AS BIGINT) AS n_turns, array_to_string(turns[part * 1024 + 1:part * 1024 + 1024], '') AS rendered FROM p
"""

NEARDUP = f"""
WITH RECURSIVE w AS (SELECT doc_id, {sql_words("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS ws FROM documents),
s AS (SELECT doc_id, list_sort(list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
  ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END)) AS sh FROM w),
c AS (SELECT sh, min(doc_id) AS cls, len(sh) AS n FROM s WHERE len(sh) > 0 GROUP BY sh),
u AS (SELECT cls, n, unnest(sh) AS g FROM c),
e AS (SELECT a.cls AS x, b.cls AS y FROM u a JOIN u b ON a.g = b.g AND a.cls <> b.cls GROUP BY a.cls, b.cls, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
r(x, y) AS (SELECT cls, cls FROM c UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x),
m AS (SELECT x, min(y) AS component_id FROM r GROUP BY x)
SELECT s.doc_id, CAST(len(s.sh) AS BIGINT) AS n_shingles, coalesce(m.component_id, s.doc_id) AS component_id, s.doc_id = coalesce(m.component_id, s.doc_id) AS kept
FROM s LEFT JOIN c ON s.sh = c.sh LEFT JOIN m ON m.x = c.cls
"""

ANN = """
WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
n AS (SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS norm FROM v),
p AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.e, c.e) / (q.norm * c.norm) AS score FROM n q JOIN n c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM p)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""

SQL: dict[str, str] = {"op4_ann": ANN, "op2_neardup": NEARDUP, "op6_chat": CHAT, "op9_mixing": MIXING}
