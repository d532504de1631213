"""SQL on raw pages: markup cut into tokens by patterns, and a recursive walk that keeps a stack of open elements.

Made independently of the encoder, so that the two can be held against each other.
"""

from __future__ import annotations

from ..sources.markup import VOID

#: The view `node`: the elements of each page with their region codes.
PAGE_NODES = r"""
WITH RECURSIVE plain AS (SELECT page_id, regexp_replace(coalesce(html, ''), '(?is)(<(?:script|style)\b[^>]*>).*?(</(?:script|style)\s*>)', '\1\2', 'g') AS html FROM pages),
marks AS (
  SELECT page_id, unnest(ms) AS mark, generate_subscripts(ms, 1) AS k
  FROM (SELECT page_id, list_filter(regexp_extract_all(html, '(?s)<!--.*?(?:-->|\z)|<![^>]*>|<\?[^>]*>|</?[A-Za-z][A-Za-z0-9:\-]*[^>]*>'), lambda m: regexp_matches(m, '^</?[A-Za-z]')) AS ms FROM plain)
),
named AS (SELECT page_id, k, mark, lower(regexp_extract(mark, '^</?([A-Za-z][A-Za-z0-9:\-]*)', 1)) AS tag FROM marks),
tokens AS (
  SELECT page_id, k, tag, CASE WHEN mark LIKE '</%' THEN 'end' WHEN tag IN (VOID_TAGS) OR mark LIKE '%/>' THEN 'void' ELSE 'start' END AS kind FROM named
  UNION ALL SELECT page_id, coalesce(max(k), 0) + 1, '', 'stop' FROM plain LEFT JOIN named USING (page_id) GROUP BY page_id
),
walk AS (
  SELECT page_id, CAST(0 AS BIGINT) AS k, CAST([] AS STRUCT(tag VARCHAR, start BIGINT, n BIGINT)[]) AS held, CAST(0 AS BIGINT) AS tick, CAST(0 AS BIGINT) AS n,
    CAST([] AS STRUCT(tag VARCHAR, start BIGINT, "end" BIGINT, level BIGINT, up BIGINT, n BIGINT)[]) AS made FROM plain
  UNION ALL
  SELECT page_id, k, CASE kind WHEN 'start' THEN list_append(held, {'tag': tag, 'start': tick, 'n': n}) WHEN 'void' THEN held ELSE held[:len(held) - gone] END,
    tick + CASE kind WHEN 'start' THEN 1 WHEN 'void' THEN 2 ELSE gone END, n + CASE WHEN kind IN ('start', 'void') THEN 1 ELSE 0 END,
    CASE kind WHEN 'start' THEN [] WHEN 'void' THEN [{'tag': tag, 'start': tick, 'end': tick + 1, 'level': len(held) + 1, 'up': held[-1].start, 'n': n}]
      ELSE list_transform(range(0, gone), lambda j: {'tag': held[len(held) - j].tag, 'start': held[len(held) - j].start, 'end': tick + j, 'level': len(held) - j, 'up': CASE WHEN len(held) - j > 1 THEN held[len(held) - j - 1].start END, 'n': held[len(held) - j].n}) END
  FROM (
    SELECT w.page_id, t.k, t.tag, t.kind, w.held, w.tick, w.n,
      CASE t.kind WHEN 'stop' THEN len(w.held) WHEN 'end' THEN coalesce(list_position(list_reverse(list_transform(w.held, lambda h: h.tag)), t.tag), 0) ELSE 0 END AS gone
    FROM walk w JOIN tokens t ON t.page_id = w.page_id AND t.k = w.k + 1
  )
),
node AS (SELECT page_id AS doc_id, x.start AS start, x."end" AS "end", CAST(x.level AS INT) AS level, x.up AS up, x.tag AS tag, page_id || '-' || x.n AS node_key FROM (SELECT page_id, unnest(made) AS x FROM walk))
""".replace("VOID_TAGS", ", ".join(f"'{v}'" for v in sorted(VOID)))

ENCODE_PAGES = f'{PAGE_NODES} SELECT doc_id, start, "end", level, coalesce(up, -1) AS parent_start, tag, node_key FROM node'


def pairs_sql(outer: str, inner: str, names: tuple[str, str], where: str = "TRUE") -> str:
    """Pairs of elements of two tags, the second inside the first (u), which passes `where`."""
    a, b = names
    return f"""{PAGE_NODES}
SELECT u.doc_id, u.start AS {a}_start, x.start AS {b}_start, u.node_key AS {a}_key, x.node_key AS {b}_key
FROM (SELECT * FROM node u WHERE tag = '{outer}' AND {where}) u JOIN node x ON x.doc_id = u.doc_id AND x.tag = '{inner}' AND x.start > u.start AND x.start < u."end"
"""


NESTED_SELF_PAIRS = pairs_sql("p", "p", ("p", "p2"))
SAME_TAG_TWICE = pairs_sql("b", "p", ("b", "p"), """EXISTS (SELECT 1 FROM node y WHERE y.doc_id = u.doc_id AND y.tag IN ('a', 'b') AND y.start > u.start AND y.start < u."end")""")
RECURSIVE_CHILD_AXES = pairs_sql(
    "p",
    "p",
    ("p", "p3"),
    """(EXISTS (SELECT 1 FROM node y WHERE y.doc_id = u.doc_id AND y.up = u.start AND y.tag = 'br')
  OR EXISTS (SELECT 1 FROM node b1 JOIN node p2 ON p2.doc_id = b1.doc_id AND p2.up = b1.start AND p2.tag = 'p' JOIN node b3 ON b3.doc_id = p2.doc_id AND b3.up = p2.start AND b3.tag = 'b'
    WHERE b1.doc_id = u.doc_id AND b1.up = u.start AND b1.tag = 'b'))""",
)
