"""DuckDB twins of the queries that SQL can express."""

from __future__ import annotations

from lingsum.llm.sharding import DIGITS, Node, grown, tree

OP1 = r"""
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS c
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, b.vec_id,
         CAST(list_sum(list_transform(range(1, len(q.c) + 1), lambda i: q.c[i] * b.c[i])) AS BIGINT) AS score
  FROM v q JOIN v b ON q.vec_id <> b.vec_id AND len(q.c) = len(b.c)
  WHERE q.vec_id % 20 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20
"""

OP5 = r"""
WITH v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS c
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), s AS (
  SELECT q.vec_id AS query_id, b.vec_id, sqrt(list_reduce(list_transform(range(1, len(q.c) + 1), lambda i: (q.c[i] - b.c[i]) * (q.c[i] - b.c[i])), lambda x, y: x + y)) AS score
  FROM v q JOIN v b ON q.vec_id <> b.vec_id AND len(q.c) = len(b.c)
  WHERE q.vec_id % 100 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""

OP3 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws
  FROM documents
), g AS (
  SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 2 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) END) AS s
  FROM w
), n AS (SELECT doc_id, count(*) AS k FROM g GROUP BY doc_id),
p AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared
  FROM g a JOIN g b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2
), e AS (
  SELECT x, y FROM p JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y
  WHERE 100 * shared >= 80 * (nx.k + ny.k - shared)
), u AS (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
r AS (
  SELECT doc_id AS a, doc_id AS b FROM documents
  UNION
  SELECT r.a, u.y FROM r JOIN u ON u.x = r.b
), c AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.k, 0) AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d JOIN c ON c.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""


PII = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS x FROM documents), m AS (
  SELECT doc_id,
    regexp_extract_all(x, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+') AS email,
    list_filter(regexp_extract_all(x, '[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+'), lambda a: len(list_filter(string_split(a, '.'), lambda p: len(ltrim(p, '0')) > 3 OR coalesce(TRY_CAST(p AS INTEGER), 0) > 255)) = 0) AS ip,
    list_transform(regexp_extract_all(x, '[0-9](?:[ -]?[0-9])+'), lambda a: reverse(regexp_replace(a, '[^0-9]', '', 'g'))) AS card,
    list_transform(regexp_extract_all(x, '\+[0-9][ ().0-9-]+[0-9]'), lambda a: len(regexp_replace(a, '[^0-9]', '', 'g'))) AS phone
  FROM t
)
SELECT doc_id, len(email) AS n_email, len(ip) AS n_ip,
  len(list_filter(card, lambda d: len(d) BETWEEN 16 AND 19 AND list_sum(list_transform(range(len(d)), lambda i: CASE WHEN i % 2 = 0 THEN CAST(d[i + 1] AS INTEGER) WHEN CAST(d[i + 1] AS INTEGER) >= 5 THEN 2 * CAST(d[i + 1] AS INTEGER) - 9 ELSE 2 * CAST(d[i + 1] AS INTEGER) END)) % 10 = 0)) AS n_card,
  len(list_filter(phone, lambda n: n BETWEEN 8 AND 15)) AS n_phone
FROM m
"""


def _race(nodes: tuple[Node, ...]) -> str:
    """The shard reached from a list of siblings, as nested CASE over the winners' draws."""
    if len(nodes) == 1:
        return str(nodes[0].shard) if nodes[0].shard is not None else _race(nodes[0].children)
    part = f"substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || '/{{}}'), 1, {DIGITS})"
    draw = lambda n: f"-ln((CAST(('0x' || {part.format(n.name)}) AS BIGINT) + 0.5) / {float(16**DIGITS)!r}) / {n.weight!r}"
    draws = [draw(n) for n in nodes]
    low = f"least({', '.join(draws)})"
    cases = " ".join(f"WHEN {d} = {low} THEN {n.shard if n.shard is not None else _race(n.children)}" for n, d in zip(nodes, draws, strict=True))
    return f"CASE {cases} END"


def op7(shards: int = 24) -> str:
    regions = tree(shards)
    return f"""
WITH d AS (
  SELECT doc_id, strlen(coalesce(text, '')) + 8 AS size, text, CAST({_race(regions)} AS INTEGER) AS shard, CAST({_race(grown(regions, shards))} AS INTEGER) AS grown_shard
  FROM documents
)
SELECT doc_id, CAST(size AS BIGINT) AS size, shard, grown_shard,
       row_number() OVER (PARTITION BY shard ORDER BY doc_id) - 1 AS slot, 'key' AS law
FROM d
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_exact_top_k": OP1, "op3_minhash_near_dedup": OP3, "op5_nearest_neighbours": OP5, "sharding_placement": op7(), "personal_data_counts": PII}
