"""SQL texts (DuckDB) that state the same results from the given tables alone."""

from __future__ import annotations

DIST = {"l2": "list_distance({a}, {b})", "ip": "-list_inner_product({a}, {b})", "cosine": "1 - list_cosine_similarity({a}, {b})"}


def dist(a: str, b: str, metric: str = "l2", digits: int = 12) -> str:
    return f"round({DIST[metric].format(a=a, b=b)}, {digits})"


E = "e AS (SELECT vec_id AS id, embedding::DOUBLE[] AS vec, label FROM embeddings)"
Q = "q AS (SELECT id AS qid, vec AS qvec FROM e)"


def book(k: int, name: str = "cb") -> str:
    return f"{name} AS (SELECT id AS cell_id, vec AS c FROM e WHERE id % greatest(1, (SELECT count(*) FROM e) // {k}) = 0 ORDER BY id LIMIT {k})"


def assigned(docs: str = "e", book: str = "cb", name: str = "a", metric: str = "l2") -> str:
    return f"""{name} AS (SELECT id, vec, cell_id, cell_dist FROM (
  SELECT d.*, cb.cell_id, {dist('d.vec', 'cb.c', metric)} AS cell_dist,
         row_number() OVER (PARTITION BY d.id ORDER BY {dist('d.vec', 'cb.c', metric)}, cb.cell_id) AS r
  FROM {docs} d, {book} cb) WHERE r = 1)"""


def probes(p: int, name: str = "x", book: str = "cb", metric: str = "l2") -> str:
    return f"""{name} AS (SELECT qid, qvec, cell_id, cell_dist, r AS probe_rank FROM (
  SELECT q.*, cb.cell_id, {dist('q.qvec', 'cb.c', metric)} AS cell_dist,
         row_number() OVER (PARTITION BY q.qid ORDER BY {dist('q.qvec', 'cb.c', metric)}, cb.cell_id) AS r
  FROM q, {book} cb) WHERE r <= {p})"""


def ranked(source: str, k: int, name: str) -> str:
    return f"{name} AS (SELECT qid, id, dist, r::INTEGER AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS r FROM {source}) WHERE r <= {k})"


def candidates(name: str = "c", metric: str = "l2", probes: str = "x", docs: str = "a") -> str:
    return f"{name} AS (SELECT x.qid, a.id, {dist('x.qvec', 'a.vec', metric)} AS dist FROM {probes} x JOIN {docs} a USING (cell_id))"


def everything(name: str, docs: str = "e", metric: str = "l2", selfless: bool = False) -> str:
    return f"{name} AS (SELECT q.qid, d.id, {dist('q.qvec', 'd.vec', metric)} AS dist FROM q, {docs} d {'WHERE q.qid <> d.id' if selfless else ''})"


OUT = "SELECT qid, id, round(dist, 6) AS dist, rank FROM {}"


def knn(metric: str, k: int = 10) -> str:
    return f"WITH {E}, {Q}, {everything('w', metric=metric, selfless=True)}, {ranked('w', k, 'r')} {OUT.format('r')}"


def ivf(k: int, p: int, cells: int, docs_where: str = "") -> str:
    docs = f"f AS (SELECT * FROM e {docs_where})"
    return f"WITH {E}, {Q}, {docs}, {book(cells)}, {assigned('f')}, {probes(p)}, {candidates()}, {ranked('c', k, 'r')} {OUT.format('r')}"


def hashed(table: str, id_expr: str, text: str, dim: int, name: str, where: str = "") -> str:
    """Hashed bags of words as arrays of length dim; lower-case runs of letters, digits and underscores."""
    return f"""{name}_t AS (SELECT {id_expr} AS id, unnest(regexp_split_to_array(lower({text}), '[^\\p{{L}}\\p{{N}}_]+')) AS w FROM {table} {where}),
{name}_h AS (SELECT id, ('0x' || substr(md5(w), 1, 8))::BIGINT AS h FROM {name}_t WHERE w <> ''),
{name}_b AS (SELECT id, h % {dim} AS b, sum(CASE WHEN (h // {dim}) % 2 = 0 THEN 1.0 ELSE -1.0 END) AS s FROM {name}_h GROUP BY ALL),
{name}_n AS (SELECT id, sqrt(sum(s * s)) AS n FROM {name}_b GROUP BY id),
{name}_g AS (SELECT n.id, i AS b, n.n FROM {name}_n n, range({dim}) t(i) WHERE n.n > 0),
{name} AS (SELECT g.id, list((coalesce(s, 0) / g.n)::FLOAT::DOUBLE ORDER BY g.b) AS vec FROM {name}_g g LEFT JOIN {name}_b b ON g.id = b.id AND g.b = b.b GROUP BY g.id)"""
