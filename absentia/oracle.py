"""SQL texts that define what the queries must return, written from the definitions and apart from the engine."""

from __future__ import annotations

from .sources.tables import corpus_sql


class Frequent(tuple):
    """Stands for the n commonest keywords of a corpus (ties by word), which SQL finds itself."""

    def __new__(cls, name: str, n: int):
        own = super().__new__(cls, ("",) * n)
        own.sql = f"(SELECT list(k ORDER BY n DESC, k) FROM (SELECT k, count(*) AS n FROM (SELECT unnest(doc) AS k FROM ({corpus_sql(name)})) GROUP BY k ORDER BY n DESC, k LIMIT {n}))"
        return own


def lit(words) -> str:
    if isinstance(words, Frequent):
        return words.sql
    return "[" + ", ".join("'" + w.replace("'", "''") + "'" for w in words) + "]"


TSIM = {
    "jaccard": "CASE WHEN ({n}) + ({s}) - ({i}) > 0 THEN ({i})::DOUBLE / (({n}) + ({s}) - ({i})) ELSE 0.0 END",
    "dice": "CASE WHEN ({n}) + ({s}) > 0 THEN 2.0::DOUBLE * ({i}) / (({n}) + ({s})) ELSE 0.0 END",
    "cosine": "CASE WHEN ({n}) * ({s}) > 0 THEN ({i})::DOUBLE / sqrt((({n}) * ({s}))::DOUBLE) ELSE 0.0 END",
}


def space(name: str, where: str = "") -> str:
    """CTEs objects, box, placed (objects with d, the distance to the centre of the box)."""
    return f"""objects AS MATERIALIZED (SELECT * FROM ({corpus_sql(name)}) {where}),
box AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, (min(x) + max(x)) / 2.0 AS qx, (min(y) + max(y)) / 2.0 AS qy FROM objects),
placed AS MATERIALIZED (SELECT obj_id, x, y, doc, doc_len, sqrt(((x - qx) / (x1 - x0)) * ((x - qx) / (x1 - x0)) + ((y - qy) / (y1 - y0)) * ((y - qy) / (y1 - y0))) / 1.4142135623730951::DOUBLE AS d FROM objects, box)"""


def scored(words, alpha: float, model: str = "jaccard", name: str = "scored") -> str:
    i = f"len(list_intersect(doc, {lit(words)}))" if words else "0"
    t = TSIM[model].format(n="doc_len", s=str(len(words)), i=i)
    return f"{name} AS MATERIALIZED (SELECT *, {alpha}::DOUBLE * (1.0 - d) + (1.0::DOUBLE - {alpha}::DOUBLE) * t AS st FROM (SELECT *, {t} AS t FROM placed))"


def ranked(name: str = "ranked", source: str = "scored") -> str:
    return f"{name} AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY st DESC, obj_id) AS pos, rank() OVER (ORDER BY st DESC) AS rank FROM {source})"


def question(name: str, words, positions, alpha: float = 0.5, model: str = "jaccard", where: str = "", missing: str | None = None) -> str:
    """CTEs up to enc (objects as bits over the universe), mis (missing objects), u (universe), w (weights)."""
    missing = missing or f"SELECT obj_id, doc, doc_len, d FROM ranked WHERE pos IN ({', '.join(map(str, positions))})"
    return f"""{space(name, where)}, {scored(words, alpha)}, {ranked()},
mis0 AS MATERIALIZED ({missing}),
extra AS (SELECT DISTINCT k FROM (SELECT unnest(doc) AS k FROM mis0) WHERE NOT list_contains({lit(words)}, k)),
u AS MATERIALIZED (SELECT k, i - 1 AS i FROM (SELECT unnest({lit(words)}) AS k, generate_subscripts({lit(words)}, 1) AS i) UNION ALL SELECT k, {len(words)} + row_number() OVER (ORDER BY k) - 1 FROM extra),
n AS (SELECT count(*)::BIGINT AS n FROM u),
kw AS (SELECT obj_id, unnest(doc) AS k FROM objects),
bits AS (SELECT obj_id, sum(1::BIGINT << i::BIGINT)::BIGINT AS b FROM kw JOIN u USING (k) GROUP BY obj_id),
enc AS MATERIALIZED (SELECT p.obj_id, p.d, p.doc_len, coalesce(b, 0) AS b FROM placed p LEFT JOIN bits USING (obj_id)),
mis AS MATERIALIZED (SELECT m.obj_id AS mid, e.d AS md, e.doc_len AS mn, e.b AS mb FROM mis0 m JOIN enc e USING (obj_id)),
nt AS (SELECT k, i, count(obj_id) AS nt FROM u LEFT JOIN kw USING (k) GROUP BY k, i),
w AS MATERIALIZED (SELECT i, sum(CASE WHEN (mb >> i) & 1 = 1 THEN 1 ELSE -1 END * ln(((SELECT count(*) FROM objects) - nt + 0.5) / (nt + 0.5))) AS w FROM nt, mis GROUP BY i)"""


def ranks(words, alpha: float = 0.5, lam: float = 0.5, k0: int = 10, model: str = "jaccard", masks: str = "SELECT unnest(range(0, 1::BIGINT << (SELECT n FROM n))) AS mask") -> str:
    """CTEs cand (mask, dd, parti), cr (mask, rank: the worst over the missing objects), cost (with penalty)."""
    mask0 = (1 << len(words)) - 1
    so = TSIM[model].format(n="e.doc_len", s="bit_count(c.mask)", i="bit_count(e.b & c.mask)")
    sm = TSIM[model].format(n="m.mn", s="bit_count(c.mask)", i="bit_count(m.mb & c.mask)")
    score = f"{alpha}::DOUBLE * (1.0 - {{d}}) + (1.0::DOUBLE - {alpha}::DOUBLE) * ({{t}})"
    return f"""cand AS MATERIALIZED (SELECT mask, bit_count(xor(mask, {mask0}::BIGINT))::BIGINT AS dd,
 round((SELECT coalesce(sum(CASE WHEN (mask >> i) & 1 > ({mask0}::BIGINT >> i) & 1 THEN w WHEN (mask >> i) & 1 < ({mask0}::BIGINT >> i) & 1 THEN -w ELSE 0.0 END), 0.0) FROM w), 9) AS parti FROM ({masks})),
bars AS MATERIALIZED (SELECT c.mask, m.mid, {score.format(d='m.md', t=sm)} AS bar FROM cand c, mis m),
so AS (SELECT c.mask, c.mid, count(*) FILTER (WHERE {score.format(d='e.d', t=so)} > c.bar) AS n FROM bars c, enc e GROUP BY c.mask, c.mid),
cr AS MATERIALIZED (SELECT mask, max(n) + 1 AS rank FROM so GROUP BY mask),
r0 AS MATERIALIZED (SELECT rank AS r0 FROM cr WHERE mask = {mask0}),
cost AS MATERIALIZED (SELECT mask, dd, parti, rank, round({lam}::DOUBLE * (greatest(0, rank - {k0})::DOUBLE / (r0 - {k0})) + (1.0::DOUBLE - {lam}::DOUBLE) * (dd::DOUBLE / n), 12) AS penalty
 FROM cand JOIN cr USING (mask), r0, n)"""


def answer(words, k0: int = 10, limit: int = 1, extra: str = "") -> str:
    return f"""SELECT {extra}coalesce((SELECT string_agg(k, ',' ORDER BY k) FROM u WHERE (c.mask >> u.i) & 1 = 1), '') AS keywords, mask, rank, greatest(rank, {k0}) AS k_prime, greatest(rank, {k0}) - {k0} AS delta_k, dd::INTEGER AS delta_doc, penalty
FROM (SELECT *, row_number() OVER (ORDER BY penalty, dd, parti DESC, mask) AS pos FROM cost) c WHERE pos <= {limit}"""


def answer_sql(name: str, words, positions=(51,), alpha: float = 0.5, lam: float = 0.5, k0: int = 10, model: str = "jaccard", limit: int = 1, masks: str | None = None, extra: str = "", where: str = "", missing: str | None = None) -> str:
    options = {} if masks is None else {"masks": masks}
    return f"WITH {question(name, words, positions, alpha, model, where, missing)},\n{ranks(words, alpha, lam, k0, model, **options)}\n{answer(words, k0, limit, extra)}"


def sample_sql(words, count: int, pick: str) -> str:
    """Masks of a sample by rule, and the original."""
    mask0 = (1 << len(words)) - 1
    order = "parti DESC, dd, mask" if pick == "promising" else "dd, parti DESC, mask"
    total = f"(SELECT coalesce(sum(CASE WHEN (mask >> i) & 1 > ({mask0}::BIGINT >> i) & 1 THEN w WHEN (mask >> i) & 1 < ({mask0}::BIGINT >> i) & 1 THEN -w ELSE 0.0 END), 0.0) FROM w)"
    return f"SELECT mask FROM (SELECT mask FROM (SELECT mask, round({total}, 9) AS parti, bit_count(xor(mask, {mask0}::BIGINT)) AS dd FROM (SELECT unnest(range(0, 1::BIGINT << (SELECT n FROM n))) AS mask)) ORDER BY {order} LIMIT {count}) UNION SELECT {mask0}::BIGINT"
