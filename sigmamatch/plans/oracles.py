"""SQL counterparts of the named queries, for an engine that reads the same tables."""

from __future__ import annotations

import math

from ..functions.density import HALF_LOG_2PI
from ..sources.workload import Recipe


def num(x: float) -> str:
    """A DOUBLE literal; plain decimals would be DECIMAL."""
    return f"({x:.17e})"


def unit(key: str, dim: str, purpose: str) -> str:
    return f"((('0x' || substr(md5({key}::VARCHAR || '|' || ({dim})::VARCHAR || '|{purpose}'), 1, 8))::BIGINT + 0.5e0) / 4294967296e0)"


def normal(key: str, dim: str, purposes: tuple[str, str] = ("n1", "n2")) -> str:
    return f"(sqrt(-2e0 * ln({unit(key, dim, purposes[0])})) * cos({num(2 * math.pi)} * {unit(key, dim, purposes[1])}))"


def spread(r: Recipe, key: str, dim: str, purpose: str) -> str:
    u = unit(key, dim, purpose)
    if r.law == "quality":
        return f"({num(r.a)} * pow({num(r.b / r.a)}, {unit(key, '0', 'quality' if purpose == 'sigma' else 'qquality')}) * (0.5e0 + {u}))"
    if r.law == "log":
        return f"({num(r.a)} * pow({num(r.b / r.a)}, {u}))"
    return f"({num(r.a)} + {num(r.b - r.a)} * {u})"


def database(r: Recipe) -> str:
    """CTE v(id, dim, mu, sigma)."""
    mu = "embedding[t.dim + 1]::DOUBLE" if r.table == "embeddings" else unit(r.key, "t.dim", "mu")
    if r.around:
        mu = f"{unit('(o_custkey % 50)', 't.dim', 'c')} + {num(r.around)} * {normal(r.key, 't.dim', ('m1', 'm2'))}"
    return f"""v AS (SELECT {r.key} AS id, t.dim AS dim, {mu} AS mu, {spread(r, r.key, 't.dim', 'sigma')} AS sigma
        FROM {r.table}, range({r.d}) t(dim))"""


def workload(r: Recipe, n: int) -> str:
    """CTEs v and q(qid, dim, mu, sigma)."""
    moved = "sigma" if r.noise == "object" else "sqrt(sigma * sigma + s * s)"
    return f"""{database(r)},
    chosen AS (SELECT {r.key} AS id FROM {r.table} ORDER BY md5({r.key}::VARCHAR || '|pick'), {r.key} LIMIT {n}),
    q AS (SELECT id AS qid, dim, mu + {moved} * {normal('id', 'dim')} AS mu, s AS sigma
        FROM (SELECT *, {spread(r, 'id', 'dim', 'qsigma')} AS s FROM v JOIN chosen USING (id)))"""


def wide(r: Recipe, term, name: str = "pairs") -> str:
    """CTE name(qid, id, ld) with one row a pair from the start: the features' terms are spelled out."""
    row = lambda t, key: f"(SELECT {key}, list(mu ORDER BY dim) AS mu, list(sigma ORDER BY dim) AS sigma FROM {t} GROUP BY 1)"
    total = " + ".join(term(*[f"{t}.{c}[{i + 1}]" for t in ("q", "v") for c in ("mu", "sigma")]) for i in range(r.d))
    return f"{name} AS (SELECT q.qid AS qid, v.id AS id, {total} AS ld FROM {row('v', 'id')} v, {row('q', 'qid')} q)"


def wide_pairs(r: Recipe, combine: str = "variance", name: str = "pairs") -> str:
    return wide(r, lambda qm, qs, vm, vs: log_normal(qm, vm, combined(vs, qs, combine)), name)


def wide_near(r: Recipe, name: str = "near0") -> str:
    return wide(r, lambda qm, qs, vm, vs: f"({vm} - {qm}) * ({vm} - {qm})", name)


def log_normal(x: str, mu: str, s: str) -> str:
    return f"(-{num(HALF_LOG_2PI)} - ln({s}) - ({x} - {mu}) * ({x} - {mu}) / (2e0 * {s} * {s}))"


def combined(a: str, b: str, combine: str) -> str:
    return f"sqrt({a} * {a} + {b} * {b})" if combine == "variance" else f"({a} + {b})"


def pairs(combine: str = "variance", name: str = "pairs", where: str = "") -> str:
    return f"""{name} AS (SELECT q.qid AS qid, v.id AS id, sum({log_normal('q.mu', 'v.mu', combined('v.sigma', 'q.sigma', combine))}) AS ld
        FROM v JOIN q ON v.dim = q.dim {where} GROUP BY 1, 2)"""


def total(source: str = "pairs", name: str = "totals") -> str:
    return f"""{name} AS (SELECT qid, m + ln(sum(exp(ld - m))) AS lt FROM (SELECT qid, ld, max(ld) OVER (PARTITION BY qid) AS m FROM {source}) GROUP BY qid, m)"""


def best(k: int, source: str = "pairs", name: str = "ranked", by: str = "ld DESC") -> str:
    """As ``ranked``, but keeps the k best only, so that very many pairs aren't sorted."""
    high = by.endswith(" DESC")
    col = by.removesuffix(" DESC")
    bar = f"SELECT qid, list_{'min' if high else 'max'}({'max' if high else 'min'}({col}, {k})) AS bar FROM {source} GROUP BY 1"
    return f"{name} AS (SELECT *, rank() OVER (PARTITION BY qid ORDER BY {by}) AS rk FROM {source} JOIN ({bar}) USING (qid) WHERE {col} {'>=' if high else '<='} bar)"


def ranked(source: str = "pairs", name: str = "ranked", by: str = "ld DESC") -> str:
    return f"{name} AS (SELECT *, rank() OVER (PARTITION BY qid ORDER BY {by}) AS rk FROM {source})"


BOXES = """boxes AS (SELECT id % 16 AS page, dim, min(mu) AS ml, max(mu) AS mh, min(sigma) AS sl, max(sigma) AS sh FROM v GROUP BY 1, 2)"""


def bound(kind: str, corners: int = 4) -> str:
    """CTE b(qid, page, bound): hull or floor of every fixed page at every query."""
    sl, sh = combined("b.sl", "q.sigma", "variance"), combined("b.sh", "q.sigma", "variance")
    if kind == "hull":
        g = "greatest(b.ml - q.mu, q.mu - b.mh, 0e0)"
        term = f"(-{num(HALF_LOG_2PI)} - ln(least(greatest({g}, {sl}), {sh})) - pow({g} / least(greatest({g}, {sl}), {sh}), 2) / 2e0)"
    elif corners == 4:
        term = "least(" + ", ".join(log_normal("q.mu", m, s) for m in ("b.ml", "b.mh") for s in (sl, sh)) + ")"
    else:
        far = "(CASE WHEN q.mu - b.ml > b.mh - q.mu THEN b.ml ELSE b.mh END)"
        term = f"least({log_normal('q.mu', far, sl)}, {log_normal('q.mu', far, sh)})"
    return f"b AS (SELECT q.qid AS qid, b.page AS page, sum({term}) AS bound FROM boxes b JOIN q ON b.dim = q.dim GROUP BY 1, 2)"
