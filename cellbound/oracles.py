"""Pieces of DuckDB SQL from which independent statements of the queries are put together."""

from __future__ import annotations

from cellbound.sources.features import sql

REFS = "refs AS (SELECT object_id AS ref_id, vec AS q, row_number() OVER (ORDER BY md5(object_id::VARCHAR)) AS qobj FROM f QUALIFY qobj <= {n})"


def dist(metric: str, v: str = "vec", q: str = "q", w: str | None = None, s: float = 2) -> str:
    x = "x" + (f" * {w}[i]" if w else "")
    each = lambda e: f"list_transform({v}, lambda x, i: {e})"
    gap = f"abs(x - {q}[i])"
    wt = f" * {w}[i]" if w else ""
    del x
    if metric == "l1":
        return f"list_sum({each(gap + wt)})"
    if metric == "l2sq":
        return f"list_sum({each(f'{gap} * {gap}{wt}')})"
    if metric == "l2":
        return f"sqrt(list_sum({each(f'{gap} * {gap}{wt}')}))"
    if metric == "linf":
        return f"list_max({each(gap + wt)})"
    return f"pow(list_sum({each(f'pow({gap}, {s})')}), 1.0 / {s})"


def features(*names: str) -> str:
    """CTE ``f``: the feature, or objects with v_<name> for several."""
    if len(names) == 1:
        return f"f AS ({sql(names[0])})"
    first, *rest = names
    cols = ", ".join(f"f_{n}.vec AS v_{n}" for n in names)
    return ", ".join(f"f_{n} AS ({sql(n)})" for n in names) + f", f AS (SELECT f_{first}.object_id, {cols} FROM f_{first} " + " ".join(f"JOIN f_{n} USING (object_id)" for n in rest) + ")"


def ranked(dd: str, k: int = 15, more: str = "") -> str:
    """Rows (object_id, distance) of ``dd`` with rank up to k."""
    return f"SELECT object_id, round(distance, 6) AS distance, rnk FROM (SELECT object_id, distance, rank() OVER (ORDER BY distance) AS rnk FROM ({dd}) a) b WHERE rnk <= {k} {more}"


def knn(feature: str, metric: str, n: int = 1, fold: str = "avg", k: int = 15, where: str = "") -> str:
    """Brute force: fold (avg, max, min, or an aggregate with {x}) over n reference objects."""
    agg = fold.format(x="x") if "{x}" in fold else f"{fold}(x)"
    dd = f"SELECT object_id, {agg} AS distance FROM (SELECT f.object_id, qobj, {dist(metric)} AS x FROM f, refs {where}) p GROUP BY object_id"
    return f"WITH {features(feature)}, {REFS.format(n=n)} {ranked(dd, k)}"


def grid(feature: str, bits: int = 8, tight: bool = False) -> str:
    """CTEs up to ``cells`` (object_id, dim, v, code, lo, hi) by the definition of lines, codes and cells."""
    s = 1 << bits
    edges = "min(v) OVER (PARTITION BY dim, code) AS lo, max(v) OVER (PARTITION BY dim, code) AS hi" if tight else "l[code + 1] AS lo, l[code + 2] AS hi"
    return f"""{features(feature)}, vals AS (SELECT object_id, unnest(vec) AS v, generate_subscripts(vec, 1) - 1 AS dim FROM f),
rk AS (SELECT dim, v, row_number() OVER (PARTITION BY dim ORDER BY v) AS rn, count(*) OVER (PARTITION BY dim) AS n FROM vals),
lines AS (SELECT rk.dim, s.s, rk.v AS line FROM rk, range(0, {s + 1}) s(s) WHERE rk.rn = greatest(1, (s.s * rk.n + {s - 1}) // {s})),
ll AS (SELECT dim, list(line ORDER BY s) AS l FROM lines GROUP BY dim),
coded AS (SELECT object_id, vals.dim, v, l, len(list_filter(l[2:{s}], lambda x: x < v)) AS code FROM vals JOIN ll USING (dim)),
cells AS (SELECT object_id, dim, v, code, {edges} FROM coded)"""


def bounds(metric: str, n: int = 1, fold: str = "avg") -> str:
    """CTE ``b`` (object_id, lb, ub, distance) over ``cells`` and n references."""
    near = "greatest(lo - q[dim + 1], q[dim + 1] - hi, 0)"
    far = "greatest(abs(lo - q[dim + 1]), abs(hi - q[dim + 1]))"
    true = "abs(v - q[dim + 1])"
    agg = {"l1": "sum({x})", "l2": "sqrt(sum({x} * {x}))", "l2sq": "sum({x} * {x})", "linf": "max({x})"}[metric]
    return f"""{REFS.format(n=n)}, pb AS (SELECT object_id, qobj, {', '.join(agg.format(x=f'({e})') + f' AS {c}' for e, c in ((near, 'lb'), (far, 'ub'), (true, 'distance')))} FROM cells, refs GROUP BY object_id, qobj),
b AS (SELECT object_id, {fold}(lb) AS lb, {fold}(ub) AS ub, {fold}(distance) AS distance FROM pb GROUP BY object_id)"""


SAFE = "({x} + abs({x}) * 1e-12 + 1e-12)"


def positions(names: list[str], metrics: list[str], n: int, fold: str, k: int = 15) -> str:
    """CTEs up to ``g`` (object_id, least, most, distance, positions) of ranked sources, n per feature in turn."""
    src = " UNION ALL ".join(f"SELECT object_id, {i} * 1000 + qobj AS src, {dist(m)} AS x FROM f{i}, refs{i}" for i, m in enumerate(metrics))
    fs = ", ".join(f"f{i} AS ({sql(a)})" for i, a in enumerate(names))
    rs = ", ".join(f"refs{i} AS (SELECT vec AS q, row_number() OVER (ORDER BY md5(object_id::VARCHAR)) AS qobj FROM f{i} QUALIFY qobj <= {n})" for i in range(len(names)))
    return f"""{fs}, {rs}, src AS ({src}), both_ AS (SELECT object_id FROM src GROUP BY object_id HAVING count(*) = {n * len(names)}),
r AS (SELECT object_id, src, x, row_number() OVER (PARTITION BY src ORDER BY x, object_id) AS pos FROM src JOIN both_ USING (object_id)),
g AS (SELECT object_id, min(pos) AS least, max(pos) AS most, {fold}(x) AS distance FROM r GROUP BY object_id)"""
