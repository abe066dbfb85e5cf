"""SQL twins of packing, directory and leaf pass, as chains of common table expressions for DuckDB."""

from __future__ import annotations

from ..functions.geometry import zkey_sql
from ..functions.rng import ABORT, ACCEPT, CHILD, COUNT, LEAF_SLOT, ORDER, PART, SLOT, SPLIT, uniform01_sql
from ..operators.index import MIN_SIDE
from ..plans.spec import max_fanout
from ..sources.points import RECIPES, coord_names, load_sql


def indexed(name: str, packing: str = "curve", f_max: int | None = None, points: str | None = None, dims: int | None = None) -> str:
    """CTEs pts and idx."""
    d = dims or RECIPES[name].dims
    f, x = f_max or max_fanout(d), coord_names(d)
    pts = f"pts AS ({points or load_sql(name)})"
    if packing == "curve":
        run = f"SELECT *, row_number() OVER (ORDER BY {zkey_sql(x)}, pid) - 1 AS rk FROM pts"
    elif packing == "random":
        run = f"SELECT *, row_number() OVER (ORDER BY {uniform01_sql(7, ORDER, 'pid')}, pid) - 1 AS rk FROM pts"
    else:
        return pts + ", " + _tiles(d, f, x)
    return f"{pts}, ranked AS ({run}), idx AS (SELECT pid, {', '.join(x)}, CAST(rk // {f} AS BIGINT) AS leaf_id, CAST(rk % {f} AS INTEGER) AS slot FROM ranked)"


def _tiles(d: int, f: int, x: list[str]) -> str:
    """Slab sizes in leaves come from the number of points."""
    parts = [f"l0 AS (SELECT CAST(ceil(count(*) / {f}.0) AS BIGINT) AS v FROM pts)"]
    for j in range(d - 1):
        parts.append(f"l{j + 1} AS (SELECT CAST(ceil(v / ceil(pow(v, 1.0 / {d - j}) - 1e-9)) AS BIGINT) AS v FROM l{j})")
    parts.append(f"t0 AS (SELECT *, row_number() OVER (ORDER BY {', '.join(x)}, pid) - 1 AS at0, CAST(0 AS BIGINT) AS leaf0 FROM pts)")
    keys = []
    for j in range(d - 1):
        keys.append(f"s{j}")
        order = ", ".join([x[j + 1], *[c for c in x if c != x[j + 1]], "pid"])
        parts.append(f"u{j} AS (SELECT t{j}.*, at{j} // (l{j + 1}.v * {f}) AS s{j}, leaf{j} + (at{j} // (l{j + 1}.v * {f})) * l{j + 1}.v AS leaf{j + 1} FROM t{j}, l{j + 1})")
        parts.append(f"t{j + 1} AS (SELECT *, row_number() OVER (PARTITION BY {', '.join(keys)} ORDER BY {order}) - 1 AS at{j + 1} FROM u{j})")
    parts.append(f"idx AS (SELECT pid, {', '.join(x)}, CAST(leaf{d - 1} + at{d - 1} // {f} AS BIGINT) AS leaf_id, CAST(at{d - 1} % {f} AS INTEGER) AS slot FROM t{d - 1})")
    return ", ".join(parts)


def directory(d: int, a: float = 1.0, how: str | None = None) -> str:
    """CTEs boxes, dens, dir, st (points, leaves, mass, g_avg) on top of idx."""
    how = how or ("max" if a >= 0 else "min")
    norm = {"max": "max(log_dens)", "min": "min(log_dens)", "q95": "quantile_cont(log_dens, 0.95)", "q05": "quantile_cont(log_dens, 0.05)"}[how]
    sides = ", ".join(f"min(x{j}) AS lo{j}, max(x{j}) AS hi{j}" for j in range(d))
    vol = " + ".join(f"ln(greatest(hi{j} - lo{j}, {MIN_SIDE}))" for j in range(d))
    return (
        f"boxes AS (SELECT leaf_id, CAST(count(*) AS INTEGER) AS f, {sides} FROM idx GROUP BY leaf_id), "
        f"vols AS (SELECT *, 0.0 + {vol} AS log_vol FROM boxes), dens AS (SELECT *, ln(f) - log_vol AS log_dens FROM vols), "
        f"nrm AS (SELECT {norm} AS log_norm FROM dens), "
        f"dir AS (SELECT dens.*, least(1.0, exp({float(a)} * (log_dens - log_norm))) AS bias_g FROM dens, nrm), "
        "st AS (SELECT CAST(sum(f) AS DOUBLE) AS points, count(*) AS leaves, sum(f * bias_g) AS mass, avg(bias_g) AS g_avg FROM dir)"
    )


def counts(m: str, seed: int) -> str:
    """CTEs tr (whole trials) and cnt (leaf_id, f, bias_g, p_trial, draws); inversion of the cumulative law."""
    return (
        f"tr AS (SELECT CAST(round({m} * points / mass) AS BIGINT) AS t, points, mass FROM st), "
        f"trial AS (SELECT leaf_id, f, bias_g, log_dens, f / points * bias_g AS p_trial, t, CAST(greatest(1, ceil(t * (f / points * bias_g) / {PART})) AS BIGINT) AS parts FROM dir, tr), "
        "part0 AS (SELECT leaf_id, p_trial AS p, t, parts, unnest(range(0, parts)) AS c FROM trial WHERE p_trial < 1), "
        f"part AS (SELECT leaf_id, c, p, CAST(t // parts + CASE WHEN c < t % parts THEN 1 ELSE 0 END AS BIGINT) AS n, {uniform01_sql(seed, COUNT, 'leaf_id', 'c')} AS u FROM part0), "
        "pmf AS (SELECT leaf_id, c, u, k, exp(lgamma(n + 1.0) - lgamma(k + 1.0) - lgamma(n - k + 1.0) + k * ln(p) + (n - k) * ln(1 - p)) AS v FROM part, range(0, 130) r(k) WHERE k <= n), "
        "cdf AS (SELECT leaf_id, u, sum(v) OVER (PARTITION BY leaf_id, c ORDER BY k) AS s FROM pmf), "
        "cnt AS (SELECT trial.leaf_id, f, bias_g, log_dens, p_trial, CAST(CASE WHEN p_trial >= 1 THEN t ELSE coalesce(n, 0) END AS BIGINT) AS draws FROM trial LEFT JOIN (SELECT leaf_id, count(*) AS n FROM cdf WHERE s <= u GROUP BY leaf_id) h USING (leaf_id))"
    )


def draws(seed: int) -> str:
    """CTE drw (leaf_id, draw_no, slot, bias_g)."""
    return f"drw AS (SELECT leaf_id, bias_g, draw_no, CAST(floor({uniform01_sql(seed, SLOT, 'leaf_id', 'draw_no')} * f) AS INTEGER) AS slot FROM (SELECT cnt.*, unnest(range(1, draws + 1)) AS draw_no FROM cnt WHERE draws > 0) e)"


def three_levels(f: int, seed: int, m: int) -> str:
    """CTEs of descents through root, one inner level and leaves: hgt, path, won."""
    u = uniform01_sql
    return (
        f"hgt AS (SELECT points, leaves, mass, CAST(ceil(leaves / {f}.0) AS BIGINT) AS inner_n, g_avg FROM st), "
        f"need AS (SELECT *, CAST(ceil(({m} + 4 * sqrt({m}) + 20) / (mass / (inner_n * {float(f)} * {float(f)}))) AS BIGINT) AS tries FROM hgt), "
        f"p1 AS (SELECT iter, leaves, inner_n, tries, CAST(floor({u(seed, CHILD, 'iter', '2')} * inner_n) AS BIGINT) AS node FROM need, range(0, 400000) r(iter) WHERE iter < tries), "
        f"p2 AS (SELECT *, least({f}, leaves - node * {f}) AS fan, {u(seed, ABORT, 'iter', '2')} <= least({f}, leaves - node * {f}) / {float(f)} AS alive FROM p1), "
        f"p3 AS (SELECT iter, alive, CASE WHEN alive THEN CAST(node * {f} + floor({u(seed, CHILD, 'iter', '1')} * fan) AS BIGINT) END AS leaf_id FROM p2), "
        f"path AS (SELECT iter, p3.leaf_id, f, bias_g, 1 + CAST(alive AS INTEGER) AS visits, alive AND {u(seed, ABORT, 'iter', '1')} <= f / {float(f)} AS ok FROM p3 LEFT JOIN dir ON p3.leaf_id = dir.leaf_id), "
        f"won AS (SELECT iter, leaf_id, bias_g, CAST(floor({u(seed, LEAF_SLOT, 'iter')} * f) AS INTEGER) AS slot FROM path WHERE ok AND {u(seed, ACCEPT, 'iter')} < bias_g ORDER BY iter LIMIT {m})"
    )


def binomial(tag: str, source: str, n: str, p: str, seed: int, stream: int, *keys: str) -> str:
    """CTEs that end with ``tag``: the rows of ``source`` with ``drawn``, a Binomial(n, p) count by inversion."""
    u = uniform01_sql(seed, stream, *keys, "c")
    pmf = "exp(lgamma(n + 1.0) - lgamma(k + 1.0) - lgamma(n - k + 1.0) + k * ln(bp) + (n - k) * ln(1 - bp))"
    return (
        f"{tag}_x AS MATERIALIZED (SELECT *, row_number() OVER () AS rid, CAST({n} AS BIGINT) AS bn, {p} AS bp FROM {source}), "
        f"{tag}_q AS MATERIALIZED (SELECT *, CAST(greatest(1, ceil(bn * bp / {PART})) AS BIGINT) AS parts FROM {tag}_x WHERE bn > 0 AND bp > 0 AND bp < 1), "
        f"{tag}_r AS MATERIALIZED (SELECT *, unnest(range(0, parts)) AS c FROM {tag}_q), "
        f"{tag}_s AS MATERIALIZED (SELECT rid, c, bp, CAST(bn // parts + CASE WHEN c < bn % parts THEN 1 ELSE 0 END AS BIGINT) AS n, {u} AS u FROM {tag}_r), "
        f"{tag}_t AS MATERIALIZED (SELECT rid, c, u, sum(v) OVER (PARTITION BY rid, c ORDER BY k) AS s FROM (SELECT rid, c, u, k, {pmf} AS v FROM {tag}_s, range(0, 130) z(k) WHERE k <= n) y), "
        f"{tag}_u AS MATERIALIZED (SELECT rid, count(*) AS hits FROM {tag}_t WHERE s <= u GROUP BY rid), "
        f"{tag} AS MATERIALIZED (SELECT w.* EXCLUDE (rid, bp), CAST(CASE WHEN bn <= 0 OR bp <= 0 THEN 0 WHEN bp >= 1 THEN bn ELSE coalesce(hits, 0) END AS BIGINT) AS drawn FROM {tag}_x w LEFT JOIN {tag}_u USING (rid))"
    )


def split_evenly(tag: str, source: str, widest: int, seed: int, level: int) -> str:
    """CTEs that end with ``tag`` (node, cell, n): rows (node, lo, hi, n) of ``source`` halved until they are single cells."""
    parts, held = [], source
    for k in range((widest - 1).bit_length()):
        parts.append(f"{tag}_m{k} AS MATERIALIZED (SELECT node, lo, hi, n, (lo + hi) // 2 AS mid FROM {held})")
        parts.append(binomial(f"{tag}_b{k}", f"{tag}_m{k}", "n", "(mid - lo) / (hi - lo)", seed, SPLIT, str(level), "node", "lo", "hi"))
        both = f"SELECT node, lo, mid AS hi, drawn AS n FROM {tag}_b{k} UNION ALL SELECT node, mid, hi, bn - drawn FROM {tag}_b{k}"
        parts.append(f"{tag}_h{k} AS MATERIALIZED (SELECT * FROM ({both}) y WHERE n > 0)")
        held = f"{tag}_h{k}"
    return ", ".join([*parts, f"{tag} AS MATERIALIZED (SELECT node, lo AS cell, n FROM {held})"])
