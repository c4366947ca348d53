"""DuckDB SQL for the queries, built from the same declared domains and parameters."""

from __future__ import annotations

from math import exp, pi

from ..functions.noisepdf import _log_coefficients, laplace_sum_sql
from ..operators.adjacency import neighbour_offsets
from ..operators.smooth import gaussian_kernel
from ..sources.tables import GRIDS

ALPHA1, ALPHA2, SEED = 0.15, 0.05, 42
#: Growth threshold of the small grids' queries: at sf0.01 every grid falls into 80 regions or more (the published 6 leaves one).
XI = 0.5
#: Added before rounding in both engines, so that no value of a few decimals lies halfway between two results.
OFFSET = 1.234567e-7

#: Source relation and band expressions of each grid.
BANDS = {
    "cont": ("events", ["dayofmonth(ts) - 1", "floor(value / 10)"]),
    "thirds": ("events", ["floor((dayofmonth(ts) - 1) / 10)", "floor(value / 40)"]),
    "real": ("documents", ["floor(n_chars / 500)", "floor(2 * n_chars / len(string_split(text, ' ')))"]),
    "real2": ("embeddings", ["floor((CAST(embedding[1] AS DOUBLE) + 0.4) / 0.05)", "floor((CAST(embedding[2] AS DOUBLE) + 0.4) / 0.05)"]),
    "flat": ("lineitem JOIN orders ON l_orderkey = o_orderkey", ["(year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) - 1", "(year(l_shipdate) - 1995) * 4 + quarter(l_shipdate) - 1"]),
    "cube3": ("lineitem", ["floor((l_quantity - 1) / 5)", "round(l_discount * 100)", "round(l_tax * 100)"]),
}
BANDS["rand"] = BANDS["cont"]


def noise(cube: str, ident: str, scale: str, seed: int = SEED) -> str:
    u = f"((('0x' || substr(md5('{seed}|{cube}|' || {ident}), 1, 12))::BIGINT + 0.5) / 281474976710656.0)"
    return f"round(-({scale}) * sign({u} - 0.5) * ln(1 - 2 * abs({u} - 0.5)), 6)"


def uniform(what: str, ident: str, seed: int = SEED) -> str:
    return f"((('0x' || substr(md5('{seed}|q|{what}|' || {ident}), 1, 12))::BIGINT + 0.5) / 281474976710656.0)"


def cells(grid: str) -> str:
    """CTEs up to ``cells`` (cell_id, c0.., n)."""
    domain = GRIDS[grid]
    source, bands = BANDS[grid]
    raw = ", ".join(f"CASE WHEN ({b}) IS NOT NULL THEN greatest(0, least({a.size - 1}, CAST({b} AS INTEGER))) END AS c{i}" for i, (a, b) in enumerate(zip(domain.axes, bands)))
    ident = " + ".join(f"c{i} * {s}" for i, s in enumerate(domain.strides()))
    coords = ", ".join(f"((cell_id // {s}) % {n})::INTEGER AS c{i}" for i, (s, n) in enumerate(zip(domain.strides(), domain.shape)))
    present = " AND ".join(f"c{i} IS NOT NULL" for i in range(len(bands)))
    text = f"""bands AS (SELECT {raw} FROM {source}),
counts AS (SELECT ({ident})::BIGINT AS cell_id, count(*) AS n FROM bands WHERE {present} GROUP BY 1),
dense AS (SELECT r.range AS cell_id, coalesce(n, 0)::BIGINT AS n FROM range({domain.size}) r LEFT JOIN counts ON counts.cell_id = r.range)"""
    if grid == "rand":
        text += ",\nmoved AS (SELECT row_number() OVER (ORDER BY md5(cell_id::VARCHAR), cell_id) - 1 AS cell_id, n FROM dense)"
    return f"{text},\ncells AS (SELECT cell_id, {coords}, n FROM {'moved' if grid == 'rand' else 'dense'})"


def noisy(grid: str) -> str:
    return f"{cells(grid)},\nnoisy AS (SELECT *, n + {noise('cells', 'cell_id', f'1 / {ALPHA1!r}')} AS y FROM cells)"


def gaussian(grid: str, n_it: int, sigma: float = 1.0, radius: int = 1) -> str:
    """CTEs up to ``smooth`` (cell_id, c0.., sm)."""
    domain, kernel = GRIDS[grid], gaussian_kernel(sigma, radius)
    coords = ", ".join(domain.coords)
    text, last = f"{noisy(grid)},\ns0 AS (SELECT cell_id, {coords}, y AS sm FROM noisy)", "s0"
    for k in range(n_it):
        for axis in range(len(domain.axes)):
            line = f"PARTITION BY {', '.join(c for i, c in enumerate(domain.coords) if i != axis)} ORDER BY c{axis}"
            total, weight = "0.0", "0.0"
            for o, w in zip(range(-radius, radius + 1), kernel):
                there = "sm" if o == 0 else f"lag(sm, {-o}) OVER ({line})" if o < 0 else f"lead(sm, {o}) OVER ({line})"
                total = f"({total} + coalesce({there}, 0.0) * {w!r})"
                weight = f"({weight} + CASE WHEN {there} IS NULL THEN 0.0 ELSE {w!r} END)"
            name = f"s{k + 1}_{axis}"
            text += f",\n{name} AS (SELECT cell_id, {coords}, {total} / {weight} AS sm FROM {last})"
            last = name
    return f"{text},\nsmooth AS (SELECT * FROM {last})"


def median(grid: str, radius: int = 1) -> str:
    near = " AND ".join(f"abs(a.{c} - b.{c}) <= {radius}" for c in GRIDS[grid].coords)
    return f"{noisy(grid)},\nsmooth AS (SELECT a.cell_id, quantile_cont(b.y, 0.5) AS sm FROM noisy a JOIN noisy b ON {near} GROUP BY 1)"


def curvature(grid: str, n_it: int, dt: float = 0.1) -> str:
    """CTEs up to ``smooth``, by explicit steps of curvature motion over two axes."""
    text = f"{noisy(grid)},\nk0 AS (SELECT cell_id, c0, c1, y AS sm FROM noisy)"
    held = ", ".join(f"max(CASE WHEN b.c0 - a.c0 = {i} AND b.c1 - a.c1 = {j} THEN b.sm END) AS v{3 * i + j + 4}" for i in (-1, 0, 1) for j in (-1, 0, 1))

    def at(i: int, j: int) -> str:
        return f"coalesce(v{3 * i + j + 4}, v{3 * i + 4}, v{j + 4}, v4)"

    for k in range(n_it):
        text += f""",
n{k} AS (SELECT a.cell_id, a.c0, a.c1, {held} FROM k{k} a JOIN k{k} b ON abs(a.c0 - b.c0) <= 1 AND abs(a.c1 - b.c1) <= 1 GROUP BY ALL),
d{k} AS (SELECT cell_id, c0, c1, v4 AS u, ({at(1, 0)} - {at(-1, 0)}) / 2 AS x, ({at(0, 1)} - {at(0, -1)}) / 2 AS y, {at(1, 0)} - 2 * v4 + {at(-1, 0)} AS xx, {at(0, 1)} - 2 * v4 + {at(0, -1)} AS yy, ({at(1, 1)} - {at(1, -1)} - {at(-1, 1)} + {at(-1, -1)}) / 4 AS xy FROM n{k}),
k{k + 1} AS (SELECT cell_id, c0, c1, u + {dt!r} * (xx * y * y - 2 * x * y * xy + yy * x * x) / (x * x + y * y + 1e-6) AS sm FROM d{k})"""
    return f"{text},\nsmooth AS (SELECT * FROM k{n_it})"


def density_clusters(grid: str, n_it: int, d: float = 1.0, min_mass: float = 50.0) -> str:
    """CTEs up to ``members``, by connected cores, cells beside them, and one region for the rest."""
    return f"""{gaussian(grid, n_it)},
flat AS MATERIALIZED (SELECT cell_id, {', '.join(GRIDS[grid].coords)}, round(sm, 9) AS sm FROM smooth),
near AS MATERIALIZED (SELECT cell_id, neighbour_id FROM {edges(grid, d, 'flat')} e),
core AS MATERIALIZED (SELECT f.cell_id FROM flat f LEFT JOIN (SELECT n.cell_id, sum(b.sm) AS around FROM near n JOIN flat b ON b.cell_id = n.neighbour_id GROUP BY 1) a USING (cell_id) WHERE f.sm + coalesce(around, 0) >= {min_mass!r}),
reach AS (SELECT cell_id, cell_id AS root FROM core UNION SELECT n.neighbour_id, r.root FROM reach r JOIN near n ON n.cell_id = r.cell_id JOIN core c ON c.cell_id = n.neighbour_id),
rooted AS (SELECT cell_id, min(root) AS root FROM reach GROUP BY 1),
placed AS (SELECT f.cell_id, coalesce(r.root, (SELECT min(x.root) FROM near n JOIN rooted x ON x.cell_id = n.neighbour_id WHERE n.cell_id = f.cell_id), -1) AS root FROM flat f LEFT JOIN rooted r USING (cell_id)),
members AS (SELECT cell_id, min(cell_id) OVER (PARTITION BY root) AS region_id FROM placed)"""


def edges(grid: str, d: float, of: str = "cells") -> str:
    """A subquery of (cell_id, neighbour_id)."""
    domain = GRIDS[grid]
    offsets = neighbour_offsets(len(domain.axes), d)
    rows = ", ".join("(" + ", ".join(map(str, o)) + ")" for o in offsets)
    names = ", ".join(f"d{i}" for i in range(len(domain.axes)))
    match = " AND ".join(f"b.{c} = a.{c} + o.d{i}" for i, c in enumerate(domain.coords))
    return f"(SELECT a.cell_id, b.cell_id AS neighbour_id FROM {of} a CROSS JOIN (VALUES {rows}) o({names}) JOIN {of} b ON {match})"


def regions(grid: str, n_it: int = 5, xi: float = XI, d: float = 1.0, near: str = "abs(a.sm - b.sm)") -> str:
    """CTEs up to ``members`` (cell_id, region_id), by reachability.  With links in one direction, a cell belongs to the smallest cell that reaches it."""
    return f"""{gaussian(grid, n_it)},
flat AS MATERIALIZED (SELECT cell_id, {', '.join(GRIDS[grid].coords)}, round(sm, 9) AS sm FROM smooth),
links AS MATERIALIZED (SELECT e.cell_id, e.neighbour_id FROM {edges(grid, d, 'flat')} e JOIN flat a ON a.cell_id = e.cell_id JOIN flat b ON b.cell_id = e.neighbour_id WHERE {near} < {xi!r}),
reach AS (SELECT cell_id, cell_id AS root FROM flat UNION SELECT l.neighbour_id, r.root FROM reach r JOIN links l ON l.cell_id = r.cell_id WHERE r.root < l.neighbour_id),
members AS MATERIALIZED (SELECT cell_id, min(root) AS region_id FROM reach GROUP BY 1)"""


def released(grid: str, **how) -> str:
    """CTEs up to ``regs`` (region_id, m, y) and ``sums`` (region_id, m, y_p, sum_y)."""
    return f"""{regions(grid, **how)},
regs AS (SELECT region_id, count(*) AS m, sum(n) + {noise('regions', 'region_id', f'1 / {ALPHA2!r}')} AS y FROM members JOIN cells USING (cell_id) GROUP BY region_id),
sums AS (SELECT region_id, m, regs.y AS y_p, s.sum_y FROM regs JOIN (SELECT region_id, sum(y) AS sum_y FROM members JOIN noisy USING (cell_id) GROUP BY 1) s USING (region_id))"""


def asked(grid: str, kind: str) -> str:
    """CTE ``asked`` (query_id, cell_id)."""
    domain = GRIDS[grid]
    if kind == "cell":
        return f"asked AS (SELECT q.range AS query_id, floor({uniform('cell', 'q.range')} * {domain.size})::BIGINT AS cell_id FROM range(100) q)"
    if kind == "region":
        return "asked AS (SELECT region_id AS query_id, cell_id FROM members)"
    corners = ", ".join(f"floor({uniform(f'box{i}{e}', 'q.range')} * {n})::INTEGER AS {e}{i}" for i, n in enumerate(domain.shape) for e in "ab")
    inside = " AND ".join(f"{c} BETWEEN least(a{i}, b{i}) AND greatest(a{i}, b{i})" for i, c in enumerate(domain.coords))
    if kind.startswith("sized"):
        return sized(grid, [int(x) for x in kind.split()[1:]])
    box = f"boxes AS (SELECT q.range AS query_id, {corners} FROM range(100) q),\nboxed AS (SELECT query_id, cell_id FROM boxes JOIN cells ON {inside})"
    if kind == "box_across":
        return f"{box},\nasked AS (SELECT * FROM boxed)"
    return f"{box},\nfirsts AS (SELECT query_id, arg_min(region_id, cell_id) AS region_id FROM boxed JOIN members USING (cell_id) GROUP BY 1),\nasked AS (SELECT b.query_id, b.cell_id FROM boxed b JOIN members USING (cell_id) JOIN firsts f ON f.query_id = b.query_id AND f.region_id = members.region_id)"


def parts(grid: str, kind: str, **how) -> str:
    """CTEs up to ``held``: parts with both observations."""
    return f"""{released(grid, **how)},
{asked(grid, kind)},
parts AS (SELECT query_id, region_id, count(*) AS n_in, sum(y) AS sum_in FROM asked JOIN noisy USING (cell_id) JOIN members USING (cell_id) GROUP BY 1, 2),
held AS (SELECT p.*, s.m, s.y_p, s.sum_y, p.sum_in AS direct, s.y_p - (s.sum_y - p.sum_in) AS complement, s.m - p.n_in AS n_sib FROM parts p JOIN sums s USING (region_id))"""


def with_(ctes: str, select: str) -> str:
    return f"WITH RECURSIVE {ctes}\n{select}"


ESTIMATES = {
    "ols": "sum_in + n_in * (y_p - sum_y) / (m + 1)",
    "wls": f"sum_in + n_in * (y_p - sum_y) * (2 / ({ALPHA1!r} * {ALPHA1!r})) / (2 / ({ALPHA2!r} * {ALPHA2!r}) + m * (2 / ({ALPHA1!r} * {ALPHA1!r})))",
    "cells": "sum_in",
    "regions": "n_in * y_p / m",
}


def estimate(grid: str, kind: str, method: str) -> str:
    return with_(parts(grid, kind), f"SELECT query_id, round(sum({ESTIMATES[method]}) + 1.234567e-7, 4) + 0.0 AS estimate FROM held GROUP BY 1")


TRUTH = "truth AS (SELECT query_id, sum(n) AS truth FROM asked JOIN cells USING (cell_id) GROUP BY 1)"


def error(grid: str, kind: str, method: str, value: str) -> str:
    return with_(f"{parts(grid, kind)},\n{TRUTH},\nest AS (SELECT query_id, sum({ESTIMATES[method]}) AS estimate FROM held GROUP BY 1),\nerr AS (SELECT truth, abs(estimate - truth) AS e FROM est JOIN truth USING (query_id))", f"SELECT {value} FROM err")


#: Terms up to which the density of a sum is written out; beyond, its characteristic function is summed up.
TERMS = 20
FREQUENCIES, PERIOD = 300, 5000.0


def density(z: str, n1: str, n2: int, b1: float, b2: float) -> str:
    """SQL for the density of n1 (a column, up to ``TERMS``) noises of scale b1 and n2 (0 or 1) of scale b2.

    The noise of scale b2 is split off by partial fractions: f(s) = r f(s - 1) + (1 - r) g(s), g being the density of s noises of scale b1.
    """
    t, wide = f"(abs({z}) / {b1!r})", laplace_sum_sql(z, 1, b2)
    if not n2:
        return f"CASE {n1} " + " ".join(f"WHEN {s} THEN {laplace_sum_sql(z, s, b1)}" for s in range(1, TERMS + 1)) + " END"
    r, cases, poly = b2**2 / (b2**2 - b1**2), [f"WHEN 0 THEN {wide}"], []
    for s in range(1, TERMS + 1):
        own = [exp(c) for c in _log_coefficients(s)][::-1]  # of t**0, t**1, ...
        poly = [r * (poly[j] if j < len(poly) else 0.0) + (1 - r) * own[j] for j in range(s)]
        text = "0.0"
        for c in reversed(poly):
            text = f"({text} * {t} + {c!r})"
        cases.append(f"WHEN {s} THEN {r**s!r} * {wide} + {text} * exp(-{t}) / {b1!r}")
    return f"CASE {n1} " + " ".join(cases) + " END"


def posterior(kind: str, grid: str = "real", neighbours: bool = False, points: int = 4001, reach: float = 14.0, alpha1: float = ALPHA1, alpha2: float = ALPHA2, base: str | None = None) -> str:
    """CTEs up to ``post`` (query_id, region_id, i, t, p): posterior densities of all parts on the estimator's grid, by exact noise densities."""
    b1, b2 = 1 / alpha1, 1 / alpha2
    near = ""
    if neighbours:
        near = f"""
  UNION ALL SELECT a.query_id, m.region_id, 3, y.y, 1, 0 FROM asked a JOIN {edges(grid, 1.0)} e USING (cell_id) JOIN members m ON m.cell_id = a.cell_id JOIN members b ON b.cell_id = e.neighbour_id AND b.region_id = m.region_id JOIN noisy y ON y.cell_id = e.neighbour_id"""
    return f"""{base or parts(grid, kind)},
seen AS MATERIALIZED (SELECT query_id, region_id, 1 AS k, direct AS v, n_in AS n1, 0 AS n2 FROM held UNION ALL SELECT query_id, region_id, 2, complement, n_sib, 1 FROM held{near}),
ends AS (SELECT query_id, region_id, min(v) - {reach!r} * min(sqrt(2 * (n1 * {b1!r} * {b1!r} + n2 * {b2!r} * {b2!r}))) AS lo, max(v) + {reach!r} * min(sqrt(2 * (n1 * {b1!r} * {b1!r} + n2 * {b2!r} * {b2!r}))) AS hi FROM seen GROUP BY 1, 2),
line AS MATERIALIZED (SELECT query_id, region_id, i.range AS i, lo + i.range * ((hi - lo) / {points - 1}) AS t FROM ends, range({points}) i),
offs AS (SELECT query_id, region_id, i, k, n1, n2, v - t AS z FROM line JOIN seen USING (query_id, region_id)),
few AS (SELECT query_id, region_id, i, ln(greatest(CASE n2 WHEN 0 THEN {density('z', 'n1', 0, b1, b2)} ELSE {density('z', 'n1', 1, b1, b2)} END, 1e-300)) AS l FROM offs WHERE n1 <= {TERMS}),
waves AS MATERIALIZED (SELECT d.n1, d.n2, w.range * {2 * pi / PERIOD!r} AS s, (CASE w.range WHEN 0 THEN 1.0 ELSE 2.0 END) / {PERIOD!r} * exp(-d.n1 * ln(1 + pow({b1!r} * w.range * {2 * pi / PERIOD!r}, 2)) - d.n2 * ln(1 + pow({b2!r} * w.range * {2 * pi / PERIOD!r}, 2))) AS f FROM (SELECT DISTINCT n1, n2 FROM seen WHERE n1 > {TERMS}) d, range({FREQUENCIES}) w),
many AS (SELECT query_id, region_id, i, k, ln(greatest(sum(f * cos(s * z)), 1e-300)) AS l FROM offs JOIN waves USING (n1, n2) GROUP BY 1, 2, 3, 4),
logs AS (SELECT query_id, region_id, i, sum(l) AS l FROM (SELECT query_id, region_id, i, l FROM few UNION ALL SELECT query_id, region_id, i, l FROM many) GROUP BY 1, 2, 3),
post AS MATERIALIZED (SELECT query_id, region_id, i, t, exp(l - max(l) OVER (PARTITION BY query_id, region_id)) AS p FROM logs JOIN line USING (query_id, region_id, i)),
means AS (SELECT query_id, region_id, sum(t * p * (CASE WHEN i IN (0, {points - 1}) THEN 0.5 ELSE 1.0 END)) / sum(p * (CASE WHEN i IN (0, {points - 1}) THEN 0.5 ELSE 1.0 END)) AS mean FROM post GROUP BY 1, 2)"""


def posterior_mean(kind: str, **how) -> str:
    return with_(posterior(kind, **how), f"SELECT query_id, round(sum(mean) + {OFFSET!r}, 4) + 0.0 AS estimate FROM means GROUP BY 1")


def posterior_interval(kind: str, level: float, **how) -> str:
    """CTEs up to ``bounds`` (query_id, estimate, lo, hi): central intervals of queries of one part."""
    cut = lambda q: f"min_by(a.t + ({q!r} - a.m) / nullif(a.next_m - a.m, 0) * (a.next_t - a.t), a.i) FILTER (WHERE a.next_m >= {q!r})"
    return f"""{posterior(kind, **how)},
steps AS (SELECT query_id, i, t, p, coalesce((p + lag(p) OVER w) / 2 * (t - lag(t) OVER w), 0) AS step FROM post WINDOW w AS (PARTITION BY query_id ORDER BY i)),
summed AS (SELECT *, sum(step) OVER (PARTITION BY query_id ORDER BY i) / sum(step) OVER (PARTITION BY query_id) AS m FROM steps),
pairs AS (SELECT *, lead(m) OVER w AS next_m, lead(t) OVER w AS next_t FROM summed WINDOW w AS (PARTITION BY query_id ORDER BY i)),
bounds AS (SELECT query_id, {cut((1 - level) / 2)} AS lo, {cut((1 + level) / 2)} AS hi FROM pairs a GROUP BY 1)"""


def at_setting(text: str, seed: int, alpha1: float, alpha2: float) -> str:
    """The same SQL with another noise seed and other budgets."""
    for cube in ("cells", "regions"):
        text = text.replace(f"'{SEED}|{cube}|'", f"'{seed}|{cube}|'")
    text = text.replace(f"1 / {ALPHA1!r}", f"1 / §{alpha1!r}").replace(f"1 / {ALPHA2!r}", f"1 / §{alpha2!r}")
    text = text.replace(f"{ALPHA1!r} * {ALPHA1!r}", f"§{alpha1!r} * §{alpha1!r}").replace(f"{ALPHA2!r} * {ALPHA2!r}", f"§{alpha2!r} * §{alpha2!r}")
    return text.replace("§", "")  # the sign keeps a value that was put in from being replaced again


def sweep(grid: str, settings: list[tuple[float, dict]], seed: int, kind: str = "cell", estimated: bool = True) -> str:
    """Mean absolute errors by method for (param, {alpha1, alpha2, n_it, xi}) of one noise seed."""
    out = []
    for param, s in settings:
        base = at_setting(parts(grid, kind, n_it=s["n_it"], xi=s["xi"]), seed, s["alpha1"], s["alpha2"])
        budgets = {"alpha1": s["alpha1"], "alpha2": s["alpha2"]}
        means = {n: f"{base},\n{TRUTH},\nest AS (SELECT query_id, sum({at_setting(e, seed, **budgets)}) AS estimate FROM held GROUP BY 1)" for n, e in ESTIMATES.items() if n != "regions"}
        if estimated:
            for n, near in (("post", False), ("post_nr", True)):
                means[n] = f"{posterior(kind, grid, near, base=base, **budgets)},\n{TRUTH},\nest AS (SELECT query_id, sum(mean) AS estimate FROM means GROUP BY 1)"
        for name, text in means.items():
            out.append(f"SELECT * FROM ({with_(text, f'SELECT {name!r} AS method, {float(param)!r}::DOUBLE AS param, round(avg(abs(estimate - truth)) + {OFFSET!r}, 4) + 0.0 AS mean_abs_error, count(*) AS n_answers FROM est JOIN truth USING (query_id)')})")
    return "\nUNION ALL ".join(out)


def sized(grid: str, sides: list[int]) -> str:
    """CTE ``asked`` of 100 boxes of every side."""
    text = []
    for s in sides:
        lows = ", ".join(f"floor({uniform(f'range{k}', 'q.range')} * {n - min(s, n) + 1})::INTEGER AS a{k}" for k, n in enumerate(GRIDS[grid].shape))
        inside = " AND ".join(f"{c} BETWEEN a{k} AND a{k} + {min(s, n) - 1}" for k, (c, n) in enumerate(zip(GRIDS[grid].coords, GRIDS[grid].shape)))
        text.append(f"SELECT {1000 * s} + i AS query_id, cell_id FROM (SELECT q.range AS i, {lows} FROM range(100) q) JOIN cells ON {inside}")
    return f"asked AS ({' UNION ALL '.join(text)})"


def ranges_on_tree(k: int, levels: int, fits: dict[str, str], seed: int) -> str:
    """Mean absolute errors of ranges from a tree's own nodes and from fitted leaves (name -> CTEs up to d1) of one noise seed."""
    ends = ", ".join(f"floor({uniform(f'line{e}', 'q.range')} * 960)::BIGINT AS {e}" for e in "ab")
    spans = f"spans AS (SELECT query_id, least(a, b) AS lo, greatest(a, b) AS hi FROM (SELECT q.range AS query_id, {ends} FROM range(100) q)),\ntruth AS (SELECT query_id, sum(n) AS truth FROM spans JOIN cells ON cell_id BETWEEN lo AND hi GROUP BY 1)"
    width = f"pow({k}, height - 1)::BIGINT"
    cover = f"est AS (SELECT query_id, sum(y) AS estimate FROM spans JOIN tree ON lo <= node_id * {width} AND (node_id + 1) * {width} - 1 <= hi AND NOT (height < {levels} AND lo <= (node_id // {k}) * {width} * {k} AND (node_id // {k} + 1) * {width} * {k} - 1 <= hi) GROUP BY 1)"
    leaves = "est AS (SELECT query_id, sum(x) AS estimate FROM spans JOIN d1 ON node_id BETWEEN lo AND hi GROUP BY 1)"
    out = []
    for name, text in fits.items():
        body = f"{text},\n{spans},\n{cover if name == 'direct' else leaves}".replace(f"'{SEED}|tree|'", f"'{seed}|tree|'")
        out.append(f"SELECT * FROM ({with_(body, f'SELECT {name!r} AS method, round(avg(abs(estimate - truth)) + {OFFSET!r}, 4) + 0.0 AS mean_abs_error, count(*) AS n_answers FROM est JOIN truth USING (query_id)')})")
    return "\nUNION ALL ".join(out)


def toy_posterior(values: list[tuple[float, int]], b: float, points: int, lo: float, hi: float) -> str:
    """Posterior mean of observations (value, terms) with noises of one scale, on a fixed grid."""
    density = " * ".join(laplace_sum_sql(f"({v!r} - t)", n, b) for v, n in values)
    step = (hi - lo) / (points - 1)
    return f"""WITH g AS (SELECT i, {lo!r} + i * {step!r} AS t, CASE WHEN i IN (0, {points - 1}) THEN 0.5 ELSE 1.0 END AS w FROM (SELECT range AS i FROM range({points}))),
p AS (SELECT t, w * ({density}) AS p FROM g)
SELECT round(sum(t * p) / sum(p) + 1.234567e-7, 4) + 0.0 AS estimate FROM p"""


def tree_level(k: int, levels: int, budgets: list[float]) -> str:
    """CTEs up to ``tree`` (height, node_id, n, y) over the smooth grid's cells."""
    sizes = " UNION ALL ".join(f"SELECT {h} AS height, r.range AS node_id, {k ** (h - 1)} AS w, {1 / a!r}::DOUBLE AS b FROM range({k ** (levels - h)}) r" for h, a in zip(range(1, levels + 1), budgets))
    return f"""{cells('cont')},
nodes AS ({sizes}),
tree AS (SELECT height, node_id, b, coalesce(sum(n), 0)::BIGINT AS n, coalesce(sum(n), 0) + {noise('tree', "(height || '-' || node_id)", 'b')} AS y
  FROM nodes LEFT JOIN cells ON cell_id // w = node_id GROUP BY height, node_id, b)"""
