"""DuckDB SQL for the queries that SQL can express, written apart from the DataFrame code."""

from __future__ import annotations

import numpy as np

PI2 = "(2 * pi())"
#: Number of the event types in alphabetical order.
KIND = "(list_position(['click','error','purchase','signup','view'], event_type) - 1)"


def fold(a: str) -> str:
    """pi instead of minus pi."""
    return f"CASE WHEN {a} <= -pi() THEN pi() ELSE {a} END"


def direction(dy: str, dx: str) -> str:
    return f"CASE WHEN ({dy}) = 0 AND ({dx}) = 0 THEN NULL ELSE {fold(f'atan2(({dy}) + 0.0::DOUBLE, ({dx}) + 0.0::DOUBLE)')} END"


def r(x: str, n: int = 6) -> str:
    return f"round({x}, {n}) + 0.0::DOUBLE"


WALK = f"""
ev AS (SELECT user_id, event_id, event_type, value, epoch_us(ts) AS us, {PI2} * {KIND} / 5 AS a FROM events),
pts AS (SELECT user_id AS path_id, CAST(row_number() OVER w AS INT) AS seq, (us - first_value(us) OVER w) / 1e6::DOUBLE AS t,
  sum(value * cos(a)) OVER w AS x, sum(value * sin(a)) OVER w AS y FROM ev
  WINDOW w AS (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING))"""
TYPED = f"""
ev AS (SELECT user_id * 5 + {KIND} AS p, event_id, value, epoch_us(ts) AS us FROM events),
pts AS (SELECT p AS path_id, CAST(row_number() OVER w AS INT) AS seq, (us - first_value(us) OVER w) / 1e6::DOUBLE AS t,
  (us - first_value(us) OVER w) / 1e6::DOUBLE AS x, sum(value) OVER w AS y FROM ev WINDOW w AS (PARTITION BY p ORDER BY us, event_id ROWS UNBOUNDED PRECEDING))"""
ORDERS = """
pts AS (SELECT o_custkey AS path_id, CAST(row_number() OVER w AS INT) AS seq, CAST(CAST(o_orderdate AS DATE) - first_value(CAST(o_orderdate AS DATE)) OVER w AS DOUBLE) AS t,
  CAST(CAST(o_orderdate AS DATE) - first_value(CAST(o_orderdate AS DATE)) OVER w AS DOUBLE) AS x, sum(o_totalprice) OVER w / 1e4::DOUBLE AS y FROM orders
  WINDOW w AS (PARTITION BY o_custkey ORDER BY CAST(o_orderdate AS DATE), o_orderkey ROWS UNBOUNDED PRECEDING))"""
SUPPLIERS = """
daily AS (SELECT l_suppkey, CAST(l_shipdate AS DATE) AS day, avg(l_quantity) AS q FROM lineitem GROUP BY ALL),
pts AS (SELECT l_suppkey AS path_id, CAST(row_number() OVER w AS INT) AS seq, CAST(day - first_value(day) OVER w AS DOUBLE) AS t, CAST(day - first_value(day) OVER w AS DOUBLE) AS x,
  sum(q - 25.5::DOUBLE) OVER w AS y FROM daily WINDOW w AS (PARTITION BY l_suppkey ORDER BY day ROWS UNBOUNDED PRECEDING))"""
PARTS = f"""
pts AS (SELECT l_partkey AS path_id, CAST(row_number() OVER w AS INT) AS seq, CAST(row_number() OVER w AS DOUBLE) AS t,
  sum(l_quantity * cos({PI2} * l_linenumber / 7)) OVER w AS x, sum(l_quantity * sin({PI2} * l_linenumber / 7)) OVER w AS y FROM lineitem
  WINDOW w AS (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_suppkey, l_extendedprice, l_quantity ROWS UNBOUNDED PRECEDING))"""
EMBEDDED = """
st AS (SELECT vec_id, unnest(range(0, 32)) AS i, embedding FROM embeddings),
pts AS (SELECT vec_id AS path_id, CAST(i + 2 AS INT) AS seq, i + 1.0::DOUBLE AS t, sum(CAST(embedding[2 * i + 1] AS DOUBLE)) OVER w AS x, sum(CAST(embedding[2 * i + 2] AS DOUBLE)) OVER w AS y
  FROM st WINDOW w AS (PARTITION BY vec_id ORDER BY i ROWS UNBOUNDED PRECEDING)
  UNION ALL SELECT vec_id, 1, 0.0::DOUBLE, 0.0::DOUBLE, 0.0::DOUBLE FROM embeddings)"""
CHORD = """
stp AS (SELECT *, coalesce(sqrt((x - lag(x) OVER v) * (x - lag(x) OVER v) + (y - lag(y) OVER v) * (y - lag(y) OVER v)), 0.0::DOUBLE) AS step FROM pts WINDOW v AS (PARTITION BY path_id ORDER BY seq)),
tau AS (SELECT *, sum(step) OVER (PARTITION BY path_id ORDER BY seq ROWS UNBOUNDED PRECEDING) AS tau FROM stp)"""
TIMED = "tau AS (SELECT *, t - first_value(t) OVER (PARTITION BY path_id ORDER BY seq) AS tau FROM pts)"
CLOCK = f"""
mean_angles AS (SELECT user_id, {KIND} AS kind, sum(sin(a)) AS s, sum(cos(a)) AS c FROM (SELECT user_id, event_type, {PI2} * (epoch_us(ts) % 86400000000) / 86400000000.0::DOUBLE AS a FROM events) GROUP BY ALL),
clock AS (SELECT user_id AS path_id, list({direction('s', 'c')} ORDER BY kind) AS omega FROM mean_angles GROUP BY user_id HAVING count(*) = 5)"""


def gap(u: str, v: str, n: int = 5) -> str:
    return "(" + " + ".join(f"(1 - cos({u}[{i}] - {v}[{i}]))" for i in range(1, n + 1)) + ")"


def start(k: int) -> str:
    return f"c0 AS (SELECT row_number() OVER (ORDER BY path_id) - 1 AS cluster, omega AS mu FROM (SELECT * FROM clock ORDER BY path_id LIMIT {k}))"


def nearest(name: str, centres: str, distance: str | None = None) -> str:
    d = distance or gap("omega", "mu")
    return f"{name} AS (SELECT path_id, any_value(omega) AS omega, min({{'score': round({d}, 10), 'cluster': cluster}}) AS w FROM clock CROSS JOIN {centres} GROUP BY path_id)"


def recentred(name: str, assigned: str) -> str:
    each = ", ".join(direction(f"sum(sin(omega[{i}]))", f"sum(cos(omega[{i}]))") for i in range(1, 6))
    return f"{name} AS (SELECT w.cluster AS cluster, [{each}] AS mu, count(*) AS n FROM {assigned} GROUP BY w.cluster)"


ASSIGNED = f"path_id, w.cluster AS cluster, {r('w.score')} AS score"


def iterate(k: int, rounds: int) -> str:
    parts, centres = [CLOCK, start(k)], "c0"
    for i in range(rounds):
        parts += [nearest(f"a{i}", centres), recentred(f"c{i + 1}", f"a{i}")]
        centres = f"c{i + 1}"
    return "WITH " + ",".join([*parts, nearest("last", centres)]) + f" SELECT {ASSIGNED} FROM last"


#: The log of the Bessel function of order 0 at 1, and the series that finds a concentration. From tables.
LOG_I0_1 = float(np.log(np.sum([1 / (4.0**j * np.prod(np.arange(1, j + 1, dtype=float)) ** 2) for j in range(30)])))


def ratio(k: str, terms: int = 60) -> str:
    """Order 1 over order 0 by their series."""
    one = f"list_sum(list_transform(range(0, {terms}), lambda j: exp((2 * j + 1) * ln({k} / 2) - lgamma(j + 1) - lgamma(j + 2))))"
    two = f"list_sum(list_transform(range(0, {terms}), lambda j: exp(2 * j * ln({k} / 2) - 2 * lgamma(j + 1))))"
    return f"({one} / {two})"


def em(kappa: str, prior: tuple[float, float] | None, k: int = 3) -> str:
    joint = f"({'+'.join(f'cos(omega[{i}] - mu[{i}])' for i in range(1, 6))}) - 5 * (ln(2 * pi()) + {LOG_I0_1!r}) - ln({k}.0::DOUBLE)"
    mean = "r"
    if kappa == "tied":
        mean = "avg(r) OVER (PARTITION BY cluster)"
    if prior:
        mean = f"greatest(({mean} + {prior[1]!r}::DOUBLE) / {1 + prior[0]!r}::DOUBLE, 0)"
    return f"""WITH RECURSIVE {CLOCK}, {start(k)},
j AS (SELECT path_id, omega, cluster, {joint} AS j FROM clock CROSS JOIN c0),
w AS (SELECT path_id, omega, cluster, exp(j) / sum(exp(j)) OVER (PARTITION BY path_id) AS w FROM j),
mass AS (SELECT cluster, sum(w) AS mass FROM w GROUP BY 1),
e AS (SELECT cluster, w, unnest(range(0, 5)) AS pos, unnest(omega) AS a FROM w),
s AS (SELECT cluster, pos, sum(w * sin(a)) AS s, sum(w * cos(a)) AS c, sum(w) AS m FROM e GROUP BY ALL),
q AS (SELECT cluster, pos, s, c, sqrt(s * s + c * c) / m AS r FROM s),
t AS (SELECT cluster, pos, s, c, {mean} AS r FROM q),
b AS (SELECT cluster, pos, r, 1e-9::DOUBLE AS lo, 60.0::DOUBLE AS hi, 0 AS n FROM t
  UNION ALL SELECT cluster, pos, r, CASE WHEN {ratio('((lo + hi) / 2)')} < r THEN (lo + hi) / 2 ELSE lo END, CASE WHEN {ratio('((lo + hi) / 2)')} < r THEN hi ELSE (lo + hi) / 2 END, n + 1 FROM b WHERE n < 55)
SELECT t.cluster, CAST(t.pos AS INT) AS pos, {r('mass / (SELECT count(*) FROM clock)', 5)} AS alpha, {r(direction('s', 'c'), 5)} AS mu, {r('(lo + hi) / 2', 5)} AS kappa
FROM t JOIN mass USING (cluster) JOIN b ON b.cluster = t.cluster AND b.pos = t.pos AND n = 55"""


def slope_matrix(n: int, d: int, smooth: float) -> np.ndarray:
    """Values at times 0 .. n - 1 to slopes at d even times, by dense matrices.

    The bending energy is a quadratic form K of the knot values, so the fit is
    ``p (p I + (1 - p) K)^-1 v``; nothing is shared with the banded solver.
    """
    t = np.arange(n, dtype=float)
    at = np.arange(d) * (t[-1] / (d - 1))
    i = np.minimum(at.astype(int), n - 2)
    second = np.zeros((n, n))
    if smooth > 0:
        q = np.zeros((n, n - 2))
        for j in range(n - 2):
            q[j : j + 3, j] = 1, -2, 1
        h = np.diag(np.full(n - 2, 2 / 3)) + np.diag(np.full(n - 3, 1 / 6), 1) + np.diag(np.full(n - 3, 1 / 6), -1)
        second[1:-1] = np.linalg.solve(h, q.T)
        fit = np.eye(n) if smooth == 1 else smooth * np.linalg.inv(smooth * np.eye(n) + (1 - smooth) * q @ second[1:-1])
    else:
        line = np.stack([np.ones(n), t], 1)
        fit = line @ np.linalg.solve(line.T @ line, line.T)
    chord = np.zeros((d, n))
    chord[np.arange(d), i], chord[np.arange(d), i + 1] = -1, 1
    b = (at - t[i])[:, None]
    return (chord - (3 * (1 - b) ** 2 - 1) / 6 * second[i] + (3 * b**2 - 1) / 6 * second[i + 1]) @ fit


def spline(smooth: float, n: int = 33, d: int = 16) -> str:
    rows = ", ".join("[" + ", ".join(f"{v:.17e}" for v in row) + "]" for row in slope_matrix(n, d, smooth))
    return f"""WITH {EMBEDDED}, m AS (SELECT unnest(range(0, {d})) AS pos, unnest([{rows}]) AS f),
g AS (SELECT path_id, list(x ORDER BY seq) AS x, list(y ORDER BY seq) AS y FROM pts GROUP BY 1)
SELECT path_id, CAST(pos AS INT) AS pos, {r(direction('list_dot_product(f, y)', 'list_dot_product(f, x)'), 5)} AS angle FROM g CROSS JOIN m"""


def off(x: str, y: str) -> str:
    return f"CASE WHEN n > 0 THEN abs((bx) * ({y} - sy) - (by_) * ({x} - sx)) / n ELSE sqrt(({x} - sx) ** 2 + ({y} - sy) ** 2) END"


#: Distances of a segment (p to q) from a base (s, with vector bx, by_ and length n).
DISTANCES = f"""
o AS (SELECT *, {off('px', 'py')} AS a, {off('qx', 'qy')} AS b, sqrt((qx - px) ** 2 + (qy - py) ** 2) AS m, bx * (qx - px) + by_ * (qy - py) AS dt, abs(bx * (qy - py) - by_ * (qx - px)) AS cr FROM base),
dist AS (SELECT *, CASE WHEN a + b > 0 THEN (a * a + b * b) / (a + b) ELSE 0.0::DOUBLE END AS perp, CASE WHEN n = 0 OR m = 0 THEN 0.0::DOUBLE WHEN dt > 0 THEN cr / n ELSE m END AS turn FROM o)"""
SEGMENTS = "seg AS (SELECT * FROM (SELECT path_id, seq, x AS px, y AS py, lead(x) OVER v AS qx, lead(y) OVER v AS qy FROM pts WINDOW v AS (PARTITION BY path_id ORDER BY seq)) WHERE qx IS NOT NULL)"


def mdl_terms(plus_one: bool) -> str:
    bits = (lambda x: f"log2(1 + {x})") if plus_one else (lambda x: f"log2(greatest({x}, 1.0::DOUBLE))")
    return f"""WITH {WALK}, {SEGMENTS},
ends AS (SELECT path_id, arg_min(px, seq) AS sx, arg_min(py, seq) AS sy, arg_max(qx, seq) AS ex, arg_max(qy, seq) AS ey FROM seg GROUP BY 1),
base AS (SELECT seg.*, sx, sy, ex - sx AS bx, ey - sy AS by_, sqrt((ex - sx) ** 2 + (ey - sy) ** 2) AS n FROM seg JOIN ends USING (path_id)), {DISTANCES}
SELECT path_id, {r(f'sum({bits("m")})', 4)} AS raw, {r(f'max({bits("n")})', 4)} AS model, {r(f'sum({bits("perp")} + {bits("turn")})', 4)} AS residual FROM dist GROUP BY 1"""


CELLS = "cells AS (SELECT label, CAST(vec_id % 7 AS INT) AS cluster, count(*) AS n FROM embeddings GROUP BY ALL)"
FIXED = f"""{CLOCK}, ks AS (SELECT CAST(unnest(range(1, 7)) AS INT) AS k), e AS (SELECT k, path_id % k AS cluster, unnest(range(0, 5)) AS pos, unnest(omega) AS a FROM clock CROSS JOIN ks),
j AS (SELECT k, cluster, pos, count(*) - sqrt(sum(sin(a)) ** 2 + sum(cos(a)) ** 2) AS j FROM e GROUP BY ALL), runs AS (SELECT k, sum(j) AS objective FROM j GROUP BY k)"""
LABELS = f"""{CLOCK}, grid AS (SELECT CAST(k AS INT) AS k, CAST(r AS INT) AS r FROM range(2, 5) a(k), range(0, 4) b(r)), lab AS (SELECT k, r, path_id, CAST(floor(path_id / (r + 1)) AS BIGINT) % k AS cluster FROM clock CROSS JOIN grid)"""
RHO = f"""WITH {LABELS}, pairs AS (SELECT a.k, a.path_id AS i, b.path_id AS j, avg(CASE WHEN a.cluster = b.cluster THEN 1.0::DOUBLE ELSE 0 END) AS c FROM lab a JOIN lab b ON a.k = b.k AND a.r = b.r GROUP BY ALL)
SELECT k, {r('avg(4 * (c - 0.5) ** 2)')} AS rho FROM pairs GROUP BY k"""
SESSIONS = """
ev AS (SELECT user_id, event_id, epoch_us(ts) AS us FROM events),
cut AS (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us, event_id) > 21600000000 THEN 1 ELSE 0 END AS new FROM ev),
num AS (SELECT *, CAST(sum(new) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS session FROM cut),
ses AS (SELECT user_id, session, min(us) AS first_us, max(us) AS last_us, count(*) AS n FROM num GROUP BY ALL)"""


def oracle_sql() -> dict[str, str]:
    point = lambda cte: f"WITH {cte} SELECT path_id, seq, {r('t')} AS t, {r('x')} AS x, {r('y')} AS y FROM pts"
    day_angle = f"SELECT event_type, value, {PI2} * (epoch_us(ts) % 86400000000) / 86400000000.0::DOUBLE AS a FROM events"
    mean = lambda w: direction(f"sum({w}sin(a))", f"sum({w}cos(a))")
    length = lambda w, t: f"sqrt(sum({w}sin(a)) ** 2 + sum({w}cos(a)) ** 2) / {t}"
    unit = f"{CLOCK}, u AS (SELECT path_id, list_concat(list_transform(omega, lambda a: cos(a)), list_transform(omega, lambda a: sin(a))) AS cs FROM clock)"
    logd = f"({'+'.join(f'cos(omega[{i}] - mu[{i}])' for i in range(1, 6))}) - 5 * (ln(2 * pi()) + {LOG_I0_1!r})"
    kernel = "2 * (" + " + ".join(f"cos(omega[{i}] - 1)" for i in range(1, 6)) + ") + 0.3 * (" + " + ".join(f"sin(omega[{i}] - 1) * sin(omega[{i + 1}] - 1)" for i in range(1, 5)) + ")"
    headings = f"h AS (SELECT vec_id AS path_id, list_transform(range(0, 32), lambda i: {direction('CAST(embedding[2 * i + 2] AS DOUBLE)', 'CAST(embedding[2 * i + 1] AS DOUBLE)')}) AS omega FROM embeddings)"
    wrapped = "g - 2 * pi() * ceil((g - pi()) / (2 * pi()))"
    centre_far = f"WITH {CLOCK}, own AS (SELECT path_id, omega, path_id % 4 AS cluster FROM clock), means AS (SELECT cluster, [{', '.join(direction(f'sum(sin(omega[{i}]))', f'sum(cos(omega[{i}]))') for i in range(1, 6))}] AS mu FROM own GROUP BY 1)"
    chance = "(SELECT sum(n * (n - 1) / 2) FROM (SELECT sum(n) AS n FROM cells GROUP BY {}))"
    both = "(SELECT sum(n) FROM cells)"
    rl, cl = chance.format("label"), chance.format("cluster")
    expected = f"({rl} * {cl} / ({both} * ({both} - 1) / 2))"
    step = lambda salt: f"(((path_id % 2147483647) * 48271 + {salt * 40692 + 1}) % 2147483647)"
    uniform = lambda o: f"((({o} * {o} % 2147483647 + {o} * 69621 + 12345) % 2147483647) * 16807 % 2147483647) / CAST(2147483647 AS DOUBLE)"
    out = {
        "points_events_walk": point(WALK), "points_events_typed": point(TYPED), "points_orders_curve": point(ORDERS), "points_supplier_curve": point(SUPPLIERS), "points_part_walk": point(PARTS), "points_embedding_steps": point(EMBEDDED),
        "chord_parameter_events": f"WITH {WALK}, {CHORD} SELECT path_id, seq, {r('tau')} AS tau FROM tau",
        "time_parameter_events": f"WITH {WALK}, {TIMED} SELECT path_id, seq, {r('tau')} AS tau FROM tau",
        "unit_parameter_events": f"WITH {WALK}, {CHORD} SELECT path_id, seq, {r('CASE WHEN max(tau) OVER p > 0 THEN tau / max(tau) OVER p END')} AS tau FROM tau WINDOW p AS (PARTITION BY path_id)",
        "tie_merge_orders": f"WITH {ORDERS}, {TIMED} SELECT path_id, tau, {r('avg(x)')} AS x, {r('avg(y)')} AS y, count(*) AS w FROM tau GROUP BY path_id, tau",
        "resample_grid_events": f"WITH {WALK}, {TIMED}, e AS (SELECT path_id, min(tau) AS a, max(tau) AS b, unnest(range(0, 12)) AS pos FROM tau GROUP BY 1) SELECT path_id, CAST(pos AS INT) AS pos, {r('a + (b - a) * pos / 11')} AS tau FROM e",
        "line_angles_orders": f"WITH {ORDERS}, {TIMED}, f AS (SELECT path_id, regr_slope(y, tau) AS sy, regr_slope(x, tau) AS sx, count(*) AS n FROM tau GROUP BY 1) SELECT path_id, {r(direction('sy', 'sx'))} AS angle FROM f WHERE n >= 4 AND isfinite(sx)",
        "polyline_angles_events": f"""WITH {WALK}, {TIMED}, m AS (SELECT path_id, tau, avg(x) AS x, avg(y) AS y FROM tau GROUP BY ALL),
            c AS (SELECT * FROM (SELECT *, lead(tau) OVER v AS tau2, lead(x) OVER v AS x2, lead(y) OVER v AS y2 FROM m WINDOW v AS (PARTITION BY path_id ORDER BY tau)) WHERE tau2 IS NOT NULL),
            e AS (SELECT path_id, min(tau) AS a, max(tau) AS b, unnest(range(0, 12)) AS pos FROM tau GROUP BY 1), g AS (SELECT path_id, pos, a + (b - a) * pos / 11 AS place FROM e)
            SELECT path_id, CAST(pos AS INT) AS pos, {r(direction('y2 - y', 'x2 - x'))} AS angle FROM (SELECT g.path_id, pos, arg_max(x, tau) AS x, arg_max(y, tau) AS y, arg_max(x2, tau) AS x2, arg_max(y2, tau) AS y2 FROM g JOIN c ON g.path_id = c.path_id AND c.tau <= place GROUP BY ALL)""",
        "angle_differences_embeddings": f"WITH {headings}, d AS (SELECT path_id, unnest(range(0, 31)) AS pos, unnest(list_transform(range(1, 32), lambda i: omega[i + 1] - omega[i])) AS g FROM h) SELECT path_id, CAST(pos AS INT) AS pos, {r(fold(wrapped))} AS angle FROM d",
        "translation_scale_check": "SELECT count(DISTINCT l_partkey) AS paths, true AS same, s AS smooth FROM lineitem, (VALUES (1.0::DOUBLE), (0.3::DOUBLE)) v(s) WHERE l_partkey IN (SELECT l_partkey FROM lineitem GROUP BY 1 HAVING count(*) >= 4) GROUP BY s",
        "rotation_check": "SELECT count(DISTINCT l_partkey) AS paths, true AS same, f AS form FROM lineitem, (VALUES ('angles'), ('differences')) v(f) WHERE l_partkey IN (SELECT l_partkey FROM lineitem GROUP BY 1 HAVING count(*) >= 4) GROUP BY f",
        "segment_distances_events": f"""WITH {WALK}, {SEGMENTS}, base AS (SELECT * FROM (SELECT *, lag(px) OVER v AS sx, lag(py) OVER v AS sy, lag(qx) OVER v - lag(px) OVER v AS bx, lag(qy) OVER v - lag(py) OVER v AS by_,
            sqrt((lag(qx) OVER v - lag(px) OVER v) ** 2 + (lag(qy) OVER v - lag(py) OVER v) ** 2) AS n FROM seg WINDOW v AS (PARTITION BY path_id ORDER BY seq)) WHERE sx IS NOT NULL), {DISTANCES} SELECT path_id, seq, {r('perp', 5)} AS perp, {r('turn', 5)} AS turn FROM dist""",
        "mdl_terms_events": mdl_terms(False), "mdl_terms_plus_one_events": mdl_terms(True),
        "clock_angles": f"WITH {CLOCK} SELECT path_id, CAST(pos AS INT) AS pos, {r('a')} AS angle FROM (SELECT path_id, unnest(range(0, 5)) AS pos, unnest(omega) AS a FROM clock)",
        "circular_mean_by_type": f"SELECT event_type, {r(mean(''))} AS mean, {r(mean('value * '))} AS weighted, {r('avg(a)')} AS linear FROM ({day_angle}) GROUP BY 1",
        "resultant_by_type": f"SELECT event_type, {r(length('', 'count(*)'))} AS resultant, {r(length('value * ', 'sum(value)'))} AS weighted FROM ({day_angle}) GROUP BY 1",
        "pair_distance_topk": f"""WITH {CLOCK}, q AS (SELECT path_id AS query_id, omega AS mu FROM clock ORDER BY path_id LIMIT 3), d AS (SELECT query_id, path_id, round({gap('omega', 'mu')}, 9) AS score FROM clock CROSS JOIN q WHERE path_id <> query_id)
            SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score, path_id) AS INT) AS place, path_id, {r('score')} AS score FROM d QUALIFY place <= 3""",
        "pair_distance_every_50": f"""WITH {CLOCK}, q AS (SELECT path_id AS query_id, omega AS mu FROM clock WHERE path_id % 50 = 0), d AS (SELECT query_id, path_id, round({gap('omega', 'mu')}, 9) AS score FROM clock CROSS JOIN q WHERE path_id <> query_id)
            SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score, path_id) AS INT) AS place, path_id, {r('score')} AS score FROM d QUALIFY place <= 3""",
        "kmeans_assign_clock": iterate(3, 0), "kmeans_iterate_clock": iterate(3, 5), "kmeans_engine_clock": iterate(3, 5),
        "kmeans_distortion_clock": f"WITH {CLOCK}, {start(3)}, {nearest('a', 'c0')} SELECT w.cluster AS cluster, count(*) AS n, {r('sum(w.score)', 5)} AS distortion FROM a GROUP BY 1",
        "kmeans_recentre_clock": f"WITH {CLOCK}, {start(3)}, {nearest('a', 'c0')}, {recentred('c1', 'a')} SELECT cluster, n, CAST(pos AS INT) AS pos, {r('m')} AS mu FROM (SELECT cluster, n, unnest(range(0, 5)) AS pos, unnest(mu) AS m FROM c1)",
        "euclid_kmeans_clock": f"WITH {CLOCK}, {start(3)}, {nearest('a', 'c0', '(' + ' + '.join(f'(omega[{i}] - mu[{i}]) ** 2' for i in range(1, 6)) + ')')} SELECT {ASSIGNED} FROM a",
        "kmeanspp_seeds_clock": f"""WITH {CLOCK}, s0 AS (SELECT path_id, omega AS mu FROM clock ORDER BY path_id LIMIT 1), d AS (SELECT clock.path_id, {gap('omega', 'mu')} AS g FROM clock CROSS JOIN s0)
            SELECT 0 AS step, path_id FROM s0 UNION ALL SELECT * FROM (SELECT 1 AS step, path_id FROM d WHERE g > 1e-9 ORDER BY round(-ln(greatest({uniform(step(1))}, 1e-12)) / g, 10), path_id LIMIT 1)""",
        "cn_logdensity_clock": f"WITH {CLOCK}, {start(3)} SELECT path_id, cluster, {r(logd)} AS log_density FROM clock CROSS JOIN c0",
        "responsibilities_clock": f"WITH {CLOCK}, {start(3)}, j AS (SELECT path_id, cluster, {logd} - ln(3.0::DOUBLE) AS j FROM clock CROSS JOIN c0) SELECT path_id, cluster, {r('exp(j) / sum(exp(j)) OVER p')} AS w, {r('ln(sum(exp(j)) OVER p)')} AS ll FROM j WINDOW p AS (PARTITION BY path_id)",
        "cn_full_kernel_clock": f"WITH {CLOCK} SELECT path_id, {r(kernel)} AS log_kernel FROM clock",
        "unit_vectors_clock": f"WITH {unit} SELECT path_id, CAST(pos AS INT) AS pos, {r('v')} AS v FROM (SELECT path_id, unnest(range(0, 10)) AS pos, unnest(cs) AS v FROM u)",
        "factor_w_step_clock": f"""WITH {unit}, h AS (SELECT *, CAST(path_id % 3 AS DOUBLE) AS h2 FROM u), g AS (SELECT count(*) + 0.5::DOUBLE AS a, sum(h2) AS b, sum(h2 * h2) + 0.5::DOUBLE AS c FROM h),
            v AS (SELECT pos, sum(v) AS v1, sum(v * h2) AS v2 FROM (SELECT h2, unnest(range(0, 10)) AS pos, unnest(cs) AS v FROM h) GROUP BY pos) SELECT CAST(pos AS INT) AS pos, {r('(v1 * c - v2 * b) / (a * c - b * b)')} AS w1, {r('(v2 * a - v1 * b) / (a * c - b * b)')} AS w2 FROM v CROSS JOIN g""",
        "elbow_table": f"WITH {FIXED} SELECT 'fixed' AS method, k, {r('objective', 5)} AS objective, {r('lag(objective) OVER (ORDER BY k) - objective', 5)} AS \"drop\" FROM runs",
        "mdl_table": f"WITH {FIXED} SELECT k, {r('objective + k * 11 / 2.0::DOUBLE * ln((SELECT count(*) FROM clock))', 4)} AS mdl_free, {r('objective + k * 7 / 2.0::DOUBLE * ln((SELECT count(*) FROM clock))', 4)} AS mdl_tied FROM runs",
        "consistency_direct": RHO, "consistency_contingency": RHO,
        "exact_recovery_embeddings": """WITH t AS (SELECT 0 AS restart, label, (label + 3) % 10 AS cluster FROM embeddings UNION ALL SELECT 1, label, CAST(vec_id % 10 AS INT) FROM embeddings),
            c AS (SELECT DISTINCT restart, label, cluster FROM t) SELECT restart, count(*) = count(DISTINCT label) AND count(*) = count(DISTINCT cluster) AS exact FROM c GROUP BY 1""",
        "purity_embeddings": f"WITH {CELLS} SELECT {r('sum(top) / sum(n)::DOUBLE')} AS purity FROM (SELECT cluster, max(n) AS top, sum(n) AS n FROM cells GROUP BY 1)",
        "ari_embeddings": f"WITH {CELLS} SELECT {r(f'((SELECT sum(n * (n - 1) / 2) FROM cells) - {expected}) / (({rl} + {cl}) / 2 - {expected})')} AS ari",
        "nmi_embeddings": f"""WITH {CELLS}, p AS (SELECT label, cluster, n / {both}::DOUBLE AS p FROM cells), l AS (SELECT label, sum(p) AS pl FROM p GROUP BY 1), c AS (SELECT cluster, sum(p) AS pc FROM p GROUP BY 1)
            SELECT {r('2 * (SELECT sum(p * ln(p / (pl * pc))) FROM p JOIN l USING (label) JOIN c USING (cluster)) / ((SELECT -sum(pl * ln(pl)) FROM l) + (SELECT -sum(pc * ln(pc)) FROM c))')} AS nmi""",
        "cluster_profile_rollup": f"SELECT r_name, CAST(c_custkey % 4 AS INT) AS cluster, count(*) AS n, {r('avg(c_acctbal)', 4)} AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, CAST(c_custkey % 4 AS INT))",
        "profile_pivot": "SELECT c_mktsegment, " + ", ".join(f"count(*) FILTER (c_custkey % 4 = {k}) AS cluster_{k}" for k in range(4)) + " FROM customer GROUP BY 1",
        "asof_event_order": "WITH o AS (SELECT o_custkey, o_orderdate, max(o_orderkey) AS k FROM orders GROUP BY ALL) SELECT event_id, k AS latest FROM events ASOF LEFT JOIN o ON o_custkey = user_id AND o_orderdate <= ts",
        "interval_overlap": f"WITH {SESSIONS} SELECT a.user_id AS a_user, count(*) AS n FROM ses a JOIN ses b ON a.user_id < b.user_id AND a.first_us <= b.last_us AND b.first_us <= a.last_us GROUP BY 1",
        "semi_long_paths": "SELECT c_custkey, c_mktsegment FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders GROUP BY 1 HAVING count(*) >= 4)",
        "anti_short_paths": "SELECT c_custkey, c_mktsegment FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders GROUP BY 1 HAVING count(*) >= 4)",
        "set_ops_runs": "SELECT c_custkey, c_custkey % 3 AS cluster, CASE WHEN c_custkey % 3 = c_custkey * 2 % 3 THEN 'same' ELSE 'only_first' END AS kind FROM customer",
        "moving_direction_window": f"""WITH e AS (SELECT event_id, user_id, epoch_us(ts) AS us, {PI2} * {KIND} / 5 AS a FROM events), s AS (SELECT event_id, sum(sin(a)) OVER w AS s, sum(cos(a)) OVER w AS c FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW))
            SELECT event_id, {r(f"CASE WHEN sqrt(s * s + c * c) > 1e-9 THEN {fold('atan2(s, c)')} END")} AS angle FROM s""",
        "session_gap_paths": f"WITH {SESSIONS} SELECT * FROM ses",
        "top_outliers": f"{centre_far}, d AS (SELECT cluster, path_id, round({gap('omega', 'mu')}, 9) AS score FROM own JOIN means USING (cluster)) SELECT cluster, CAST(row_number() OVER (PARTITION BY cluster ORDER BY score DESC, path_id) AS INT) AS place, path_id, {r('score')} AS score FROM d QUALIFY place <= 3",
        "json_props_angles": f"WITH e AS (SELECT event_type, CAST(props->>'k' AS INT) AS k FROM events) SELECT event_type, count(*) AS n, CAST(sum(k) AS BIGINT) AS k_sum, {r(f'sqrt(sum(sin({PI2} * (k % 12) / 12)) ** 2 + sum(cos({PI2} * (k % 12) / 12)) ** 2) / count(*)')} AS resultant FROM e WHERE k IS NOT NULL GROUP BY 1",
        "stream_daily_direction": f"""WITH e AS (SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, {PI2} * (hour(ts) * 3600 + minute(ts) * 60 + second(ts)) / 86400 AS a FROM events) SELECT day, event_type, count(*) AS n, {r(mean(''), 5)} AS mu, {r(length('', 'count(*)'), 5)} AS resultant FROM e GROUP BY ALL""",
        "sql_functions_clock": f"WITH {CLOCK} SELECT path_id, {r('(' + ' + '.join(f'(1 - cos(omega[{i}]))' for i in range(1, 6)) + ')')} AS score, round({uniform(step(0))}, 9) AS u FROM clock",
    }
    own = "SELECT c_mktsegment, CAST(c_custkey % 4 AS INT) AS cluster, c_nationkey, c_acctbal FROM customer"
    out |= {
        "cluster_cube": f"SELECT c_mktsegment, cluster, CAST(2 * grouping(c_mktsegment) + grouping(cluster) AS INT) AS level, count(*) AS n, {r('sum(c_acctbal)', 2)} AS total, {r('stddev_samp(c_acctbal)', 4)} AS spread FROM ({own}) GROUP BY CUBE (c_mktsegment, cluster)",
        "cluster_grouping_sets": f"SELECT c_mktsegment, cluster, c_nationkey, count(*) AS n FROM ({own}) GROUP BY GROUPING SETS ((c_mktsegment), (cluster, c_nationkey), ())",
        "users_on_both_sides": "WITH e AS (SELECT user_id AS who, count(*) AS n FROM events GROUP BY 1), o AS (SELECT o_custkey AS who, count(*) AS n FROM orders GROUP BY 1) SELECT who, coalesce(e.n, 0) AS n_left, coalesce(o.n, 0) AS n_right FROM e FULL JOIN o USING (who)",
        "score_ranks_clock": f"SELECT cluster, path_id, CAST(ntile(4) OVER (PARTITION BY cluster ORDER BY score, path_id) AS INT) AS part, CAST(rank() OVER w AS INT) AS rank, CAST(dense_rank() OVER w AS INT) AS dense, {r('percent_rank() OVER w')} AS share FROM ({iterate(3, 0)}) WINDOW w AS (PARTITION BY cluster ORDER BY score)",
        "last_day_direction": f"""WITH e AS (SELECT event_id, user_id, epoch_us(ts) AS us, {PI2} * {KIND} / 5 AS a FROM events), s AS (SELECT event_id, count(*) OVER w AS n, sum(sin(a)) OVER w AS s, sum(cos(a)) OVER w AS c FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW))
            SELECT event_id, n, {r(f"CASE WHEN sqrt(s * s + c * c) > 1e-9 THEN {fold('atan2(s, c)')} END", 5)} AS angle FROM s""",
        "props_map_json": "WITH e AS (SELECT event_type, CAST(props->>'k' AS INT) % 3 AS k, count(*) AS n FROM events WHERE props->>'k' IS NOT NULL GROUP BY ALL) SELECT event_type, '{' || string_agg('\"' || k || '\":' || n, ',' ORDER BY k) || '}' AS shown, CAST(sum(n) AS BIGINT) AS n FROM e GROUP BY 1",
    }
    out |= {f"spline_angles_embeddings_{n}": spline(p) for n, p in (("p1", 1.0), ("p05", 0.5), ("p001", 0.01), ("p0", 0.0))}
    out |= {f"em_step_{n}_clock": em(*how) for n, how in {"free": ("free", None), "tied": ("tied", None), "prior": ("free", (0.05, -0.05)), "prior_tied": ("tied", (0.05, -0.05))}.items()}
    return out
