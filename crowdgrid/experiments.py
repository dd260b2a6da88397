"""The experiments as registered queries: counted figures, which SQL gives too, and measured ones, which only run."""

from __future__ import annotations

from pyspark.sql import functions as F

from crowdgrid.params import PARAMS
from crowdgrid.plans import workloads
from crowdgrid.registry import AT, H, SPEC, M, T, _with, m_sql, near, query

TENTHS = workloads.TENTHS


def _positions(m: str, l: int, at: int = AT) -> str:  # noqa: E741
    return f"SELECT px // {l} AS cx, py // {l} AS cy, count(*) AS n FROM (SELECT x + vx * ({at} - t_upd) AS px, y + vy * ({at} - t_upd) AS py FROM {m}) WHERE px BETWEEN 0 AND 999999 AND py BETWEEN 0 AND 999999 GROUP BY 1, 2"


def _io(counts: str, needs: str) -> str:
    """``key, k, movers`` and the I/O counters for tables of counts (``key, cx, cy, n``) and thresholds (``key, tag, k``)."""
    page = lambda c: f"coalesce(sum(({c} + 199) // 200), 0)::BIGINT"
    return f"""n AS ({counts}), need AS ({needs}),
tot AS (SELECT key, sum(n)::BIGINT AS movers FROM n GROUP BY 1),
dn AS (SELECT key, tag, cx, cy FROM n JOIN need USING (key) WHERE n >= k),
rest AS (SELECT key, tag, k, cx, cy, n FROM n JOIN need USING (key) WHERE n < k),
ij AS (SELECT * FROM (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j)),
rb AS (SELECT key, tag, cx - i AS bx, cy - j AS cb FROM rest, ij WHERE cx >= i AND cy >= j GROUP BY 1, 2, 3, 4 HAVING sum(n) >= max(k)),
rc AS (SELECT DISTINCT key, tag, bx + i AS cx, cb + j AS cy FROM rb, ij),
two AS (SELECT rc.key, rc.tag, coalesce(sum(n), 0)::BIGINT AS fetched_two_phase, {page('n')} AS pages_two_phase FROM rc JOIN n USING (key, cx, cy) ANTI JOIN dn ON dn.key = rc.key AND dn.tag = rc.tag AND dn.cx = rc.cx AND dn.cy = rc.cy GROUP BY 1, 2),
wt AS (SELECT key, tag, count(*) AS windows_two_phase FROM rb GROUP BY 1, 2),
sb AS (SELECT key, sum(n) AS n_block FROM n, ij WHERE cx >= i AND cy >= j GROUP BY key, cx - i, cy - j),
sw AS (SELECT key, count(*) AS windows_sweep, sum(n_block)::BIGINT AS fetched_sweep, {page('n_block')} AS pages_sweep FROM sb GROUP BY 1),
io AS (SELECT need.*, movers, coalesce(windows_two_phase, 0) AS windows_two_phase, coalesce(fetched_two_phase, 0) AS fetched_two_phase, coalesce(pages_two_phase, 0) AS pages_two_phase, windows_sweep, fetched_sweep, pages_sweep
  FROM need JOIN tot USING (key) JOIN sw USING (key) LEFT JOIN two USING (key, tag) LEFT JOIN wt USING (key, tag))"""


COUNTERS = "windows_two_phase, fetched_two_phase, pages_two_phase, windows_sweep, fetched_sweep, pages_sweep"
MEAN = "greatest(1, ({t} * sum(n) + 10 * count(*) - 1) // (10 * count(*)))::BIGINT"


def _values(xs) -> str:
    return ", ".join(f"({x})" for x in xs)


def _means(tenths) -> str:
    """Thresholds of each table of counts, by tenths of its mean."""
    return f"SELECT key, tag, {MEAN.format(t='tag')} AS k FROM n, (VALUES {_values(tenths)}) v(tag) GROUP BY key, tag"


@query(_with(M, _io(f"SELECT 0 AS key, * FROM ({_positions('m', 25_000)})", _means((*TENTHS, 40, 80)))) + f"SELECT tag AS tenths, k AS n_min, movers, {COUNTERS} FROM io")
def w_pruning(spark, d):
    return workloads.pruning_compare(spark, d)


SIDES = " UNION ALL ".join(f"SELECT {l} AS key, * FROM ({_positions('m', l)})" for l in PARAMS["side"])


@query(_with(M, _io(SIDES, _means(TENTHS))) + f"SELECT tag AS tenths, k AS n_min, movers, {COUNTERS}, key AS side FROM io")
def w_threshold_size(spark, d):
    return workloads.threshold_size_sweep(spark, d)


PARTS = " UNION ALL ".join(f"SELECT {j} AS key, * FROM ({_positions('(' + m_sql('lineitem', where=f' WHERE l_orderkey % 6 < {j}') + ')', 25_000)})" for j in range(1, 7))
TWICE = f"SELECT 12 AS key, * FROM ({_positions('(SELECT t_upd, x, y, vx, vy FROM li UNION ALL SELECT t_upd, (x + 333333) % 1000000 AS x, (y + 333333) % 1000000 AS y, vx, vy FROM li)', 25_000)})"


@query(_with(f"li AS ({m_sql('lineitem')})", _io(f"{PARTS} UNION ALL {TWICE}", f"SELECT key, 16 AS tag, k FROM (SELECT DISTINCT key FROM n), (SELECT {MEAN.format(t=16)} AS k FROM n WHERE key = 6)")) + f"SELECT key AS share, k AS n_min, movers, {COUNTERS} FROM io")
def w_size(spark, d):
    return workloads.size_sweep(spark, d)


SPREADS = " UNION ALL ".join(f"SELECT {x} AS key, * FROM ({_positions('(' + m_sql('orders', destinations=x) + ')', 25_000)})" for x in PARAMS["destinations"])


@query(_with(_io(SPREADS, f"SELECT key, 16 AS tag, k FROM (SELECT DISTINCT key FROM n), (SELECT {MEAN.format(t=16)} AS k FROM n WHERE key = 50)")) + f"SELECT tag AS tenths, k AS n_min, movers, {COUNTERS}, key AS destinations FROM io")
def w_skew(spark, d):
    return workloads.skew_sweep(spark, d)


def _upkeep(u: int) -> str:
    h = u + PARAMS["ahead"]
    at = lambda c: f"({c} + v{c} * {u} - v{c} * s)"  # noqa: E731  each report turns round after one interval
    return f"""SELECT {u} AS "update", {h} AS horizon, count(*) AS updates, round(avg(cells), 6) AS cells_per_update, max(cells) AS most_cells FROM (
  SELECT mover_id, count(DISTINCT ({at('x')} // 25000, {at('y')} // 25000)) AS cells FROM ({m_sql(update=u)}), range(0, {h}) r(s) WHERE {at('x')} BETWEEN 0 AND 999999 AND {at('y')} BETWEEN 0 AND 999999 GROUP BY mover_id)"""


@query(" UNION ALL ".join(_upkeep(u) for u in PARAMS["update"]))
def w_maintenance(spark, d):
    return workloads.maintenance_sweep(spark, d)


def _base(k: str, tick: str) -> str:
    return f"(CASE WHEN {k} = 0 THEN sqrt(1.0::DOUBLE / {H}) ELSE sqrt(2.0::DOUBLE / {H}) * cos(pi() * (2 * {tick} + 1) * {k} / (2 * {H})) END)"


CURVES = f"""now AS (SELECT cx, cy, n FROM tally WHERE tick = 0),
thr AS (SELECT t, {MEAN.format(t='t')} AS k FROM now, (VALUES (16), (24)) v(t) GROUP BY t),
ch AS (SELECT t AS cell, cx, cy FROM now, thr QUALIFY row_number() OVER (PARTITION BY t ORDER BY abs(n - k), cx, cy) = 1),
cu AS (SELECT gs.x AS g, cell, cx, cy, u.tick, sum(coef * {_base('g.k', 'u.tick')}) AS s FROM ch JOIN g USING (cx, cy), (VALUES (10), (20)) gs(x), range(0, {H}) u(tick) WHERE g.k < gs.x GROUP BY 1, 2, 3, 4, 5)"""


@query(_with(M, T, SPEC, CURVES) + f"SELECT g, cell, cu.tick, coalesce(n, 0) AS n, {near('cu.s')} AS s FROM cu LEFT JOIN tally USING (cx, cy, tick)")
def w_fidelity_curve(spark, d):
    return workloads.fidelity_curve(spark, d).withColumn("s", F.col("s") + 0.0)


def _rates(gs, factors, tenths) -> str:
    """Dense cells by estimates of every number of coefficients and error factor, against the real ones, and what candidates fetch."""
    slack = f"sqrt(2.0::DOUBLE / {H}) * tail * (SELECT coalesce(sum(abs(cos(pi() * (2 * {AT} + 1) * q / (2 * {H})))), 0) FROM range({H}) z(q) WHERE q >= a.g)"
    return f"""real AS (SELECT cx, cy, n FROM tally WHERE tick = {AT}),
thr AS (SELECT t, {MEAN.format(t='t').replace('sum(n)', 'sum(real.n)')} AS k FROM real, (VALUES {_values(tenths)}) v(t) GROUP BY t),
a AS (SELECT gs.x AS g, cx, cy, coalesce(sum(coef * {_base('g.k', str(AT))}) FILTER (WHERE g.k < gs.x), 0) AS s, coalesce(max(abs(coef)) FILTER (WHERE g.k >= gs.x), 0) AS tail FROM g, (VALUES {_values(gs)}) gs(x) GROUP BY 1, 2, 3),
est AS (SELECT a.g, e, cx, cy, CASE WHEN e = 0 THEN round(s, 6) ELSE round(s + e * ({slack}) + 1e-9 + 5e-7, 6) END AS n FROM a, (VALUES {_values(f'{x}::DOUBLE' for x in factors)}) f(e)),
key AS (SELECT DISTINCT g, e, t, k FROM est, thr),
ed AS (SELECT g, e, t, cx, cy FROM est, thr WHERE n >= k), rd AS (SELECT t, cx, cy FROM real, thr WHERE n >= k),
ne AS (SELECT g, e, t, count(*) AS n FROM ed GROUP BY ALL), nr AS (SELECT t, count(*) AS n FROM rd GROUP BY ALL),
nb AS (SELECT g, e, t, count(*) AS n FROM ed JOIN rd USING (t, cx, cy) GROUP BY ALL),
ij AS (SELECT * FROM (VALUES (0), (1)) p(i), (VALUES (0), (1)) q(j)),
rb AS (SELECT g, e, t, cx - i AS bx, cy - j AS cb FROM est, thr, ij WHERE n < k AND cx >= i AND cy >= j GROUP BY ALL HAVING sum(n) >= max(k)),
nw AS (SELECT g, e, t, count(*) AS n FROM rb GROUP BY ALL),
rc AS (SELECT DISTINCT g, e, t, bx + i AS cx, cb + j AS cy FROM rb, ij),
fe AS (SELECT g, e, t, sum(n) AS n FROM (SELECT rc.*, real.n FROM rc JOIN real USING (cx, cy) ANTI JOIN ed ON ed.g = rc.g AND ed.e = rc.e AND ed.t = rc.t AND ed.cx = rc.cx AND ed.cy = rc.cy) GROUP BY ALL)"""


RATES = """SELECT key.g::INT AS g, key.e AS error_factor, key.t::INT AS tenths, round(CASE WHEN ne.n > 0 THEN 100.0::DOUBLE * (ne.n - coalesce(nb.n, 0)) / ne.n ELSE 0 END, 6) AS fp_rate,
  round(CASE WHEN nr.n > 0 THEN 100.0::DOUBLE * (nr.n - coalesce(nb.n, 0)) / nr.n ELSE 0 END, 6) AS fn_rate, coalesce(fe.n, 0)::BIGINT AS fetched, coalesce(nw.n, 0)::BIGINT AS windows
FROM key LEFT JOIN ne ON ne.g = key.g AND ne.e = key.e AND ne.t = key.t LEFT JOIN nr ON nr.t = key.t LEFT JOIN nb ON nb.g = key.g AND nb.e = key.e AND nb.t = key.t
LEFT JOIN fe ON fe.g = key.g AND fe.e = key.e AND fe.t = key.t LEFT JOIN nw ON nw.g = key.g AND nw.e = key.e AND nw.t = key.t"""
GS = (1, 2, 5, 10, 15, 20, 45, 90)


def _six(df):
    return df.withColumns({c: F.round(c, 6) for c in ("fp_rate", "fn_rate")})


@query(_with(M, T, SPEC, _rates(GS, (0,), (16, 20, 24))) + RATES)
def w_coef_sweep(spark, d):
    return _six(workloads.coef_sweep(spark, d))


@query(_with(M, T, SPEC, _rates(GS, (0, 0.25, 0.5, 0.75, 1), (20,))) + RATES)
def w_error_factor(spark, d):
    return _six(workloads.error_factor_sweep(spark, d))


@query()
def w_drift(spark, d):
    return workloads.drift_sweep(spark, d)


@query()
def w_drift_events(spark, d):
    return workloads.drift_events(spark, d)


@query()
def w_loss(spark, d):
    return workloads.loss_compare(spark, d)


@query()
def w_answer_rates(spark, d):
    return workloads.answer_rates(spark, d)


@query()
def w_pruning_measured(spark, d):
    return workloads.pruning_measured(spark, d)


@query()
def w_threshold_size_measured(spark, d):
    return workloads.threshold_size_measured(spark, d)


@query()
def w_size_measured(spark, d):
    return workloads.size_measured(spark, d)


@query()
def w_skew_measured(spark, d):
    return workloads.skew_measured(spark, d)


@query()
def w_upkeep_cost(spark, d):
    return workloads.upkeep_cost(spark, d)
