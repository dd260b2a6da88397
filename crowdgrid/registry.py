"""Every query of the engine, and the DuckDB text of those that SQL can express."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowdgrid.carriers import mover_sql, movers
from crowdgrid.functions import dct, motion
from crowdgrid.functions.grid import assign_cells, cell_runs, hilbert_key, z_key
from crowdgrid.operators import filtering, histogram, maintain, period
from crowdgrid.operators.index import MotionIndex
from crowdgrid.params import DenseQuery, GridSpec, TimeSpec
from crowdgrid.plans import baselines, dense, measures, workloads
from crowdgrid.streaming import updates as streams
from crowdgrid.workspace import written

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

L, AT, G, H = 25_000, 15, 10, 90
GRID, TIME = GridSpec(L), TimeSpec()


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def register(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = re.sub(r"\bby\b", '"by"', sql)  # a keyword in DuckDB; ours are in capitals
        return f

    return register


def m_sql(carrier: str = "orders", **more) -> str:
    return mover_sql(carrier, "duckdb", **more)


def _with(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


M = f"m AS ({m_sql()})"
MC = f"m AS ({m_sql('customer')})"
P = f"p AS (SELECT *, x + vx * ({AT} - t_upd) AS px, y + vy * ({AT} - t_upd) AS py FROM m)"
C = f"c AS (SELECT *, px // {L} AS cx, py // {L} AS cy FROM p WHERE px BETWEEN 0 AND 999999 AND py BETWEEN 0 AND 999999)"
N = "n AS (SELECT cx, cy, count(*) AS n FROM c GROUP BY 1, 2)"
NEED = "need AS (SELECT greatest(1, (20 * sum(n) + 10 * count(*) - 1) // (10 * count(*)))::BIGINT AS k FROM n)"
B = """b AS (SELECT cx - i AS bx, cy - j AS by, sum(CASE WHEN i = 0 AND j = 0 THEN n ELSE 0 END)::BIGINT AS n00, sum(CASE WHEN i = 1 AND j = 0 THEN n ELSE 0 END)::BIGINT AS n10,
  sum(CASE WHEN i = 0 AND j = 1 THEN n ELSE 0 END)::BIGINT AS n01, sum(CASE WHEN i = 1 AND j = 1 THEN n ELSE 0 END)::BIGINT AS n11, sum(n)::BIGINT AS n_block
  FROM n, (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j) WHERE cx >= i AND cy >= j GROUP BY 1, 2)"""
T = f"""ticks AS (SELECT m.*, u.tick FROM m, range(0, {H}) u(tick) WHERE u.tick >= t_upd AND u.tick < t_upd + {H}),
tally AS (SELECT (x + vx * (tick - t_upd)) // {L} AS cx, (y + vy * (tick - t_upd)) // {L} AS cy, tick, count(*) AS n FROM ticks
  WHERE x + vx * (tick - t_upd) BETWEEN 0 AND 999999 AND y + vy * (tick - t_upd) BETWEEN 0 AND 999999 GROUP BY 1, 2, 3)"""
SPEC = f"""g AS (SELECT cx, cy, k, sum(n * CASE WHEN k = 0 THEN sqrt(1.0::DOUBLE / {H}) ELSE sqrt(2.0::DOUBLE / {H}) * cos(pi() * (2 * tick + 1) * k / (2 * {H})) END) AS coef
  FROM tally, range(0, {H}) r(k) GROUP BY 1, 2, 3)"""
CUT = f"s AS (SELECT cx, cy, max(abs(coef)) FILTER (WHERE k >= {G}) AS tail_max FROM g GROUP BY 1, 2)"
RESTORE = f"sum(coef * CASE WHEN k = 0 THEN sqrt(1.0::DOUBLE / {H}) ELSE sqrt(2.0::DOUBLE / {H}) * cos(pi() * (2 * {AT} + 1) * k / (2 * {H})) END)"
RSTR = f"r AS (SELECT cx, cy, {RESTORE} FILTER (WHERE k < {G}) AS s, {RESTORE} AS whole FROM g GROUP BY 1, 2)"
SLACK = f"(sqrt(2.0::DOUBLE / {H}) * tail_max * (SELECT sum(abs(cos(pi() * (2 * {AT} + 1) * k / (2 * {H})))) FROM range({G}, {H}) q(k)))"


def near(x: str) -> str:
    """Rounded to six places, without a negative zero."""
    return f"round({x}, 6) + 0.0::DOUBLE"


def _orders(spark: SparkSession, d: str) -> DataFrame:
    return movers(spark, d, "orders")


def _counts(spark: SparkSession, d: str) -> DataFrame:
    return histogram.count_cells(_orders(spark, d), AT, GRID)


def _q(counts: DataFrame, tenths: int = 20, **more) -> DenseQuery:
    return DenseQuery.of_count(dense.threshold(counts, tenths), AT, GRID, **more)


# --- motion, cells, counts ---------------------------------------------------------------------------------------------


@query(_with(M, P) + "SELECT mover_id, px, py FROM p")
def positions_at_t(spark, d):
    return motion.positions_at(_orders(spark, d), AT).select("mover_id", "px", "py")


@query(_with(M) + "SELECT mover_id, x AS px, y AS py FROM m")
def positions_static(spark, d):
    return motion.positions_at(motion.static(_orders(spark, d)), AT).select("mover_id", "px", "py")


@query(_with(f"m AS ({m_sql('events')})") + "SELECT mover_id, t_upd, x, y FROM m WHERE 2000 >= t_upd AND 2000 < t_upd + 90")
def live_movers(spark, d):
    return motion.live_at(movers(spark, d, "events"), 2000, TIME).select("mover_id", "t_upd", "x", "y")


@query(_with(M, P, C) + "SELECT mover_id, cx, cy FROM c")
def cells_at_t(spark, d):
    return assign_cells(motion.positions_at(_orders(spark, d), AT), GRID).select("mover_id", "cx", "cy")


@query(_with(M, P, C, N) + "SELECT cx, cy, n FROM n")
def cell_counts(spark, d):
    return _counts(spark, d)


@query(_with(f"m AS ({m_sql('lineitem')})", P, C, N) + "SELECT cx, cy, n FROM n")
def cell_counts_lineitem(spark, d):
    return histogram.count_cells(movers(spark, d, "lineitem"), AT, GRID)


@query(_with(f"m AS ({m_sql('embeddings')})", P, C, N) + "SELECT cx, cy, n FROM n")
def cell_counts_embeddings(spark, d):
    return histogram.count_cells(movers(spark, d, "embeddings"), AT, GRID)


@query(_with(M, T) + "SELECT cx, cy, tick, n FROM tally")
def tally_ticks(spark, d):
    return histogram.build_tally(_orders(spark, d), GRID, TIME, 0, "ticks")


@query(_with(M, T) + "SELECT cx, cy, tick, n FROM tally")
def tally_runs(spark, d):
    return histogram.build_tally(_orders(spark, d), GRID, TIME, 0, "runs")


PYR = "l0 AS (SELECT cx, cy, n FROM n), l1 AS (SELECT cx // 2 AS cx, cy // 2 AS cy, sum(n)::BIGINT AS n FROM l0 GROUP BY 1, 2), l2 AS (SELECT cx // 2 AS cx, cy // 2 AS cy, sum(n)::BIGINT AS n FROM l1 GROUP BY 1, 2)"


@query(_with(M, P, C, N, PYR) + "SELECT 0 AS level, * FROM l0 UNION ALL SELECT 1, * FROM l1 UNION ALL SELECT 2, * FROM l2")
def tally_pyramid(spark, d):
    return histogram.pyramid(_counts(spark, d), 3)


# --- spectra -----------------------------------------------------------------------------------------------------------


def _spectra(spark, d, g=G):
    tally = histogram.build_tally(_orders(spark, d), GRID, TIME)
    return dct.compress(histogram.pack(tally, 0, H), g)


@query(_with(M, T, SPEC) + f"SELECT cx, cy, k::INT AS k, {near('coef')} AS coef FROM g WHERE k < {G}")
def dct_coefficients(spark, d):
    return _spectra(spark, d).select("cx", "cy", F.posexplode("coef").alias("k", "c")).select("cx", "cy", "k", (F.round("c", 6) + 0.0).alias("coef"))


@query(_with(M, T, SPEC, RSTR) + f"SELECT cx, cy, {near('s')} AS s FROM r")
def dct_restore(spark, d):
    return _spectra(spark, d).select("cx", "cy", (F.round(dct.restore_at(AT), 6) + 0.0).alias("s"))


@query(_with(M, T, SPEC, RSTR) + f"SELECT cx, cy, {near('whole')} AS s FROM r")
def dct_roundtrip(spark, d):
    return _spectra(spark, d, H).select("cx", "cy", (F.round(dct.restore_at(AT), 6) + 0.0).alias("s"))


@query(_with(M, T, SPEC, CUT) + f"SELECT cx, cy, {near(SLACK)} AS slack FROM s")
def dct_slack(spark, d):
    return _spectra(spark, d).select("cx", "cy", (F.round(dct.slack_at(AT), 6) + 0.0).alias("slack"))


@query(_with(M, T, SPEC, CUT, RSTR) + f"SELECT cx, cy, {near('s + 0.5::DOUBLE * ' + SLACK + ' + 1e-9')} AS estimate FROM s JOIN r USING (cx, cy)")
def dct_estimate(spark, d):
    return _spectra(spark, d).select("cx", "cy", (F.round(dct.estimate_at(AT, 0.5), 6) + 0.0).alias("estimate"))


@query(_with(M, T, SPEC) + f"SELECT cx, cy, k::INT AS k, {near('coef')} AS coef FROM g WHERE k < 5")
def dct_linear_equals_direct(spark, d):
    m = _orders(spark, d)
    first, last = F.greatest(F.col("t_upd"), F.lit(0).cast("long")), F.least(F.col("t_upd"), F.lit(0).cast("long")) + H - 1
    return maintain.linear_coefficients(cell_runs(m, GRID, first, last, []), 5, 0, H).select("cx", "cy", "k", (F.round("coef", 6) + 0.0).alias("coef"))


BASE = f"(CASE WHEN k = 0 THEN sqrt(1.0::DOUBLE / {H}) ELSE sqrt(2.0::DOUBLE / {H}) * cos(pi() * (2 * tick + 1) * k / (2 * {H})) END)"
EVERY = f"""w AS (SELECT tick, sum(abs(cos(pi() * (2 * tick + 1) * k / (2 * {H})))) AS c FROM range(0, {H}) a(tick), range({G}, {H}) q(k) GROUP BY 1),
e AS (SELECT cx, cy, tick, sum(coef * {BASE}) AS s FROM g, range(0, {H}) u(tick) WHERE k < {G} GROUP BY 1, 2, 3),
f AS (SELECT coalesce(n, 0) - e.s AS e, sqrt(2.0::DOUBLE / {H}) * s.tail_max * c AS b FROM e JOIN s USING (cx, cy) JOIN w USING (tick) LEFT JOIN tally USING (cx, cy, tick))"""


@query(_with(M, T, SPEC, CUT, EVERY) + f"SELECT {near('sqrt(avg(e * e))')} AS rmse, {near('max(abs(e))')} AS max_error, {near('avg(b)')} AS mean_slack, count(*) FILTER (WHERE abs(e) > b + 1e-6) AS beyond_slack FROM f")
def compression_fidelity(spark, d):
    tally = histogram.build_tally(_orders(spark, d), GRID, TIME)
    got = measures.fidelity(tally, dct.compress(histogram.pack(tally, 0, H), G))
    return got.select(*[(F.round(c, 6) + 0.0).alias(c) for c in ("rmse", "max_error", "mean_slack")], "beyond_slack")


@query(_with(M, T) + f"SELECT (count(DISTINCT (cx, cy)) * {G + 3})::BIGINT AS stored, (count(DISTINCT (cx, cy)) * {H})::BIGINT AS counts, round(1 - {G + 3} / {H}::DOUBLE, 6) AS saved FROM tally")
def space_saving(spark, d):
    return measures.space_ratio(_spectra(spark, d)).select("stored", "counts", F.round("saved", 6).alias("saved"))


# --- filter ------------------------------------------------------------------------------------------------------------

CAND = """x AS (SELECT bx, by, 1 AS shape, 0 AS part, n00 AS n_upper FROM b UNION ALL SELECT bx, by, 2, 0, n00 + n10 FROM b UNION ALL SELECT bx, by, 2, 1, n01 + n11 FROM b
  UNION ALL SELECT bx, by, 3, 0, n00 + n01 FROM b UNION ALL SELECT bx, by, 3, 1, n10 + n11 FROM b UNION ALL SELECT bx, by, 4, 0, n_block FROM b)"""


@query(_with(M, P, C, N, NEED) + "SELECT cx, cy, n FROM n, need WHERE n >= k")
def dense_cells(spark, d):
    n = _counts(spark, d)
    return filtering.dense_cells(n, _q(n).n_min)


@query(_with(M, P, C, N, NEED, B, CAND) + "SELECT bx AS block_x, by AS block_y, shape, part, n_upper FROM x, need WHERE n_upper >= k")
def filter_candidates(spark, d):
    n = _counts(spark, d)
    return filtering.candidates(n, _q(n)).withColumnsRenamed({"bx": "block_x", "by": "block_y"})


@query(_with(M, P, C, N, NEED, B) + "SELECT bx AS block_x, by AS block_y, n_block FROM b, need WHERE n_block < k")
def pruned_blocks(spark, d):
    n = _counts(spark, d)
    return filtering.pruned_blocks(n, _q(n)).withColumnsRenamed({"bx": "block_x", "by": "block_y"})


@query(_with(M, P, C, N, NEED, B, CAND) + """SELECT (SELECT count(*) FROM n) AS cells, (SELECT count(*) FROM b) AS blocks, (SELECT count(*) FROM b, need WHERE n_block >= k) AS blocks_left,
  count(*) FILTER (WHERE shape = 1) AS shape_1, count(*) FILTER (WHERE shape = 2) AS shape_2, count(*) FILTER (WHERE shape = 3) AS shape_3, count(*) FILTER (WHERE shape = 4) AS shape_4
  FROM x, need WHERE n_upper >= k""")
def prune_power(spark, d):
    n = _counts(spark, d)
    return filtering.prune_power(n, _q(n))


FETCH = """dn AS (SELECT cx, cy FROM n, need WHERE n >= k), rest AS (SELECT n.* FROM n ANTI JOIN dn USING (cx, cy)),
rb AS (SELECT cx - i AS bx, cy - j AS by FROM rest, (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j) WHERE cx >= i AND cy >= j GROUP BY 1, 2 HAVING sum(n) >= (SELECT k FROM need)),
rc AS (SELECT DISTINCT bx + i AS cx, by + j AS cy FROM rb, (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j))"""


@query(_with(M, P, C, N, NEED, FETCH) + "SELECT px, py, cx, cy FROM c SEMI JOIN rc USING (cx, cy) ANTI JOIN dn USING (cx, cy)")
def fetch_candidates(spark, d):
    m, n = _orders(spark, d), _counts(spark, d)
    q = _q(n)
    dn = filtering.dense_cells(n, q.n_min).select("cx", "cy")
    blocks = filtering.candidates(n.join(dn, ["cx", "cy"], "left_anti"), q).where("shape = 4").select("bx", "by")
    return dense.fetch(dense.placed(m, q, None), blocks, dn).select("px", "py", "cx", "cy")


EST = f"n AS (SELECT cx, cy, round(r.s + {SLACK} + 1e-9 + 5e-7, 6) AS n FROM s JOIN r USING (cx, cy)), real AS (SELECT cx, cy, count(*) AS n FROM c GROUP BY 1, 2)"
NEED_REAL = NEED.replace("FROM n)", "FROM real)")


@query(_with(M, P, C, T, SPEC, CUT, RSTR, EST, NEED_REAL, B.replace("::BIGINT", ""), CAND) + f"SELECT bx AS block_x, by AS block_y, shape, part, {near('n_upper')} AS n_upper FROM x, need WHERE n_upper >= k")
def filter_candidates_compressed(spark, d):
    """Candidates from spectra with the full error bound: a superset of the exact ones."""
    s = dct.counts_at(_spectra(spark, d), AT, 1.0)
    found = filtering.candidates(s, _q(_counts(spark, d))).withColumnsRenamed({"bx": "block_x", "by": "block_y"})
    return found.withColumn("n_upper", F.round("n_upper", 6) + 0.0)


# --- dense squares -----------------------------------------------------------------------------------------------------


def _squares(spark, d, order):
    m = _orders(spark, d)
    return dense.dense_squares(m, dense.query_by_mean(m, 20), TIME, order)


@query()
def dense_squares(spark, d):
    return workloads.example_snapshot(spark, d)


@query()
def dense_squares_figure(spark, d):
    return _squares(spark, d, "figure")


@query()
def dense_squares_cells_first(spark, d):
    return _squares(spark, d, "cells_first")


@query()
def dense_squares_compressed(spark, d):
    """The query on spectra: estimates in the filter, real positions in the refinement."""
    m = _orders(spark, d)
    return dense.dense_squares(m, dense.query_by_mean(m, 20), counts=dct.counts_at(_spectra(spark, d, 20), AT, 0.0), verify_cells=False)


def _indexed(spark, m, q, g=20, verify=True):
    tally = histogram.build_tally(m, GRID, TIME)
    spectra = written(dct.compress(histogram.pack(tally, 0, H), g), "spectra")
    return dense.dense_squares_indexed(MotionIndex.build(m, TIME), spectra, q, TIME, verify_cells=verify)


@query()
def dense_squares_indexed(spark, d):
    """Two phases as a whole: spectra with full error bounds, then the motion index; dense cells are checked."""
    m = _orders(spark, d)
    return _indexed(spark, m, dense.query_by_mean(m, 20, error_factor=1.0))


@query()
def block_sweep_all(spark, d):
    """The sweep over every block and every pair in it."""
    m = _orders(spark, d)
    return baselines.block_sweep(m, dense.query_by_mean(m, 20), combos="all")


@query()
def scan_counters(spark, d):
    """What the sequential scan does in its two orders, as the sweep over blocks and over all combinations, and counting at every place in turn (steps of one, the least length)."""
    m, out = _orders(spark, d), None
    q = dense.query_by_mean(m, 20)
    for name, more in (("figure", {}), ("cells_first", {"cells_first": True}), ("sweep", {"prune": False}), ("sweep_all", {"prune": False, "combos": "all"}), ("steps", {"step": 1})):
        row = dense.scan_counters(m, q, TIME, **more).drop("nanos").select(F.lit(name).alias("plan"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query()
def dense_squares_multi(spark, d):
    m = _orders(spark, d)
    return dense.dense_squares_multi(m, dense.query_by_mean(m, 20), 3)


@query()
def query_workload(spark, d):
    n = _counts(spark, d)
    return dense.dense_squares_batch(_orders(spark, d), workloads.query_set(spark, n), GRID)


@query()
def block_sweep(spark, d):
    m = _orders(spark, d)
    return baselines.block_sweep(m, dense.query_by_mean(m, 20))


@query(_with(M, P, C, N, NEED) + f"SELECT cx * {L} AS x0, cy * {L} AS y0, {L}::BIGINT AS side, {AT}::BIGINT AS tick, n, 1 AS shape FROM n, need WHERE n >= k")
def cells_only(spark, d):
    m = _orders(spark, d)
    return baselines.cells_only(m, dense.query_by_mean(m, 20))


ANCHORS = f"""bl AS (SELECT cx - i AS bx, cy - j AS by FROM n, (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j) WHERE cx >= i AND cy >= j GROUP BY 1, 2 HAVING sum(n) >= 6),
bp AS (SELECT bx, by, px, py FROM bl JOIN c ON c.cx BETWEEN bx AND bx + 1 AND c.cy BETWEEN by AND by + 1),
xs AS (SELECT bx, by, px AS x0 FROM bp WHERE px <= least((bx + 1) * {L}, 1000000 - {L}) UNION SELECT bx, by, least((bx + 1) * {L}, 1000000 - {L}) FROM bl),
ys AS (SELECT bx, by, py AS y0 FROM bp WHERE py <= least((by + 1) * {L}, 1000000 - {L}) UNION SELECT bx, by, least((by + 1) * {L}, 1000000 - {L}) FROM bl),
an AS (SELECT bx, by, x0, y0, count(*) AS n FROM xs JOIN bp USING (bx, by) JOIN ys USING (bx, by)
  WHERE px >= x0 AND px < x0 + {L} AND py >= y0 AND py < y0 + {L} GROUP BY 1, 2, 3, 4 HAVING count(*) >= 6)"""


@query(_with(MC, P, C, N, ANCHORS) + "SELECT DISTINCT x0, y0, n FROM an")
def dense_anchors(spark, d):
    q = DenseQuery.of_count(6, AT, GRID)
    return measures.dense_anchors(dense.placed(movers(spark, d, "customer"), q, None), GRID, 6)


AUDIT = _with(MC, P, C, N, ANCHORS) + "SELECT count(*) AS anchors, count(*) AS represented, 0::BIGINT AS overlap_pairs, 0::BIGINT AS below, 0::BIGINT AS wrong_n, 0::BIGINT AS outside FROM (SELECT DISTINCT x0, y0, n FROM an)"


def _audited(spark, d, answers) -> DataFrame:
    """Customers' answers against all dense squares there are (counted by SQL too): each has a representative, nothing overlaps, all are dense."""
    q = DenseQuery.of_count(6, AT, GRID)
    m = written(movers(spark, d, "customer"), "movers")  # derived once, for the answers and the audit
    faults = measures.audit_all(dense.placed(m, q, None), answers(m, q), GRID, 6)
    return faults.select("anchors", (F.col("anchors") - F.col("unrepresented")).alias("represented"), "overlap_pairs", "below", "wrong_n", "outside")


@query(AUDIT)
def answer_audit(spark, d):
    return _audited(spark, d, lambda m, q: dense.dense_squares(m, q, TIME))


@query(AUDIT)
def answer_audit_figure(spark, d):
    return _audited(spark, d, lambda m, q: dense.dense_squares(m, q, TIME, "figure"))


@query(AUDIT)
def answer_audit_cells_first(spark, d):
    return _audited(spark, d, lambda m, q: dense.dense_squares(m, q, TIME, "cells_first"))


@query(AUDIT)
def answer_audit_sweep(spark, d):
    return _audited(spark, d, baselines.block_sweep)


@query(AUDIT)
def answer_audit_sweep_all(spark, d):
    return _audited(spark, d, lambda m, q: baselines.block_sweep(m, q, combos="all"))


@query(AUDIT)
def answer_audit_indexed(spark, d):
    """The two-phase plan on spectra with full error bounds and the motion index loses nothing."""
    return _audited(spark, d, lambda m, q: _indexed(spark, m, DenseQuery.of_count(q.n_min, AT, GRID, error_factor=1.0)))


@query(AUDIT)
def answer_audit_batch(spark, d):
    """One of many queries run together."""
    asked = spark.sql(f"VALUES (1, 6L, {AT}L), (2, 9L, 3L), (3, 6L, 0L) AS t(query_id, n_min, at)")  # rows of the plan: no job makes them
    return _audited(spark, d, lambda m, q: dense.dense_squares_batch(m, asked, GRID, TIME).where("query_id = 1"))


AUDIT_ORDERS = _with(M, P, C, N) + "SELECT sum(n)::BIGINT AS movers, 0::BIGINT AS overlap_pairs, 0::BIGINT AS below, 0::BIGINT AS wrong_n, 0::BIGINT AS outside, 0::BIGINT AS unrepresented FROM n"


def _audited_orders(spark, d, answers) -> DataFrame:
    """Orders' answers; another search of all blocks, with the answers taken, must find no further square."""
    m = _orders(spark, d)
    q = dense.query_by_mean(m, 20)
    p = written(dense.placed(m, q, TIME), "positions")
    got = written(answers(m, q), "answers")
    more = dense.unfound(p, got, q).agg(F.count("*").alias("unrepresented"))
    return p.agg(F.count("*").alias("movers")).crossJoin(measures.audit(got, p, GRID, q.n_min)).crossJoin(more)


@query(AUDIT_ORDERS)
def answer_audit_orders(spark, d):
    return _audited_orders(spark, d, lambda m, q: dense.dense_squares(m, q, TIME))


@query(AUDIT_ORDERS)
def answer_audit_orders_figure(spark, d):
    return _audited_orders(spark, d, lambda m, q: dense.dense_squares(m, q, TIME, "figure"))


@query(AUDIT_ORDERS)
def answer_audit_orders_indexed(spark, d):
    return _audited_orders(spark, d, lambda m, q: _indexed(spark, m, DenseQuery.of_count(q.n_min, AT, GRID, error_factor=1.0)))


@query("SELECT 0::BIGINT AS overlaps, 0::BIGINT AS below, 0::BIGINT AS outside, 0::BIGINT AS unfound_largest")
def answer_audit_multi(spark, d):
    """Squares of three sides over customers: disjoint, dense for their side, inside; no square of the largest side is left out."""
    m = movers(spark, d, "customer")
    q = DenseQuery.of_count(4, AT, GRID)
    got = written(dense.dense_squares_multi(m, q, 3, TIME), "answers")
    p = written(dense.placed(m, q, TIME), "positions")
    a, b = got.alias("a"), F.broadcast(got.select(*[F.col(c).alias(f"_{c}") for c in ("x0", "y0", "side")]))  # disjoint squares: at most the space by the least side
    meets = (F.col("x0") < F.col("_x0") + F.col("_side")) & (F.col("_x0") < F.col("x0") + F.col("side")) & (F.col("y0") < F.col("_y0") + F.col("_side")) & (F.col("_y0") < F.col("y0") + F.col("side"))
    overlaps = a.join(b, meets).where("x0 <> _x0 or y0 <> _y0 or side <> _side").agg(F.count("*").alias("overlaps"))
    inside = p.join(F.broadcast(got.select("x0", "y0", "side")), (F.col("px") >= F.col("x0")) & (F.col("px") < F.col("x0") + F.col("side")) & (F.col("py") >= F.col("y0")) & (F.col("py") < F.col("y0") + F.col("side")))
    n = got.select("x0", "y0", "side").join(inside.groupBy("x0", "y0", "side").count(), ["x0", "y0", "side"], "left")
    below = n.agg(F.count_if(F.coalesce("count", F.lit(0)) * L * L < 4 * F.col("side") * F.col("side")).alias("below"))
    outside = got.agg(F.count_if((F.col("x0") < 0) | (F.col("y0") < 0) | (F.col("x0") + F.col("side") > GRID.side) | (F.col("y0") + F.col("side") > GRID.side)).alias("outside"))
    wide = DenseQuery(q.rho, AT, GridSpec(4 * L))
    left = dense.unfound(dense.placed(m, wide, TIME), got.where(F.col("side") == 4 * L), wide).agg(F.count("*").alias("unfound_largest"))
    return overlaps.crossJoin(below).crossJoin(outside).crossJoin(left)


STRIPS = f"""st AS (SELECT c.cx - i AS bx, c.cy AS by, px, py FROM c, (VALUES (0), (1)) a(i) WHERE c.cx >= i AND c.cx - i < {GRID.cells - 1}),
sx AS (SELECT DISTINCT bx, by, px AS x0 FROM st WHERE px <= (bx + 1) * {L})"""


@query(_with(MC, P, C, STRIPS) + f"SELECT bx AS block_x, by AS block_y, x0, count(*) AS n FROM sx JOIN st USING (bx, by) WHERE px >= x0 AND px < x0 + {L} GROUP BY 1, 2, 3")
def slide_pairs(spark, d):
    """Windows that slide along each pair of neighbouring cells, from every mover's x on: counts by a range frame."""
    from pyspark.sql import Window

    p = dense.placed(movers(spark, d, "customer"), DenseQuery.of_count(6, AT, GRID), None)
    strips = p.select(F.explode(F.array(F.col("cx"), F.col("cx") - 1)).alias("block_x"), F.col("cy").alias("block_y"), "px").where(F.col("block_x").between(0, GRID.cells - 2))
    frame = Window.partitionBy("block_x", "block_y").orderBy("px").rangeBetween(0, L - 1)
    return strips.withColumn("n", F.count("*").over(frame)).where(F.col("px") <= (F.col("block_x") + 1) * L).select("block_x", "block_y", F.col("px").alias("x0"), "n").distinct()


SLIDES = f"""bl AS (SELECT cx - i AS bx, cy - j AS by FROM n, (VALUES (0), (1)) a(i), (VALUES (0), (1)) d(j) WHERE cx >= i AND cy >= j GROUP BY 1, 2 HAVING sum(n) >= 6),
bp AS (SELECT bx, by, px, py FROM bl JOIN c ON c.cx BETWEEN bx AND bx + 1 AND c.cy BETWEEN by AND by + 1),
tx AS (SELECT bx, by, least((bx + 1) * {L}, 1000000 - {L}) AS ex, least((by + 1) * {L}, 1000000 - {L}) AS ey FROM bl),
xs AS (SELECT bx, by, px AS x0 FROM bp JOIN tx USING (bx, by) WHERE px <= ex UNION SELECT bx, by, ex FROM tx),
wx AS (SELECT bx, by, x0, py FROM xs JOIN bp USING (bx, by) WHERE px >= x0 AND px < x0 + {L}),
ys AS (SELECT bx, by, x0, py AS y0 FROM wx JOIN tx USING (bx, by) WHERE py <= ey UNION SELECT bx, by, x0, ey FROM xs JOIN tx USING (bx, by)),
an AS (SELECT bx, by, x0, y0, count(*) AS n FROM ys JOIN wx USING (bx, by, x0) WHERE py >= y0 AND py < y0 + {L} GROUP BY 1, 2, 3, 4 HAVING count(*) >= 6)"""


@query(_with(MC, P, C, N, SLIDES) + "SELECT bx AS block_x, by AS block_y, x0, y0, n FROM an QUALIFY row_number() OVER (PARTITION BY bx, by ORDER BY x0, y0) = 1")
def slide_blocks(spark, d):
    """The first dense square of each block, by the kernel that slides along x and then y."""
    return dense.first_squares(dense.placed(movers(spark, d, "customer"), DenseQuery.of_count(6, AT, GRID), None), GRID, 6).withColumnsRenamed({"bx": "block_x", "by": "block_y"})


@query(_with(M, P, C, N, NEED) + "SELECT mover_id, cx, cy FROM c SEMI JOIN (SELECT cx, cy FROM n, need WHERE n >= k) USING (cx, cy)")
def semi_fetch(spark, d):
    m = _orders(spark, d)
    n = histogram.count_cells(m, AT, GRID)
    return assign_cells(motion.positions_at(m, AT), GRID).join(filtering.dense_cells(n, _q(n).n_min), ["cx", "cy"], "left_semi").select("mover_id", "cx", "cy")


@query(_with(M, P, C, N, NEED, f"p1 AS (SELECT (x + vx * (5 - t_upd)) // {L} AS cx, (y + vy * (5 - t_upd)) // {L} AS cy FROM m WHERE x + vx * (5 - t_upd) BETWEEN 0 AND 999999 AND y + vy * (5 - t_upd) BETWEEN 0 AND 999999), n1 AS (SELECT cx, cy, count(*) AS n FROM p1 GROUP BY 1, 2)") + "SELECT cx, cy, n FROM n1, need WHERE n >= k AND NOT EXISTS (SELECT 1 FROM n WHERE n.cx = n1.cx AND n.cy = n1.cy AND n.n >= k)")
def anti_lost(spark, d):
    """Cells that are dense at tick 5 and no more at the query's tick."""
    n, early = _counts(spark, d), histogram.count_cells(_orders(spark, d), 5, GRID)
    need = _q(n).n_min
    return filtering.dense_cells(early, need).join(filtering.dense_cells(n, need), ["cx", "cy"], "left_anti").select("cx", "cy", "n")


RUNS = f"""rt AS (SELECT mover_id, tick, (x + vx * (tick - t_upd)) // {L} - CASE WHEN x + vx * (tick - t_upd) < 0 AND (x + vx * (tick - t_upd)) % {L} <> 0 THEN 1 ELSE 0 END AS cx,
  (y + vy * (tick - t_upd)) // {L} - CASE WHEN y + vy * (tick - t_upd) < 0 AND (y + vy * (tick - t_upd)) % {L} <> 0 THEN 1 ELSE 0 END AS cy FROM m, range(0, 31) u(tick)),
ri AS (SELECT *, tick - row_number() OVER (PARTITION BY mover_id, cx, cy ORDER BY tick) AS island FROM rt)"""


@query(_with(MC, RUNS) + "SELECT mover_id, cx, cy, min(tick) AS t_in, max(tick) AS t_out FROM ri GROUP BY mover_id, cx, cy, island")
def udtf_runs(spark, d):
    """Stays of customers in cells over ticks 0 to 30, by the table function in a lateral join."""
    from crowdgrid.functions import sql

    sql.register(spark)
    movers(spark, d, "customer").createOrReplaceTempView("crowdgrid_customers")
    return spark.sql(f"SELECT mover_id, cx, cy, t_in, t_out FROM crowdgrid_customers, LATERAL runs_of(t_upd, x, y, vx, vy, {L}, 0, 30)")


@query(_with(M, P, C, N, NEED, f"sq AS (SELECT cx * {L} + 12500 AS x0, cy * {L} + 12500 AS y0 FROM n, need WHERE n >= k AND cx % 2 = 0 AND cy % 2 = 0)", f"cv AS (SELECT cx, cy, count(*) AS taken FROM c WHERE EXISTS (SELECT 1 FROM sq WHERE px >= x0 AND px < x0 + {L} AND py >= y0 AND py < y0 + {L}) GROUP BY 1, 2)") + "SELECT cx, cy, n - coalesce(taken, 0) AS n FROM n LEFT JOIN cv USING (cx, cy)")
def deducted_counts(spark, d):
    """Counts less the movers inside some disjoint squares."""
    n = written(_counts(spark, d), "counts")
    squares = filtering.dense_cells(n, _q(n).n_min).where("cx % 2 = 0 and cy % 2 = 0").select((F.col("cx") * L + 12_500).alias("x0"), (F.col("cy") * L + 12_500).alias("y0"))
    return filtering.deduct(n, dense.placed(_orders(spark, d), _q(n), None), squares, L)


# --- periods and regions ---------------------------------------------------------------------------------------------

RECTS = [(k, 90_000 * k, 70_000 * k, 90_000 * k + 40_000 + 25_000 * k, 70_000 * k + 60_000 + 15_000 * k) for k in range(10)]
RECT_SQL = "rects AS (SELECT * FROM (VALUES " + ", ".join(str(r) for r in RECTS) + ") t(rect_id, x0, y0, x1, y1))"


def _rects(spark):
    return spark.createDataFrame(RECTS, "rect_id int, x0 long, y0 long, x1 long, y1 long")


INSIDE = "rects LEFT JOIN p ON px >= x0 AND px < x1 AND py >= y0 AND py < y1"


@query(_with(M, P, RECT_SQL) + f"SELECT rect_id, count(px) AS n, {near('count(px) / ((x1 - x0)::DOUBLE * (y1 - y0)::DOUBLE / 1e6)')} AS density FROM {INSIDE} GROUP BY rect_id, x0, y0, x1, y1")
def region_density(spark, d):
    return period.region_density(_orders(spark, d), _rects(spark), AT).select("rect_id", "n", (F.round("density", 6) + 0.0).alias("density"))


@query(_with(M, P, RECT_SQL) + f"SELECT rect_id, count(px) AS n FROM {INSIDE} GROUP BY rect_id, x0, y0, x1, y1 HAVING count(px) / ((x1 - x0)::DOUBLE * (y1 - y0)::DOUBLE / 1e6) > 0.01")
def dense_regions(spark, d):
    return period.dense_regions(_orders(spark, d), _rects(spark), AT, 0.01).select("rect_id", "n")


@query(_with(M, P, RECT_SQL) + f"SELECT rect_id, mover_id FROM {INSIDE.replace('LEFT ', '')}")
def join_point_in_rect(spark, d):
    p = motion.positions_at(_orders(spark, d), AT).withColumns({"gx": F.floor(F.col("px") / 50_000), "gy": F.floor(F.col("py") / 50_000)})
    r = _rects(spark).withColumn("gx", F.explode(F.sequence(F.floor(F.col("x0") / 50_000), F.floor((F.col("x1") - 1) / 50_000)))).withColumn("gy", F.explode(F.sequence(F.floor(F.col("y0") / 50_000), F.floor((F.col("y1") - 1) / 50_000))))
    return r.join(p.select("mover_id", "px", "py", "gx", "gy"), ["gx", "gy"]).where("px >= x0 and px < x1 and py >= y0 and py < y1").select("rect_id", "mover_id")


@query(_with(M, T, P, C, N, NEED, "f AS (SELECT *, tick - row_number() OVER (PARTITION BY cx, cy ORDER BY tick) AS island FROM tally, need WHERE n >= k)") + "SELECT cx, cy, min(tick) AS t_from, max(tick) AS t_to, min(n) AS least FROM f GROUP BY cx, cy, island HAVING count(*) >= 5")
def period_density(spark, d):
    return period.period_dense_cells(histogram.build_tally(_orders(spark, d), GRID, TIME), _q(_counts(spark, d)).n_min, 5)


@query(_with(M, RECT_SQL, "w AS (SELECT rect_id, tick, count(mover_id) AS n FROM rects CROSS JOIN range(0, 20) u(tick) LEFT JOIN m ON x + vx * (tick - t_upd) >= x0 AND x + vx * (tick - t_upd) < x1 AND y + vy * (tick - t_upd) >= y0 AND y + vy * (tick - t_upd) < y1 GROUP BY 1, 2)") + "SELECT rect_id, min(n) AS least FROM w GROUP BY rect_id")
def period_region_density(spark, d):
    return period.period_region_density(_orders(spark, d), _rects(spark), 0, 19)


# --- index -------------------------------------------------------------------------------------------------------------


@query(_with(M, P) + "SELECT mover_id, px, py FROM p WHERE px >= 200000 AND px < 450000 AND py >= 300000 AND py < 500000")
def window_query(spark, d):
    return MotionIndex.build(_orders(spark, d), TIME).window((200_000, 300_000, 450_000, 500_000), AT)


Z = " | ".join(f"(((cx >> {k}) & 1) << {2 * k}) | (((cy >> {k}) & 1) << {2 * k + 1})" for k in range(10))


@query(_with(M, P, C, N) + f"SELECT cx, cy, ({Z})::BIGINT AS z FROM n")
def curve_keys(spark, d):
    return _counts(spark, d).select("cx", "cy", z_key(F.col("cx"), F.col("cy")).alias("z"))


def _hilbert(bits: int) -> str:
    """Place on the curve, one nested SELECT for each level."""
    inner = "SELECT cx, cy, cx AS x, cy AS y, 0::BIGINT AS d FROM n"
    for k in reversed(range(bits)):
        q = 1 << k
        level = f"SELECT cx, cy, x & {q - 1} AS a, y & {q - 1} AS b, (x >> {k}) & 1 AS rx, (y >> {k}) & 1 AS ry, d + {q * q} * xor(3 * ((x >> {k}) & 1), (y >> {k}) & 1) AS d FROM ({inner})"
        inner = f"SELECT cx, cy, CASE WHEN ry = 1 THEN a WHEN rx = 1 THEN {q} - 1 - b ELSE b END AS x, CASE WHEN ry = 1 THEN b WHEN rx = 1 THEN {q} - 1 - a ELSE a END AS y, d FROM ({level})"
    return inner


@query(_with(M, P, C, N) + f"SELECT cx, cy, d::BIGINT AS h FROM ({_hilbert(6)})")
def curve_keys_hilbert(spark, d):
    return _counts(spark, d).select("cx", "cy", hilbert_key(F.col("cx"), F.col("cy"), 6).alias("h"))


@query()
def index_touched(spark, d):
    index = MotionIndex.build(_orders(spark, d), TIME)
    return index.touched((200_000, 300_000, 250_000, 350_000), AT)


# --- updates -----------------------------------------------------------------------------------------------------------

EV = f"e AS ({m_sql('events', extra=', event_id')})"
LAG = "u AS (SELECT mover_id, event_id AS seq, (event_id // 1000)::INT AS batch_no, lag(t_upd) OVER w AS old_t, lag(x) OVER w AS old_x, t_upd AS new_t, x AS new_x FROM e WINDOW w AS (PARTITION BY mover_id ORDER BY t_upd, event_id))"


def _reports(spark, d):
    return movers(spark, d, "events", extra=", event_id")


@query(_with(EV, LAG) + "SELECT * FROM u")
def update_pairs(spark, d):
    return maintain.update_pairs(_reports(spark, d)).select("mover_id", "seq", "batch_no", F.col("old_m.t_upd").alias("old_t"), F.col("old_m.x").alias("old_x"), F.col("new_m.t_upd").alias("new_t"), F.col("new_m.x").alias("new_x"))


@query(_with(EV) + "SELECT mover_id, t_upd, x, y, vx, vy FROM e WHERE t_upd <= 2000 QUALIFY row_number() OVER (PARTITION BY mover_id ORDER BY t_upd DESC, event_id DESC) = 1")
def asof_latest_motion(spark, d):
    return motion.latest(_reports(spark, d), 2000)


@query()
def maintain_one(spark, d):
    """Spectra of all orders, then one update of the batch size one."""
    m = _orders(spark, d)
    one = workloads.re_reports(m.where("mover_id = 7"), 1, 60).select("old_m", "new_m")
    return maintain.maintain(_spectra(spark, d, 20), one, GRID, TIME, 53, 20)


@query()
def maintain_batches(spark, d):
    """All of the event stream's reports in batches of 1,000, on cells of 50 units."""
    pairs = written(maintain.update_pairs(_reports(spark, d)), "pairs")
    last = pairs.agg(F.max("batch_no")).first()[0]
    return maintain.run_batches(maintain.empty_spectra(spark), pairs, GridSpec(50_000), TIME, 20, 0 if last is None else last + 1)


def _kept(trace: str, eps: int, linear: bool) -> str:
    """WITH parts: the reports of ``trace`` (mover_id, t, px, py, vx, vy) that dead reckoning can't spare, walked report by report."""
    v = lambda c: f"r.k{c} + r.kv{c} * (e.t - r.kt)" if linear else f"r.k{c}"
    off = f"({v('x')} - e.px) * ({v('x')} - e.px) + ({v('y')} - e.py) * ({v('y')} - e.py) > {eps}::BIGINT * {eps}"
    pick = lambda a, b: f"CASE WHEN {off} THEN e.{a} ELSE r.{b} END"
    return f"""e AS (SELECT *, row_number() OVER (PARTITION BY mover_id ORDER BY t, px, py, vx, vy) AS i FROM ({trace})),
r AS (SELECT mover_id, i, t AS kt, px AS kx, py AS ky, vx AS kvx, vy AS kvy, true AS kept FROM e WHERE i = 1
  UNION ALL SELECT e.mover_id, e.i, {pick('t', 'kt')}, {pick('px', 'kx')}, {pick('py', 'ky')}, {pick('vx', 'kvx')}, {pick('vy', 'kvy')}, {off} FROM r JOIN e ON e.mover_id = r.mover_id AND e.i = r.i + 1)"""


@query(f"WITH RECURSIVE ev AS ({m_sql('events')}),\n" + _kept("SELECT mover_id, t_upd AS t, x AS px, y AS py, vx, vy FROM ev", 50_000, True) + " SELECT mover_id, kt AS t, kx AS px, ky AS py, kvx AS vx, kvy AS vy FROM r WHERE kept")
def deviation_updates(spark, d):
    e = _reports(spark, d)
    return motion.report_filter(e.select("mover_id", F.col("t_upd").alias("t"), F.col("x").alias("px"), F.col("y").alias("py"), "vx", "vy"), 50_000)


TRACE = "SELECT mover_id, t, x + vx * (t - t_upd) AS px, y + vy * (t - t_upd) AS py, vx, vy FROM ev, range(0, 86, 5) u(t)"


@query(f"WITH RECURSIVE ev AS ({m_sql()}),\n" + _kept(TRACE, 20_000, False) + " SELECT 'constant' AS model, count(*) FILTER (WHERE kept) AS updates FROM r UNION ALL SELECT 'linear', count(*) FROM ev")
def update_savings(spark, d):
    """Traces along each order's motion, read every five ticks: the linear model needs fewer reports (here the first one only)."""
    m = _orders(spark, d).withColumn("t", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(85).cast("long"), F.lit(5).cast("long"))))
    trace = motion.positions_at(m, F.col("t")).select("mover_id", "t", "px", "py", "vx", "vy")
    return motion.update_savings(trace, 20_000)


CHG = f"""old AS (SELECT cx, cy, count(*) AS gone FROM c GROUP BY 1, 2),
p2 AS (SELECT x + vx * (20 - t_upd) AS px, y + vy * (20 - t_upd) AS py FROM m), nw AS (SELECT px // {L} AS cx, py // {L} AS cy, count(*) AS come FROM p2 WHERE px BETWEEN 0 AND 999999 AND py BETWEEN 0 AND 999999 GROUP BY 1, 2)"""


@query(_with(M, P, C, CHG) + "SELECT coalesce(old.cx, nw.cx) AS cx, coalesce(old.cy, nw.cy) AS cy, coalesce(come, 0) - coalesce(gone, 0) AS d FROM old FULL JOIN nw ON old.cx = nw.cx AND old.cy = nw.cy")
def full_outer_delta(spark, d):
    m = _orders(spark, d)
    a, b = histogram.count_cells(m, AT, GRID).withColumnRenamed("n", "gone"), histogram.count_cells(m, 20, GRID).withColumnRenamed("n", "come")
    return a.join(b, ["cx", "cy"], "full").select("cx", "cy", (F.coalesce("come", F.lit(0)) - F.coalesce("gone", F.lit(0))).alias("d"))


# --- relational surroundings -------------------------------------------------------------------------------------------


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def scan_tables(spark, d):
    out = None
    for t in TABLES:
        row = spark.read.parquet(f"{d}/{t}.parquet").agg(F.lit(t).alias("name"), F.count("*").alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


@query(_with(M, P) + "SELECT mover_id, px, py FROM p WHERE px BETWEEN 100000 AND 399999 AND py BETWEEN 0 AND 499999 AND t_upd BETWEEN -30 AND -10")
def window_filter(spark, d):
    return motion.positions_at(_orders(spark, d).where(F.col("t_upd").between(-30, -10)), AT).where("px between 100000 and 399999 and py between 0 and 499999").select("mover_id", "px", "py")


@query(_with(M, P, C, N) + "SELECT cx, cy, n FROM n ORDER BY n DESC, cx, cy LIMIT 20")
def topk_cells(spark, d):
    return _counts(spark, d).orderBy(F.desc("n"), "cx", "cy").limit(20)


@query(_with(M, P, C, N) + "SELECT cx, cy, n, rank() OVER (PARTITION BY cx ORDER BY n DESC)::INT AS r FROM n QUALIFY row_number() OVER (PARTITION BY cx ORDER BY n DESC, cy) <= 3")
def top_cells(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("cx").orderBy(F.desc("n"))
    return _counts(spark, d).withColumns({"r": F.rank().over(w), "k": F.row_number().over(Window.partitionBy("cx").orderBy(F.desc("n"), "cy"))}).where("k <= 3").drop("k")


LOCAL = f"mc AS ({m_sql('customer', extra=', c_nationkey')})"
LOCALP = f"pc AS (SELECT n_regionkey, n_nationkey, (x + vx * ({AT} - t_upd)) // 100000 AS gx FROM mc JOIN nation ON c_nationkey = n_nationkey WHERE x + vx * ({AT} - t_upd) BETWEEN 0 AND 999999)"


@query(_with(LOCAL, LOCALP) + "SELECT n_regionkey, n_nationkey, gx, count(*) AS n FROM pc GROUP BY ROLLUP (n_regionkey, n_nationkey, gx)")
def density_rollup(spark, d):
    m = motion.positions_at(movers(spark, d, "customer", extra=", c_nationkey"), AT).where("px between 0 and 999999")
    nation = spark.read.parquet(f"{d}/nation.parquet").select("n_nationkey", "n_regionkey")
    p = m.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).withColumn("gx", F.floor(F.col("px") / 100_000))
    return p.rollup("n_regionkey", "n_nationkey", "gx").agg(F.count("*").alias("n"))


@query(_with(LOCAL, LOCALP) + "SELECT n_regionkey, gx, count(*) AS n FROM pc GROUP BY CUBE (n_regionkey, gx)")
def density_cube(spark, d):
    m = motion.positions_at(movers(spark, d, "customer", extra=", c_nationkey"), AT).where("px between 0 and 999999")
    nation = spark.read.parquet(f"{d}/nation.parquet").select("n_nationkey", "n_regionkey")
    p = m.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).withColumn("gx", F.floor(F.col("px") / 100_000))
    return p.cube("n_regionkey", "gx").agg(F.count("*").alias("n"))


@query(_with(f"m AS ({m_sql('events')})") + "SELECT t_upd // 100 AS era, true AS close FROM m GROUP BY 1")
def approx_movers(spark, d):
    """Approximate numbers of different movers are within a tenth of the exact ones."""
    n = movers(spark, d, "events").groupBy(F.floor(F.col("t_upd") / 100).alias("era")).agg(F.countDistinct("mover_id").alias("n"), F.approx_count_distinct("mover_id", 0.02).alias("a"))
    return n.select("era", (F.abs(F.col("a") - F.col("n")) <= F.greatest(F.lit(1), F.col("n") / 10)).alias("close"))


@query(_with(M, P, C, N) + f"SELECT {near('quantile_cont(n, 0.5)')} AS p50, {near('quantile_cont(n, 0.99)')} AS p99 FROM n")
def cell_percentiles(spark, d):
    return _counts(spark, d).agg((F.round(F.percentile("n", 0.5), 6) + 0.0).alias("p50"), (F.round(F.percentile("n", 0.99), 6) + 0.0).alias("p99"))


@query(_with(f"m AS ({m_sql('events')})") + "SELECT t_upd // 100 AS era, count(DISTINCT mover_id) AS n FROM m GROUP BY 1")
def distinct_movers(spark, d):
    return movers(spark, d, "events").groupBy(F.floor(F.col("t_upd") / 100).alias("era")).agg(F.countDistinct("mover_id").alias("n"))


EARLY = f"p1 AS (SELECT (x + vx * (5 - t_upd)) // {L} AS cx, (y + vy * (5 - t_upd)) // {L} AS cy FROM m WHERE x + vx * (5 - t_upd) BETWEEN 0 AND 999999 AND y + vy * (5 - t_upd) BETWEEN 0 AND 999999), n1 AS (SELECT cx, cy, count(*) AS n FROM p1 GROUP BY 1, 2)"
SETS = "a AS (SELECT cx, cy FROM n, need WHERE n >= k), b1 AS (SELECT cx, cy FROM n1, need WHERE n1.n >= k)"


def _two_sets(spark, d):
    n, early = _counts(spark, d), histogram.count_cells(_orders(spark, d), 5, GRID)
    need = _q(n).n_min
    return filtering.dense_cells(n, need).select("cx", "cy"), filtering.dense_cells(early, need).select("cx", "cy")


@query(_with(M, P, C, N, NEED, EARLY, SETS) + "SELECT * FROM a EXCEPT SELECT * FROM b1")
def except_candidates(spark, d):
    a, b = _two_sets(spark, d)
    return a.subtract(b)


@query(_with(M, P, C, N, NEED, EARLY, SETS) + "SELECT * FROM a INTERSECT SELECT * FROM b1")
def intersect_candidates(spark, d):
    a, b = _two_sets(spark, d)
    return a.intersect(b)


@query(_with(M, P, C, N, NEED, EARLY, SETS) + "SELECT (SELECT count(*) FROM b1) AS estimated, (SELECT count(*) FROM a) AS exact, " + near("100.0 * (SELECT count(*) FROM (FROM b1 EXCEPT FROM a)) / (SELECT count(*) FROM b1)") + " AS fp_rate, " + near("100.0 * (SELECT count(*) FROM (FROM a EXCEPT FROM b1)) / (SELECT count(*) FROM a)") + " AS fn_rate")
def set_rates(spark, d):
    a, b = _two_sets(spark, d)
    return measures.set_rates(b, a, ["cx", "cy"]).select("estimated", "exact", (F.round(F.col("fp_rate").cast("double"), 6) + 0.0).alias("fp_rate"), (F.round(F.col("fn_rate").cast("double"), 6) + 0.0).alias("fn_rate"))


UNIT = lambda c: f"printf('%.1f', ({c}) / 1000.0)"
WKT = " || ', ' || ".join(f"{UNIT(f'cx * {L} + {dx}')} || ' ' || {UNIT(f'cy * {L} + {dy}')}" for dx, dy in ((0, 0), (L, 0), (L, L), (0, L), (0, 0)))


@query(_with(M, P, C, N, NEED) + f"SELECT cx * {L} AS x0, cy * {L} AS y0, n, 'POLYGON((' || {WKT} || '))' AS wkt FROM n, need WHERE n >= k")
def answers_wkt(spark, d):
    """Dense cells as polygons in units."""
    from crowdgrid.sources.movers import as_wkt

    return as_wkt(cells_only(spark, d)).select("x0", "y0", "n", "wkt")


@query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling_counts(spark, d):
    return streams.tumbling_counts(spark.read.parquet(f"{d}/events.parquet")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY 1")
def sliding_counts(spark, d):
    return streams.sliding_counts(spark.read.parquet(f"{d}/events.parquet")).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS f FROM events),
s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def session_activity(spark, d):
    return streams.session_activity(spark.read.parquet(f"{d}/events.parquet")).withColumn("start", F.col("start").cast("timestamp_ntz"))


from crowdgrid import experiments  # noqa: E402, F401  registers its queries
