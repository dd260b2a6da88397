"""The engine against worked examples, brute force and its own invariants."""

import itertools
import random
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgrid.carriers import movers
from crowdgrid.functions import dct, motion
from crowdgrid.functions.grid import cell_runs
from crowdgrid.operators import filtering, histogram, kernel, maintain, period
from crowdgrid.operators.index import MotionIndex, PageBuffer, curve_point
from crowdgrid.params import DenseQuery, GridSpec, TimeSpec
from crowdgrid.plans import baselines, dense, measures, workloads

MOVER = "mover_id long, t_upd long, x long, y long, vx long, vy long"
TOY = GridSpec(1000, 10_000)


def resting(spark, points):
    return spark.createDataFrame([(k, 0, x, y, 0, 0) for k, (x, y) in enumerate(points)], MOVER)


def found(df):
    return sorted((r.x0, r.y0, r.n, r.shape) for r in df.collect())


def test_parameters():
    q = DenseQuery(Fraction(3), 0, GridSpec(1000))
    assert q.n_min == 3 and DenseQuery(Fraction(3), 0, GridSpec(1000), strict=True).n_min == 4
    assert DenseQuery(Fraction("0.8"), 0, GridSpec(25_000)).n_min == 500 and DenseQuery(Fraction("0.0017"), 0, GridSpec(25_000)).n_min == 2
    t = TimeSpec(60, 30)
    t.check(0, 29)
    for bad in (-1, 30):
        with pytest.raises(ValueError):
            t.check(0, bad)
    with pytest.raises(ValueError):
        DenseQuery(Fraction(1), error_factor=1.5)


def test_motion_and_horizon(spark):
    one = spark.createDataFrame([(1, 2, 1000, 0, -300, 0)], MOVER)
    assert motion.positions_at(one, 5).first().px == 100 and motion.positions_at(one, 6).first().px == -200
    assert histogram.count_cells(one, 5, TOY).count() == 1 and histogram.count_cells(one, 6, TOY).count() == 0
    rest = spark.createDataFrame([(1, 0, 0, 0, 0, 0)], MOVER)
    assert [motion.live_at(rest, t, TimeSpec()).count() for t in (-1, 0, 89, 90)] == [0, 1, 1, 0]


def test_answer_loss_toy(spark):
    m = resting(spark, [(900, 900), (1100, 900), (900, 1100), (1100, 1100)])
    q = DenseQuery.of_count(3, 0, TOY)
    assert baselines.cells_only(m, q).count() == 0
    for order in dense.ORDERS:
        got = found(dense.dense_squares(m, q, order=order))
        assert len(got) == 1 and got[0][2:] == (4, 4)
    truth = dense.dense_squares(m, q)
    assert measures.answer_loss(baselines.cells_only(m, q), truth, 1000) == 100.0 and measures.answer_loss(truth, truth, 1000) == 0.0


def test_shapes_conflicts_and_degenerate(spark):
    q = DenseQuery.of_count(3, 0, TOY)
    for points, shape in (([(100, 100), (200, 300), (900, 900)], 1), ([(900, 100), (1100, 300), (1200, 500)], 2), ([(100, 900), (300, 1100), (500, 1200)], 3), ([(900, 900), (1100, 1100), (1200, 950)], 4)):
        got = found(dense.dense_squares(resting(spark, points), q))
        assert len(got) == 1 and got[0][2] == 3 and (got[0][3] == shape or shape == 1)
    both = resting(spark, [(900, 100), (1100, 200), (1200, 300), (900, 1800), (1100, 1700), (1200, 1600)])
    assert len(found(dense.dense_squares(both, q))) == 2  # two rows of one block
    assert found(dense.dense_squares(resting(spark, [(500, 500)] * 50), q)) == [(0, 0, 50, 1)]
    assert found(dense.dense_squares(resting(spark, [(10_000, 10_000)] * 5), q)) == []
    assert found(dense.dense_squares(resting(spark, [(1, 1)]).limit(0), q)) == []
    assert (2, 3) in filtering.CONFLICTS and (2, 2) not in filtering.CONFLICTS


def test_conflict_geometry():
    """Any x-pair square and y-pair square of a block overlap, and any strict four-cell square meets every other."""
    half = [(x, y) for x in range(0, 5) for y in range(0, 5) if x <= 2 and y <= 2]  # corners in half cells, side 2, block 4
    strict = {2: [(1, 0), (1, 2)], 3: [(0, 1), (2, 1)], 4: [(1, 1)]}
    meet = lambda a, b: abs(a[0] - b[0]) < 2 and abs(a[1] - b[1]) < 2
    assert all(meet(a, b) for a in strict[2] for b in strict[3]) and all(meet(a, b) for a in strict[4] for b in half)
    assert not meet(strict[2][0], strict[2][1])


def brute_square(px, py, x0, y0, w, h, l, n_min, taken):
    for a in sorted({*px, x0 + w - l, *(t[0] - l for t in taken)}):
        inside = [y for x, y in zip(px, py, strict=True) if a <= x < a + l]
        near = [t for t in taken if abs(a - t[0]) < l]
        for b in sorted({*inside, y0 + h - l, *(t[1] - l for t in near)}):
            if x0 <= a <= x0 + w - l and y0 <= b <= y0 + h - l:
                n = sum(b <= y < b + l for y in inside)
                if n >= n_min and all(abs(b - t[1]) >= l for t in near):
                    return a, b, n
    return None


def test_kernel_against_brute_force():
    rng = random.Random(4)
    for _ in range(300):
        m, l = rng.randrange(0, 25), 10
        w, h = rng.choice([(20, 20), (20, 10), (10, 20), (15, 20)])
        px, py = [rng.randrange(40, 40 + w) for _ in range(m)], [rng.randrange(60, 60 + h) for _ in range(m)]
        taken = [(rng.randrange(25, 60), rng.randrange(45, 80)) for _ in range(rng.randrange(3))]
        n_min = rng.randrange(1, 8)
        got = kernel.slide_2d(np.array(px, np.int64), np.array(py, np.int64), 40, 60, w, h, l, n_min, np.array(taken, np.int64).reshape(-1, 2))
        assert got == brute_square(px, py, 40, 60, w, h, l, n_min, taken)


def test_orders_give_maximal_disjoint_answers(spark, sf):
    m = movers(spark, sf, "orders").cache()
    for tenths in (20, 80):
        q = dense.query_by_mean(m, tenths)
        p = dense.placed(m, q, None).cache()
        anchors = measures.dense_anchors(p, q.grid, q.n_min).cache()
        for order in dense.ORDERS:
            zero = measures.audit(dense.dense_squares(m, q, order=order), p, q.grid, q.n_min, anchors).first()
            assert set(zero) == {0}, (tenths, order)
    swept = dense.dense_squares(m, q, prune=False)
    assert set(measures.audit(swept, p, q.grid, q.n_min, anchors).first()) == {0}
    io = baselines.io_counters(histogram.count_cells(m, 15, q.grid), q).first()
    assert io.fetched_two_phase < io.fetched_sweep and io.pages_two_phase <= io.pages_sweep


def test_multi_and_batch(spark, sf):
    m = movers(spark, sf, "orders").cache()
    counts = histogram.count_cells(m, 15, GridSpec())
    q = dense.query_by_mean(m, 40)
    asked = spark.createDataFrame([(1, q.n_min, 15), (2, q.n_min, 3)], "query_id int, n_min long, at long")
    got = dense.dense_squares_batch(m, asked, GridSpec()).cache()
    for k, at in ((1, 15), (2, 3)):
        mine = got.where(F.col("query_id") == k).select("x0", "y0", "n")
        one = DenseQuery.of_count(q.n_min, at)
        p = dense.placed(m, one, None)
        assert set(measures.audit(mine, p, one.grid, one.n_min, measures.dense_anchors(p, one.grid, one.n_min)).first()) == {0}
    sizes = dense.dense_squares_multi(m, q, 2).collect()
    assert {r.side for r in sizes} <= {25_000, 50_000} and sizes
    for a, b in itertools.combinations(sizes, 2):
        assert a.x0 + a.side <= b.x0 or b.x0 + b.side <= a.x0 or a.y0 + a.side <= b.y0 or b.y0 + b.side <= a.y0
    assert workloads.query_set(spark, counts).count() == 100


def test_dct_worked_examples():
    g = dct.forward(np.array([1.0, 3, 2, 2]))
    assert np.allclose(g, [4, -0.382683, -1, -0.923880], atol=1e-6)
    assert np.allclose(dct.inverse(g[:2], 4), [1.75, 1.896447, 2.103553, 2.25], atol=1e-6)
    assert np.allclose(dct.slack(g[None, 2:], 2, 4)[0], [0.770598, 1.153281, 1.153281, 0.770598], atol=1e-6)
    g = dct.forward(np.array([4.0, 0, 0, 0]))
    assert np.allclose(g, [2, 2.613126, 2, 1.082392], atol=1e-6) and np.allclose(dct.slack(g[None, 1:], 1, 4), 3.720777, atol=1e-6)
    g = dct.forward(np.array([5.0] * 4))
    assert np.allclose(dct.inverse(g[:1], 4), 5) and np.abs(dct.slack(g[None, 1:], 1, 4)).max() < 1e-9


def test_slack_bounds_hold(spark, sf):
    m = movers(spark, sf, "orders")
    packed = histogram.pack(histogram.build_tally(m, GridSpec(), TimeSpec()), 0, 90)
    counts = np.array([r.counts for r in packed.collect()], float)
    full = dct.forward(counts)
    assert np.allclose((full**2).sum(1), (counts**2).sum(1))
    for g in (1, 2, 10, 45, 89):
        error = np.abs(counts - dct.inverse(full[:, :g], 90))
        for kind in dct.SLACKS:
            assert (error <= dct.slack(full[:, g:], g, 90, kind) + 1e-9).all(), (g, kind)
    spectra = dct.compress(packed, 10)
    upper = dct.counts_at(spectra, 15, 1.0).join(packed.select("cx", "cy", F.col("counts")[15].alias("real")), ["cx", "cy"])
    assert upper.where("n < real").count() == 0
    low, high = dct.counts_at(spectra, 15, 0.2), dct.counts_at(spectra, 15, 0.8).withColumnRenamed("n", "h")
    assert low.join(high, ["cx", "cy"]).where("n > h + 1e-9").count() == 0


def one_cell(spark, counts, start=0):
    spectra = spark.createDataFrame([(0, 0, start, len(counts), counts)], "cx long, cy long, life_start long, life_len int, counts array<int>")
    return dct.compress(spectra, 99)


def restored(spectra):
    r = spectra.where("cx = 0 and cy = 0").first()
    return r.life_start, [round(x, 6) + 0.0 for x in dct.inverse(np.array(r.coef), r.life_len)]


def test_maintenance_worked_examples(spark):
    """One cell of side 1,000; horizon 6; now is 1."""
    time, motion_ = TimeSpec(3, 3), "struct<t_upd:bigint,x:bigint,y:bigint,vx:bigint,vy:bigint>"
    base = one_cell(spark, [2, 2, 3, 3, 1, 1])
    old, new = (0, -1500, 10, 1000, 0), (1, -2500, 10, 1000, 0)  # inside at ticks 2 (old), and 4 (new)
    change = lambda o, n: spark.createDataFrame([(o, n)], f"old_m {motion_}, new_m {motion_}")
    run = lambda o, n: restored(maintain.maintain(base, change(o, n), TOY, time, 1, 99))
    assert run(old, None) == (1, [2.0, 2.0, 3.0, 1.0, 1.0])
    assert run(None, new) == (1, [2.0, 3.0, 3.0, 2.0, 1.0, 0.0])
    assert run(old, new) == (1, [2.0, 2.0, 3.0, 2.0, 1.0, 0.0])
    assert maintain.maintain(base, change(old, new).limit(0), TOY, time, 1, 99).first().life_start == 0
    assert base.select(dct.restore_at(9)).first()[0] == 0.0


def test_batches_equal_rebuild(spark, sf):
    """With all coefficients kept, upkeep of reports gives the counts of the movers' latest reports."""
    time, grid = TimeSpec(), GridSpec(50_000)
    m = movers(spark, sf, "orders").where("mover_id % 5 = 0").cache()
    tally = histogram.build_tally(m, grid, time)
    spectra = dct.compress(histogram.pack(tally, 0, 90), 90)
    pairs = workloads.re_reports(m, 1, 60).cache()
    for lo, hi in ((1, 20), (21, 60)):
        spectra = dense.written(maintain.maintain(spectra, pairs.where(F.col("new_m.t_upd").between(lo, hi)), grid, time, hi, 400), "s")
    live = pairs.where(F.col("new_m.t_upd").between(1, 60)).select("mover_id", "new_m.*")
    left = m.join(live, "mover_id", "left_anti").select(live.columns)
    for t in (61, 80):
        now = live.unionByName(motion.live_at(left, t, time))
        got = dct.counts_at(spectra, t).select("cx", "cy", F.round("n").cast("long").alias("n")).where("n <> 0")
        assert got.exceptAll(histogram.count_cells(now, t, grid, time)).count() == 0
        assert histogram.count_cells(now, t, grid, time).exceptAll(got).count() == 0


def test_runs_equal_ticks(spark):
    rng = random.Random(8)
    rows = [(k, rng.randrange(-20, 1), rng.randrange(-2000, 12_000), rng.randrange(-2000, 12_000), rng.randrange(-900, 900), rng.randrange(-900, 900)) for k in range(200)]
    rows += [(900, 0, 500, 500, 0, 0), (901, 0, 1000, 2000, -1000, 1000), (902, 0, 0, 0, 99_000, 0)]
    m = spark.createDataFrame(rows, MOVER)
    runs = cell_runs(m, TOY, F.lit(0).cast("long"), F.lit(30).cast("long"), ["mover_id"]).collect()
    got = {(r.mover_id, t): (r.cx, r.cy) for r in runs for t in range(r.t_in, r.t_out + 1)}
    want = {(i, t): ((x + vx * (t - u)) // 1000, (y + vy * (t - u)) // 1000) for i, u, x, y, vx, vy in rows for t in range(31) if 0 <= x + vx * (t - u) < 10_000 and 0 <= y + vy * (t - u) < 10_000}
    assert got == want


def test_period_density(spark):
    rows = [(0, 0, t, n) for t, n in enumerate((1, 4, 5, 4, 1, 6, 6)) if n]
    t = spark.createDataFrame(rows, "cx long, cy long, tick long, n long")
    got = sorted((r.t_from, r.t_to, r.least) for r in period.period_dense_cells(t, 4).collect())
    assert got == [(1, 3, 4), (5, 6, 6)]
    assert period.period_dense_cells(t, 4, area_range=(1.0, 2.0)).count() == 0


def test_index_equals_scan(spark, sf):
    m = movers(spark, sf, "orders").cache()
    for curve, phases in (("hilbert", 3), ("zorder", 1)):
        index = MotionIndex.build(m, TimeSpec(), phases, curve)
        for rect, t in (((0, 0, 300_000, 200_000), 15), ((700_000, 500_000, 1_000_000, 1_000_000), 0)):
            want = motion.positions_at(m, t).where(F.col("px").between(rect[0], rect[2] - 1) & F.col("py").between(rect[1], rect[3] - 1)).select("mover_id", "px", "py")
            got = index.window(rect, t)
            assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
        assert index.touched((0, 0, 50_000, 50_000), 15).first().entries < m.count()
        plan = index.window((0, 0, 50_000, 50_000), 15)._jdf.queryExecution().toString()
        assert "PushedFilters: [Or" in plan or "curve_key" in plan.split("PushedFilters")[1][:400]
    keys = [curve_point("hilbert", x, y, 3) for x in range(8) for y in range(8)]
    assert sorted(keys) == list(range(64))
    buffer = PageBuffer(2)
    for p in "abacb":
        buffer.touch(p)
    assert buffer.reads == 4


def test_deviation_and_savings(spark):
    trace = spark.createDataFrame([(1, t, 100 * t, 0, 100, 0) for t in range(10)], "mover_id long, t long, px long, py long, vx long, vy long")
    assert motion.report_filter(trace, 10).count() == 1 and motion.report_filter(trace, 250, linear=False).count() == 4
    assert {r.model: r.updates for r in motion.update_savings(trace, 250).collect()} == {"linear": 1, "constant": 4}


def test_plans_stay_free_of_python_and_nested_loops(spark, sf):
    m = movers(spark, sf, "orders")
    q = DenseQuery.of_count(5)
    plan = filtering.candidates(histogram.count_cells(m, 15, q.grid), q)._jdf.queryExecution().toString()
    physical = plan[plan.index("== Physical Plan =="):]
    assert not any(x in physical for x in ("Python", "Arrow", "NestedLoop", "Cartesian"))
    assert "ReadSchema" in physical and "o_comment" not in physical


def test_maintain_batches_takes_the_whole_stream(spark, monkeypatch):
    from crowdgrid import registry

    asked = {}
    monkeypatch.setattr(registry.maintain, "run_batches", lambda spectra, pairs, grid, time, g, batches: asked.update(batches=batches, last=pairs.agg(F.max("batch_no")).first()[0]) or spectra)
    registry.QUERIES["maintain_batches"](spark, "/root/testdata/sf0.1")
    assert asked == {"batches": 100, "last": 99}


def test_drift_batches_and_registered_sweeps_are_whole(spark, sf, monkeypatch):
    from crowdgrid import experiments, registry

    reports = workloads.re_reports(movers(spark, sf, "orders"), 1, 60)
    rows = workloads.in_batches(reports, 1000).groupBy("batch_no").agg(F.count("*").alias("n"), F.min("new_m.t_upd").alias("lo"), F.max("new_m.t_upd").alias("hi")).orderBy("batch_no").collect()
    assert [(r.batch_no, r.n) for r in rows] == [(0, 1000), (1, 500)] and rows[0].hi <= rows[1].lo
    monkeypatch.setattr(experiments, "_six", lambda rows: rows)
    for name in ("coef_sweep", "error_factor_sweep", "drift_sweep", "loss_compare"):
        monkeypatch.setattr(workloads, name, lambda *a, **k: (len(a), k))
    assert all(registry.QUERIES[q](spark, sf) == (2, {}) for q in ("w_coef_sweep", "w_error_factor", "w_drift", "w_loss"))
