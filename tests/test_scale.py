"""Queries that did too much work on larger tables: the same results with bounded work."""

import time

import numpy as np

from crowdgrid.carriers import movers
from crowdgrid.functions.grid import assign_cells
from crowdgrid.functions.motion import positions_at
from crowdgrid.operators import kernel
from crowdgrid.params import GridSpec


def test_plans_of_positions_stay_small(spark, sf):
    plan = assign_cells(positions_at(movers(spark, sf, "orders"), 15), GridSpec())
    text = plan._jdf.queryExecution().optimizedPlan().toString()
    assert text.count("7919") <= 3  # the phase and the two ends of the route, each derived once


def test_block_of_many_movers_is_searched_in_bounded_work():
    rng = np.random.default_rng(3)
    px, py = rng.integers(0, 50_000, 20_000), rng.integers(0, 50_000, 20_000)
    began = time.perf_counter()
    found = kernel.block_squares(px, py, 0, 0, 25_000, 50_000, 5_750, np.zeros((0, 2), np.int64))
    assert not found and time.perf_counter() - began < 4  # trying each edge took 11 s


def test_bound_leaves_the_first_square():
    rng = np.random.default_rng(4)
    for _ in range(50):
        px, py = rng.integers(0, 200, 150), rng.integers(0, 200, 150)
        taken = rng.integers(-100, 200, (2, 2))
        need = int(rng.integers(20, 60))
        got = kernel.slide_2d(px, py, 0, 0, 200, 200, 100, need, taken)
        free = lambda x, y: (np.abs(taken - [x, y]) >= 100).any(1).all()  # noqa: E731, B023
        count = lambda x, y: int(((px >= x) & (px < x + 100) & (py >= y) & (py < y + 100)).sum())  # noqa: E731, B023
        some = any(free(x, y) and count(x, y) >= need for x in range(101) for y in range(101))
        assert (got is not None) == some
        assert got is None or (free(*got[:2]) and count(*got[:2]) == got[2] >= need)


def test_traces_are_walked_together(spark):
    from pyspark.sql import functions as F

    from crowdgrid.functions.motion import report_filter

    long = spark.range(20_000).select(F.lit(-1).cast("long").alias("mover_id"), F.col("id").alias("t"), (F.col("id") % 7 * 10).alias("px"))
    rows = spark.range(60_000).select((F.col("id") % 20_000).alias("mover_id"), F.floor(F.col("id") / 20_000).alias("t"), (F.floor(F.col("id") / 20_000) * 8).alias("px")).unionByName(long)
    rows = rows.select("mover_id", "t", "px", *[F.lit(0).cast("long").alias(c) for c in ("py", "vx", "vy")]).cache()
    began = time.perf_counter()
    sent = dict(report_filter(rows, 10, linear=False).groupBy("mover_id").count().collect())
    assert time.perf_counter() - began < 12  # a call for each of 20,000 movers took longer
    assert len(sent) == 20_001 and {n for k, n in sent.items() if k >= 0} == {2}
    kept, last = 0, None
    for k in range(20_000):
        if last is None or abs(k % 7 * 10 - last) > 10:
            kept, last = kept + 1, k % 7 * 10
    assert sent[-1] == kept


def test_all_batches_in_one_job_equal_one_after_another(spark, sf):
    from crowdgrid.operators import maintain
    from crowdgrid.params import TimeSpec

    grid, limits = GridSpec(50_000), TimeSpec()
    pairs = maintain.update_pairs(movers(spark, sf, "events", extra=", event_id").where("event_id < 90"), 30).cache()
    one = maintain.empty_spectra(spark)
    for k in range(3):
        part = pairs.where(f"batch_no = {k}")
        one = maintain.maintain(one, part, grid, limits, max(r.new_m.t_upd for r in part.collect()), 8).localCheckpoint()
    began = sum("crowdgrid-spectra" in p for _, p in maintain.written.__globals__["_TABLES"])
    got = maintain.run_batches(maintain.empty_spectra(spark), pairs, grid, limits, 8, 3)
    assert sum("crowdgrid-spectra" in p for _, p in maintain.written.__globals__["_TABLES"]) == began + 1  # one table, not one for each batch
    a, b = ({(r.cx, r.cy): r for r in s.collect()} for s in (one, got))
    assert a.keys() == b.keys() and len(a) > 5
    for k in a:
        assert (a[k].life_start, a[k].life_len) == (b[k].life_start, b[k].life_len)
        assert np.allclose(a[k].coef, b[k].coef, atol=1e-7) and np.allclose([a[k].tail_max, a[k].carry], [b[k].tail_max, b[k].carry], atol=1e-6)


def test_kernel_orders_points_only_where_it_must(monkeypatch):
    """One cell above another has one left edge, and two side by side one lower edge: neither needs both coordinates in order."""
    sorts = []
    argsort = np.argsort
    monkeypatch.setattr(kernel.np, "argsort", lambda v, **more: sorts.append(bool(np.all(v[1:] >= v[:-1]))) or argsort(v, **more))
    rng = np.random.default_rng(5)
    px, py, none = rng.integers(0, 1000, 4000), rng.integers(0, 2000, 4000), np.zeros((0, 2), np.int64)
    x, y, n = kernel.slide_2d(px, py, 0, 0, 1000, 2000, 1000, 1900, none)
    assert not sorts and x == 0 and n == ((py >= y) & (py < y + 1000)).sum() >= 1900
    assert all(((py >= low) & (py < low + 1000)).sum() < 1900 for low in py[py < y])
    hits = kernel.every_square(py, px, 0, 0, 2000, 1000, 1000, 900, none)  # after the first search, points come in order
    assert len(hits) == 2 and sorts.count(False) == 1


def jobs_of(spark, make):
    group = f"jobs-{time.time_ns()}"
    spark.sparkContext.setJobGroup(group, "")
    try:
        rows = make().collect()
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return len(spark.sparkContext.statusTracker().getJobIdsForGroup(group)), rows


def test_audit_of_a_batch_takes_few_jobs(spark, sf):
    from crowdgrid.registry import QUERIES

    jobs, rows = jobs_of(spark, lambda: QUERIES["answer_audit_batch"](spark, sf))
    assert jobs <= 32, jobs  # 42 when each check was a join of its own and Python rows made the queries
    assert rows[0].anchors == rows[0].represented and {rows[0][k] for k in ("overlap_pairs", "below", "wrong_n", "outside")} == {0}


def test_pairs_of_edges_are_counted_in_bounded_work():
    from crowdgrid.plans.measures import dense_pairs, lost_pairs, window_counts

    rng = np.random.default_rng(6)
    for need in (5, 60, 75, 90, 200):
        px, py, none = rng.integers(0, 2000, 300), rng.integers(0, 2000, 300), np.zeros((0, 3), np.int64)
        xs, ys = np.unique(px[px <= 1000]), np.unique(py[py <= 1000])
        dense = np.concatenate([n for _, n in window_counts(px, py, xs, ys, 1000)]) >= need
        assert dense_pairs(px, py, xs, ys, 1000, need) == lost_pairs(px, py, xs, ys, 1000, need, none) == dense.sum()
        taken = np.array([[-300, 200, 0], [900, -600, 0], [1600, 1700, 0]])
        free = (np.abs(xs[:, None, None] - taken[:, 0]) >= 1000) | (np.abs(ys[:, None] - taken[:, 1]) >= 1000)
        assert lost_pairs(px, py, xs, ys, 1000, need, taken) == (dense & free.all(2)).sum()
    px, py = rng.integers(0, 200_000, 60_000), rng.integers(0, 200_000, 60_000)
    xs, ys = np.unique(px[px <= 100_000]), np.unique(py[py <= 100_000])
    began = time.perf_counter()
    assert dense_pairs(px, py, xs, ys, 100_000, 10) == len(xs) * len(ys)
    assert time.perf_counter() - began < 1  # a count for each of the pairs took 19 s


def test_one_pass_audit_equals_squares_and_joins(spark):
    from crowdgrid.plans import measures

    rng = np.random.default_rng(7)
    for side, l, n, need in ((1000, 100, 900, 12), (950, 100, 400, 6), (1000, 250, 300, 20)):  # noqa: E741
        px, py, on = rng.integers(0, side, n), rng.integers(0, side, n), rng.integers(0, 4, n)
        points = zip(np.where(on == 0, px // l * l, px).tolist(), np.where(on == 1, py // l * l, py).tolist(), strict=True)
        p = assign_cells(spark.createDataFrame(list(points), "px long, py long"), GridSpec(l, side)).cache()
        some = {(0, 0), (side - l, side - l), *map(tuple, rng.integers(-l // 2, side, (12, 2)).tolist())}
        answers = spark.createDataFrame([(x, y, need) for x, y in some], "x0 long, y0 long, n long").cache()
        anchors = measures.dense_anchors(p, GridSpec(l, side), need).cache()
        want = measures.audit(answers, p, GridSpec(l, side), need, anchors).first().asDict() | {"anchors": anchors.count()}
        assert measures.audit_all(p, answers, GridSpec(l, side), need).first().asDict() == want
        assert want["unrepresented"] and want["below"] and want["outside"]


def test_rounds_read_earlier_answers_as_one_table(spark, monkeypatch):
    from crowdgrid.params import DenseQuery
    from crowdgrid.plans import dense

    scans, write = [], dense.write
    monkeypatch.setattr(dense, "write", lambda df, what: scans.append(df._jdf.queryExecution().optimizedPlan().toString().count("Relation [")) or write(df, what))
    rng = np.random.default_rng(8)
    rows = [(i, 0, x, y, 0, 0) for i, (x, y) in enumerate(rng.integers(0, 1000, (600, 2)).tolist())]
    m = spark.createDataFrame(rows, "mover_id long, t_upd long, x long, y long, vx long, vy long")
    got = dense.dense_squares(m, DenseQuery.of_count(12, 15, GridSpec(100, 1000)), prune=False)
    assert len(scans) == 4 and scans[3] == scans[1] > scans[0] > 0  # each round added a scan to the next one's plan
    assert got.count() == got.select("x0", "y0").distinct().count() > 10


def test_events_drift_writes_spectra_once_for_each_probe(spark, sf):
    from crowdgrid.plans import workloads

    tables = lambda: sum("crowdgrid-spectra" in p for _, p in workloads.written.__globals__["_TABLES"])
    began = tables()
    rows = workloads.drift_events(spark, sf, batch=100, probes=2).collect()
    assert sorted(r.batch_no for r in rows) == [4, 9]
    assert tables() - began == 2  # 10 when each batch was a job of its own


def test_a_late_batch_does_not_turn_the_clock_back(spark):
    """Reports of the second batch are older than the first one's time; as of that time they count all the same."""
    from crowdgrid.operators import maintain
    from crowdgrid.params import TimeSpec

    grid, limits = GridSpec(100, 1000), TimeSpec(20, 10)
    motion = "struct<t_upd: long, x: long, y: long, vx: long, vy: long>"
    rows = [(0, None, (30, 150, 150, 0, 0)), (1, None, (5, 150, 150, 40, 0)), (1, None, (12, 150, 150, 10, 0)), (2, (30, 150, 150, 0, 0), (33, 550, 550, 0, 0))]
    pairs = spark.createDataFrame(rows, f"batch_no int, old_m {motion}, new_m {motion}")
    assert [r.now for r in maintain.batch_times(pairs).orderBy("batch_no").collect()] == [30, 30, 33]
    got = {(r.cx, r.cy): r for r in maintain.run_batches(maintain.empty_spectra(spark), pairs, grid, limits, 99, 3).collect()}
    ends = {k: (r.life_start, r.life_start + r.life_len) for k, r in got.items()}
    assert ends == {(1, 1): (33, 60), (3, 1): (30, 42), (4, 1): (30, 42), (5, 5): (33, 63)}


def test_changes_are_one_row_for_each_batch_and_stripe(spark, sf):
    from crowdgrid.operators import maintain
    from crowdgrid.params import TimeSpec
    from crowdgrid.plans import workloads

    pairs = workloads.in_batches(workloads.re_reports(movers(spark, sf, "orders"), 1, 60), 500).cache()
    changes = maintain.batch_changes(pairs.join(maintain.batch_times(pairs), "batch_no"), GridSpec(), TimeSpec()).collect()
    assert len(changes) <= 3 * -(-1600 // maintain.STRIPE)  # there was one for each cell, batch and tick
    cells = {(r.batch_no, k) for r in changes for k in np.frombuffer(r.cell, np.int64).tolist()}
    assert len(cells) == sum(len(r.cell) // 8 for r in changes) > 3000
    assert all(len(r.tick) // 4 == len(r.d) // 8 == np.frombuffer(r.steps, np.int32).sum() for r in changes)
    assert sum(int(np.frombuffer(r.d, np.int64).sum()) for r in changes) == 0  # whoever enters leaves


def test_windows_of_pages_are_touched_at_once():
    from crowdgrid.operators.index import PageBuffer

    rng = np.random.default_rng(13)
    for size in (1, 3, 50):
        one, many = PageBuffer(size), PageBuffer(size)
        for _ in range(400):
            pages = rng.permutation(int(rng.integers(1, 120)))[: int(rng.integers(0, 120))]
            for k in pages.tolist():
                one.touch(k)
            many.touch_all(pages)
            assert (one.reads, list(one.held)) == (many.reads, list(many.held))
    many, pages = PageBuffer(50), np.arange(30_000)
    began = time.perf_counter()
    for _ in range(200):
        many.touch_all(pages)
    assert many.reads == 6_000_000 and time.perf_counter() - began < 1  # a step for each page took seconds


def test_size_sweep_derives_movers_once(spark, sf, monkeypatch):
    from crowdgrid.plans import workloads

    got, derived = [], []
    monkeypatch.setattr(workloads, "movers", lambda *a, **k: derived.append(a) or movers(*a, **k))
    monkeypatch.setattr(workloads, "measured_reads", lambda s, m, grid, tenths, ticks, need: got.append(m.count()) or s.createDataFrame([(16, need)], "tenths int, n_min long"))
    monkeypatch.setattr(workloads, "kernel_time", lambda m, q: (0.0, 0.0, m.count(), 0))
    rows = {r.share: r.points_two_phase for r in workloads.size_measured(spark, sf).collect()}
    want = [spark.read.parquet(f"{sf}/lineitem.parquet").where(f"l_orderkey % 6 < {j}").count() for j in (2, 4, 6)]
    assert got == [*want, 2 * want[-1]] == [rows[j] for j in (2, 4, 6, 12)]
    assert len(derived) == 1  # one for each share before
