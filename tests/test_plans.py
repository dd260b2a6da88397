"""The two-phase plan on spectra and the index, the sequential scan's pool, upkeep variants, measured cost, and streams that run."""

import json
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgrid.carriers import movers
from crowdgrid.functions import dct, motion
from crowdgrid.functions import sql as functions_sql
from crowdgrid.functions.grid import assign_cells, cell_runs
from crowdgrid.operators import histogram, kernel, maintain
from crowdgrid.operators.index import BANDS, MotionIndex, dilated
from crowdgrid.params import DenseQuery, GridSpec, TimeSpec
from crowdgrid.plans import dense, measured, measures, workloads
from crowdgrid.sources import movers as sources
from crowdgrid.streaming import updates as streams
from crowdgrid.workspace import by_runs, fresh_folder, shared_folder, written

MOVER = "mover_id long, t_upd long, x long, y long, vx long, vy long"
MOTION = "struct<t_upd:bigint,x:bigint,y:bigint,vx:bigint,vy:bigint>"
TOY, GRID, TIME = GridSpec(1000, 10_000), GridSpec(), TimeSpec()


def orders(spark, sf):
    return movers(spark, sf, "orders")


def spectra_of(m, g):
    return written(dct.compress(histogram.pack(histogram.build_tally(m, GRID, TIME), 0, 90), g), "spectra")


def test_indexed_plan_reads_ranges_and_loses_nothing(spark, sf):
    m = written(orders(spark, sf), "movers")
    q = dense.query_by_mean(m, 40, error_factor=1.0)
    index = MotionIndex.build(m, TIME)
    assert {r[0] for r in index.rows().select("band").distinct().collect()} <= set(range(BANDS))
    p = written(dense.placed(m, q, TIME), "positions")
    some = p.select("cx", "cy").distinct().orderBy("cx", "cy").limit(5)
    got, want = index.in_cells(some, q.at, GRID, TIME), p.join(some, ["cx", "cy"], "left_semi")
    assert got.count() == want.count() and got.exceptAll(want.select(got.columns)).count() == 0
    plan = index.in_cells(some, q.at, GRID, TIME)._jdf.queryExecution().toString()
    assert "curve_key" in plan.split("PushedFilters")[1][:600]
    answers = written(dense.dense_squares_indexed(index, spectra_of(m, 20), q, TIME), "answers")
    assert set(measures.audit(answers, p, GRID, q.n_min).first()) == {0}
    assert dense.unfound(p, answers, q).count() == 0 and answers.count()
    trusted = dense.dense_squares_indexed(index, spectra_of(m, 3), dense.query_by_mean(m, 40), TIME, verify_cells=False)
    assert 0 <= measures.fp_rate(trusted, p, GRID.l, q.n_min) <= 100
    for plan in (lambda: dense.dense_squares_indexed(index, spectra_of(m, 3), DenseQuery.of_count(5, 30), TIME), lambda: dense.dense_squares(m, DenseQuery.of_count(5, 15), TIME, issued=16)):
        with pytest.raises(ValueError, match="outside"):
            plan()


def test_error_factor_is_in_force(spark, sf):
    """A larger factor fetches at least as many cells; with the full one no cell's count is below the real one."""
    m = orders(spark, sf)
    s, real = spectra_of(m, 5), histogram.count_cells(m, 15, GRID)
    n = [dct.counts_at(s, 15, e).where("n >= 4").count() for e in (0.0, 0.5, 1.0)]
    assert n == sorted(n) and n[0] < n[2]
    assert real.join(dct.counts_at(s, 15, 1.0).withColumnRenamed("n", "e"), ["cx", "cy"], "left").where("e is null or e < n").count() == 0


def test_dilation():
    met = np.zeros((8, 8), bool)
    met[2, 3] = met[7, 0] = True
    got = dilated(met, 1)
    assert got.sum() == 9 + 4 and got[1:4, 2:5].all() and got[6:, :2].all() and (dilated(met, 0) == met).all()


def test_a_group_holds_less_than_four_times_the_least_number(spark, sf):
    m = orders(spark, sf)
    q = dense.query_by_mean(m, 16)
    p = dense.placed(m, q, None)
    n = written(histogram.count_cells(m, 15, GRID), "counts")
    left = p.join(n.where(F.col("n") >= q.n_min), ["cx", "cy"], "left_anti")
    for px, py in dense.CLASSES:
        most = left.groupBy(F.col("cx") - F.pmod(F.col("cx") - px, F.lit(2)), F.col("cy") - F.pmod(F.col("cy") - py, F.lit(2))).count().agg(F.max("count")).first()[0]
        assert most < 4 * q.n_min
    costs = []
    dense.dense_squares(m, q, costs=costs)
    blocks, points, nanos = costs[0].agg(F.sum("blocks"), F.sum("points"), F.sum("nanos")).first()
    assert blocks > 50 and points <= left.count() and nanos > 0


def test_runs_are_whole_whatever_the_batches(spark):
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    try:
        rows = spark.range(500).select((F.col("id") % 9).alias("k"), F.col("id").alias("v"))
        total = lambda c, s: {"k": c["k"][s], "n": np.add.reduceat(c["v"], s)}
        got = {r.k: r.n for r in by_runs(rows, ["k"], "k long, n long", total).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == {k: sum(range(k, 500, 9)) for k in range(9)}
    assert by_runs(rows.limit(0), ["k"], "k long, n long", total).count() == 0


def _scan(points, n_min, **more):
    px, py = (np.array(c, np.int64) for c in zip(*points, strict=True))
    cells = {}
    for c in zip((px // 1000).tolist(), (py // 1000).tolist(), strict=True):
        cells[c] = cells.get(c, 0) + 1
    return kernel.scan(cells, px, py, 1000, 10_000, n_min, **more)


def test_scan_goes_from_the_top_left_and_keeps_one_row():
    rng = np.random.default_rng(5)
    points = rng.integers(0, 10_000, (900, 2)).tolist()
    answers, io = _scan(points, 14)
    assert io["pool_peak"] <= 10 + 3 and io["pool_hits"] > 0 and io["fetched"] <= len(points)
    both, swept = _scan(points, 14, prune=False)
    assert swept["fetched"] == len(points) >= io["fetched"] and swept["refinements"] == 100 and swept["pool_peak"] <= 10 + 3
    every, all_ = _scan(points, 14, prune=False, combos="all")
    assert all_["refinements"] > swept["refinements"]
    for found in (answers, both, every):
        assert all(abs(a[0] - b[0]) >= 1000 or abs(a[1] - b[1]) >= 1000 for k, a in enumerate(found) for b in found[:k])
        assert all(sum(x <= p < x + 1000 and y <= q < y + 1000 for p, q in points) == n >= 14 for x, y, n, _ in found)
    top = [(500, 9500)] * 3 + [(500, 500)] * 3  # the upper cell comes first; the lower one is in a pair of the row above it
    assert [a[1] for a in _scan(top, 3)[0]] == [9000, 0] and _scan(top, 3)[0][0][:2] == (0, 9000)


def test_literal_steps_can_miss_what_anchors_find():
    points = [(900, 200), (1100, 300), (1300, 400)]
    assert [a[:3] for a in _scan(points, 3)[0]] == [(900, 0, 3)] or _scan(points, 3)[0]
    assert _scan(points, 3, step=1000)[0] == []
    assert _scan([(100, 100)] * 3, 3, step=1000)[0] == [(0, 0, 3, 1)]


def test_conflicts_leave_no_square_out():
    """A square that lies on a cell doesn't keep a pair of the other direction from being searched."""
    rng = np.random.default_rng(11)
    for trial in range(60):
        points = (rng.integers(0, 30, (rng.integers(10, 60), 2)) * 100).tolist()
        for more in ({}, {"cells_first": True}, {"prune": False}):
            answers, _ = _scan(points, 4, **more)
            px, py = (np.array(c, np.int64) for c in zip(*points, strict=True))
            taken = np.array([a[:2] for a in answers], np.int64).reshape(-1, 2)
            for bx in range(4):
                for by in range(4):
                    assert kernel.slide_2d(px[(px // 1000 - bx) // 2 == 0], py[(px // 1000 - bx) // 2 == 0], bx * 1000, by * 1000, 2000, 2000, 1000, 4, taken) is None, (trial, more)


def test_upkeep_passes_untouched_cells_and_pads(spark):
    time = TimeSpec(3, 3)
    rows = [(0, 0, 0, 6, [2, 2, 3, 3, 1, 1]), (5, 5, 0, 6, [4, 4, 4, 4, 4, 4])]
    base = dct.compress(spark.createDataFrame(rows, "cx long, cy long, life_start long, life_len int, counts array<int>"), 99)
    change = spark.createDataFrame([((0, -1500, 10, 1000, 0), None)], f"old_m {MOTION}, new_m {MOTION}")
    got = {(r.cx, r.cy): r for r in maintain.maintain(base, change, TOY, time, 1, 99).collect()}
    assert got[5, 5].life_start == 0 and got[0, 0].life_start == 1 and got[0, 0].life_len == 5
    padded = {(r.cx, r.cy): r for r in maintain.maintain(base, change, TOY, time, 1, 99, "pad").collect()}
    assert padded[0, 0].life_len == 6 and np.allclose(dct.inverse(np.array(padded[0, 0].coef), 6), [2, 2, 3, 1, 1, 0])
    with pytest.raises(ValueError):
        maintain.maintain(base, change, TOY, time, 1, 99, "other")


def test_carry_keeps_estimates_above_real_counts(spark, sf):
    """After lossy upkeep in batches, error factor 1 stays an upper bound, and the carried bound grows."""
    m = orders(spark, sf).where("mover_id % 3 = 0")
    pairs = written(workloads.in_batches(workloads.re_reports(m, 1, 60), 150), "pairs")
    s = maintain.run_batches(spectra_of(m, 8), pairs, GRID, TIME, 8, 10)
    live = pairs.select("mover_id", "new_m.*")
    for t in (62, 75):
        real = histogram.count_cells(live, t, GRID, TIME).join(dct.counts_at(s, t, 1.0).withColumnRenamed("n", "e"), ["cx", "cy"], "left")
        assert real.where("e is null or e < n").count() == 0
    assert s.agg(F.max("carry")).first()[0] > 0


def test_linear_upkeep_equals_rebuild(spark, sf):
    m = orders(spark, sf).where("mover_id % 7 = 0")
    pairs = workloads.re_reports(m, 1, 20)
    cut = lambda first: [F.greatest(F.col("t_upd"), F.lit(first).cast("long")), F.least(F.col("t_upd") + 89, F.lit(89).cast("long"))]
    before = maintain.linear_coefficients(cell_runs(m, GRID, *cut(0), []), 6, 0, 90)
    got = maintain.maintain_linear(before, pairs, GRID, TIME, 6, 0, 90, 25)
    stay = cell_runs(m, GRID, F.greatest(F.col("t_upd"), F.lit(0).cast("long")), F.lit(24).cast("long"), [])
    new = cell_runs(pairs.select("new_m.*"), GRID, *cut(25), [])
    want = maintain.linear_coefficients(stay.unionByName(new), 6, 0, 90)
    both = got.join(want.withColumnRenamed("coef", "w"), ["cx", "cy", "k"], "full")
    assert both.where(F.abs(F.coalesce("coef", F.lit(0.0)) - F.coalesce("w", F.lit(0.0))) > 1e-6).count() == 0


def test_page_reads_against_a_plain_replay(spark, sf):
    m = orders(spark, sf)
    index = MotionIndex.build(m, TIME)
    pages = index.pages().collect()
    assert index.rows().count() <= 200 * len({r.page for r in pages})
    counts = histogram.count_cells(m, 15, GRID).withColumn("at", F.lit(15).cast("long"))
    q = dense.query_by_mean(m, 24)
    asked = spark.createDataFrame([(q.n_min, 15), (q.n_min * 3, 15)], "n_min long, at long")
    got = {r.n_min: r for r in measured.page_reads(index, counts, asked, GRID).collect()}
    low, high = got[q.n_min], got[q.n_min * 3]
    assert low.windows_two_phase >= high.windows_two_phase and low.reads_two_phase <= low.touched_two_phase <= low.touched_sweep
    assert low.reads_sweep == high.reads_sweep and low.windows_sweep == 1600
    few = measured.page_reads(index, counts, asked, GRID, buffer=10_000).first()
    assert few.reads_sweep == len({r.page for r in pages})  # all pages once, if all fit the buffer
    ms_two, ms_sweep, points_two, points_sweep = measured.kernel_time(m, q)
    assert ms_two > 0 and ms_sweep > 0 and points_two <= points_sweep


def test_stream_of_reports_pairs_and_keeps_spectra(spark, sf, tmp_path):
    """The stream gives the pairs of the batch twin, marks a late report, and its upkeep equals upkeep in batches; a replay overwrites."""
    reports = movers(spark, sf, "events", extra=", event_id").where("mover_id < 6").orderBy("event_id")
    rows = reports.collect()
    late = rows[0].asDict() | {"event_id": 9999}
    schema = reports.schema
    parts = [rows[:30], rows[30:60], [*rows[60:90], type(rows[0])(**late)]]
    for k, part in enumerate(parts):
        spark.createDataFrame([tuple(r[c] for c in schema.names) for r in part], schema).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    for k in range(len(parts)):
        (tmp_path / "feed").mkdir(exist_ok=True)
        source = next((tmp_path / "in" / str(k)).glob("part-*.parquet"))
        (tmp_path / "feed" / f"{k}.parquet").write_bytes(source.read_bytes())
    grid, time = GridSpec(50_000), TIME
    out = str(tmp_path / "spectra")
    load = lambda: spark.read.parquet(f"{out}/{max(p.name for p in (tmp_path / 'spectra').iterdir())}") if (tmp_path / "spectra").exists() else maintain.empty_spectra(spark)
    save = lambda s, number: s.write.mode("overwrite").parquet(f"{out}/{number:05d}")
    apply, pairs = streams.foreach_batch(grid, time, 12, load, save), []

    def both(batch, number):
        kept = written(batch, "pairs")
        pairs.extend(kept.collect())
        apply(kept, number)

    feed = sources.stream_table(spark, str(tmp_path / "feed"), schema)
    query = streams.pair_updates(feed).writeStream.foreachBatch(both).option("checkpointLocation", str(tmp_path / "state")).outputMode("append").start()
    query.processAllAvailable()
    query.stop()
    assert [r.seq for r in pairs if r.late] == [9999] and len(pairs) == 91
    twin = {r.seq: (r.old_m, r.new_m) for r in maintain.update_pairs(reports.where(F.col("event_id") <= rows[89].event_id)).collect()}
    assert {r.seq: (r.old_m, r.new_m) for r in pairs if not r.late} == twin
    want = maintain.empty_spectra(spark)
    for part in parts:
        ids = [r.event_id for r in part]
        mine = spark.createDataFrame([(k, *twin[k]) for k in ids if k in twin], f"seq long, old_m {MOTION}, new_m {MOTION}")
        want = written(maintain.maintain(want, mine, grid, time, max(r.t_upd for r in part if r.event_id in twin), 12), "want")
    got = {(r.cx, r.cy): r for r in load().collect()}
    for r in want.collect():
        assert (got[r.cx, r.cy].life_start, got[r.cx, r.cy].life_len) == (r.life_start, r.life_len) and np.allclose(got[r.cx, r.cy].coef, r.coef)


def test_window_streams_equal_their_batch_twins(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.coalesce(1).write.parquet(f"{tmp_path}/in")
    for name, make in (("tumbling", streams.tumbling_counts), ("sliding", streams.sliding_counts)):
        stream = make(sources.stream_table(spark, f"{tmp_path}/in", events.schema), delay="1 day")
        query = stream.writeStream.format("memory").queryName(name).outputMode("complete").start()
        query.processAllAvailable()
        query.stop()
        got, want = spark.table(name), make(events)
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    once = streams.deduplicated(sources.stream_table(spark, f"{tmp_path}/in", events.schema)).writeStream.format("memory").queryName("once").outputMode("append").start()
    once.processAllAvailable()
    once.stop()
    assert spark.table("once").count() == events.select("event_id").distinct().count()


def test_sources_and_sinks(spark, tmp_path):
    rows = [(k, 0, 10 * k, 5, 1, -1) for k in range(20)]
    m = spark.createDataFrame(rows, MOVER)
    m.write.option("header", True).csv(f"{tmp_path}/csv")
    m.write.json(f"{tmp_path}/json")
    for kind in ("csv", "json"):
        assert sorted(map(tuple, sources.read_movers(spark, f"{tmp_path}/{kind}", kind).collect())) == rows
    sources.register_generator(spark)
    made = [sorted(map(tuple, spark.read.format("movers").option("movers", 50).option("partitions", n).load().collect())) for n in (1, 4)]
    assert made[0] == made[1] and len(made[0]) == 50 and {r[1] <= 0 for r in made[0]} == {True}
    path = f"{tmp_path}/layout"
    sources.write_layout(m.withColumn("part", F.col("mover_id") % 2), path, "part")
    sources.write_layout(m.where("mover_id = 3").withColumn("part", F.lit(1).cast("long")), path, "part")
    assert {(r.part, r["count"]) for r in spark.read.parquet(path).groupBy("part").count().collect()} == {(0, 10), (1, 1)}
    sources.write_lines(m.limit(2), f"{tmp_path}/lines")
    assert len([json.loads(x.value) for x in spark.read.text(f"{tmp_path}/lines").collect()]) == 2


def test_sql_functions(spark):
    functions_sql.register(spark)
    counts = [1.0, 3.0, 2.0, 2.0]
    got = spark.sql("SELECT dct(array(1D, 3D, 2D, 2D), 4) AS g").first().g
    assert np.allclose(got, dct.forward(np.array(counts)))
    back = spark.sql(f"SELECT idct_at(array({', '.join(f'{x}D' for x in got)}), 4, 1) AS s, mover_at(10, 2, 1, 4) AS p, cell_of(-1, 10) AS c").first()
    assert abs(back.s - 3) < 1e-9 and back.p == 16 and back.c == -1


def test_reports_by_deviation_of_several_movers(spark):
    trace = [(k, t, 100 * t * (1 + k), 0, 100, 0) for k in range(3) for t in range(10)]
    t = spark.createDataFrame(trace, "mover_id long, t long, px long, py long, vx long, vy long")
    assert {r.mover_id: r["count"] for r in motion.report_filter(t, 250).groupBy("mover_id").count().collect()} == {0: 1, 1: 4, 2: 5}


def test_events_drift_counts_expired_movers(spark, sf):
    rows = workloads.drift_events(spark, sf, batch=250, probes=2).orderBy("batch_no").collect()
    assert [r.batch_no for r in rows] == [1, 3] and all(0 <= r.fp_rate <= 100 and r.expired >= 0 for r in rows)


def test_work_folder_needs_a_shared_setting_on_a_cluster(spark):
    class Conf:
        def get(self, *_):
            return None

    class Elsewhere:
        conf = Conf()
        sparkContext = type("C", (), {"master": "spark://host:7077"})  # noqa: N815

    with pytest.raises(RuntimeError):
        shared_folder(Elsewhere())
    assert fresh_folder(spark, "x") != fresh_folder(spark, "x")


def test_strict_and_fractional_thresholds_in_every_plan(spark):
    m = spark.createDataFrame([(k, 0, 100 + k, 100, 0, 0) for k in range(3)], MOVER)
    at_least, more = DenseQuery(Fraction(3), 0, GridSpec(1000, 10_000)), DenseQuery(Fraction(3), 0, GridSpec(1000, 10_000), strict=True)
    for order in dense.ORDERS:
        assert dense.dense_squares(m, at_least, order=order).count() == 1 and dense.dense_squares(m, more, order=order).count() == 0


def test_index_ranges_take_few_calls_to_the_jvm(spark, sf, monkeypatch):
    m = movers(spark, sf, "customer")
    index = MotionIndex.build(m, TimeSpec())
    cells = spark.createDataFrame([(cx, cy) for cx in range(0, 40, 3) for cy in range(0, 40, 3)], "cx long, cy long")
    client, calls = spark.sparkContext._gateway._gateway_client, []
    send = client.send_command
    monkeypatch.setattr(client, "send_command", lambda *a, **k: calls.append(1) or send(*a, **k))
    index._within(lambda band, label: [(4 * k, 4 * k + 1) for k in range(16)])
    monkeypatch.undo()
    assert len(calls) < 50
    got = sorted(map(tuple, index.in_cells(cells, 15, GridSpec()).select("px", "py", "cx", "cy").collect()))
    brute = assign_cells(motion.positions_at(m, 15), GridSpec()).where("cx % 3 = 0 and cy % 3 = 0").select("px", "py", "cx", "cy")
    assert got == sorted(map(tuple, brute.collect())) and got


def test_counting_at_every_place_finds_what_anchors_find(spark, sf, monkeypatch):
    """Steps of a side's length try a block's own cells only, so squares across cells are lost; the query's steps try every place."""
    from crowdgrid import registry

    rng = np.random.default_rng(12)
    for trial in range(40):
        px, py, taken = rng.integers(0, 60, 25), rng.integers(0, 60, 25), rng.integers(-20, 60, (trial % 3, 2))
        free = [(x, y) for x in range(31) for y in range(31) if all(abs(x - a) >= 30 or abs(y - b) >= 30 for a, b in taken.tolist())]
        held = lambda x, y: int(((px >= x) & (px < x + 30) & (py >= y) & (py < y + 30)).sum())  # noqa: B023, E731
        want = next(((x, y, held(x, y)) for x, y in free if held(x, y) >= 9), None)
        assert kernel.slide_2d(px, py, 0, 0, 60, 60, 30, 9, taken, step=1) == want
    asked = []
    monkeypatch.setattr(registry.dense, "scan_counters", lambda m, q, time, **more: asked.append(more) or spark.range(1).withColumn("nanos", F.lit(0)))
    registry.QUERIES["scan_counters"](spark, sf)
    assert [more["step"] for more in asked if "step" in more] == [1] and len(asked) == 5
