"""The experiments, each as a small table of measured rows."""

from __future__ import annotations

import time as clock

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from crowdgrid.carriers import movers
from crowdgrid.functions.dct import compress, counts_at, restore_all, truncate
from crowdgrid.functions.grid import assign_cells
from crowdgrid.functions.motion import latest as motion_latest
from crowdgrid.functions.motion import positions_at
from crowdgrid.operators.filtering import dense_cells
from crowdgrid.operators.histogram import build_tally, count_cells, pack, tally_at
from crowdgrid.operators.index import MotionIndex
from crowdgrid.operators.maintain import batch_times, empty_spectra, maintain, maintenance_cost, run_batches, update_pairs
from crowdgrid.params import PARAMS, DenseQuery, GridSpec, TimeSpec
from crowdgrid.plans.baselines import cells_only, io_counters
from crowdgrid.plans.dense import dense_squares, dense_squares_indexed, placed, query_by_mean, threshold
from crowdgrid.plans.measured import kernel_time, page_reads
from crowdgrid.plans.measures import fn_rate, fp_rate, set_rates
from crowdgrid.workspace import written

TENTHS = tuple(int(10 * m) for m in PARAMS["multiples"])


def query_set(spark: SparkSession, counts: DataFrame, n: int = 100) -> DataFrame:
    """``query_id, n_min, at``: thresholds and look-aheads in turn."""
    needs = [threshold(counts, x) for x in TENTHS]
    return spark.createDataFrame([(k, needs[k % len(needs)], 7 * k % PARAMS["ahead"]) for k in range(n)], "query_id int, n_min long, at long")


def example_snapshot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The example map: 50 destinations, side 25, twice the mean."""
    m = movers(spark, sf_dir, "orders")
    return dense_squares(m, query_by_mean(m, 20), TimeSpec())


def full_spectra(m: DataFrame, grid: GridSpec, time: TimeSpec) -> tuple[DataFrame, DataFrame]:
    """The tally and spectra with all coefficients, both written once for a sweep."""
    tally = written(build_tally(m, grid, time), "tally")
    return tally, written(compress(pack(tally, 0, time.horizon), time.horizon), "spectra")


def fidelity_curve(spark: SparkSession, sf_dir: str, gs: tuple[int, ...] = (10, 20)) -> DataFrame:
    """``g, cell, tick, n, s``: real and restored counts of the cells nearest 1.6 and 2.4 times the mean at tick 0."""
    grid, time = GridSpec(), TimeSpec()
    tally, full = full_spectra(movers(spark, sf_dir, "orders"), grid, time)
    now = tally_at(tally, 0)
    chosen = None
    for tenths in (16, 24):
        one = now.orderBy(F.abs(F.col("n") - threshold(now, tenths)), "cx", "cy").limit(1).select("cx", "cy", F.lit(tenths).alias("cell"))
        chosen = one if chosen is None else chosen.unionByName(one)
    out = None
    for g in gs:
        s = restore_all(truncate(full, g).join(chosen.select("cx", "cy"), ["cx", "cy"], "left_semi")).join(chosen, ["cx", "cy"])
        row = s.join(tally, ["cx", "cy", "tick"], "left").select(F.lit(g).alias("g"), "cell", "tick", F.coalesce("n", F.lit(0)).alias("n"), F.round("s", 6).alias("s"))
        out = row if out is None else out.unionByName(row)
    return out


def coef_sweep(spark: SparkSession, sf_dir: str, gs: tuple[int, ...] = (1, 2, 5, 10, 15, 20, 45, 90), tenths: tuple[int, ...] = (16, 20, 24), error_factors: tuple[float, ...] = (0.0,), at: int = 15, carrier: str = "orders") -> DataFrame:
    """``g, error_factor, tenths, fp_rate, fn_rate`` of dense cells, and ``fetched`` by candidates; one transform for all rows."""
    grid, time = GridSpec(), TimeSpec()
    tally, full = full_spectra(movers(spark, sf_dir, carrier), grid, time)
    exact = written(tally_at(tally, at), "counts")
    rows = []
    for g in gs:
        cut = truncate(full, g)
        for e in error_factors:
            estimate = written(counts_at(cut, at, e), "estimate")
            for x in tenths:
                q = DenseQuery.of_count(threshold(exact, x), at, grid)
                r = set_rates(dense_cells(estimate, q.n_min), dense_cells(exact, q.n_min), ["cx", "cy"]).first()
                io = io_counters(estimate, q, exact=exact).first()
                rows.append((g, e, x, r.fp_rate, r.fn_rate, int(io.fetched_two_phase), int(io.windows_two_phase)))
    return spark.createDataFrame(rows, "g int, error_factor double, tenths int, fp_rate double, fn_rate double, fetched long, windows long")


def error_factor_sweep(spark: SparkSession, sf_dir: str, gs: tuple[int, ...] = (1, 2, 5, 10, 15, 20, 45, 90), factors: tuple[float, ...] = (0.0, 0.25, 0.5, 0.75, 1.0)) -> DataFrame:
    return coef_sweep(spark, sf_dir, gs, (20,), factors)


def re_reports(m: DataFrame, rounds: int, update: int) -> DataFrame:
    """Movers that report again every ``update`` ticks: ``batch_no`` (round), ``old_m``, ``new_m``. They turn round at each report."""
    out, at = None, m.select("mover_id", "t_upd", "x", "y", "vx", "vy")
    for k in range(rounds):
        old = F.struct("t_upd", "x", "y", "vx", "vy")
        t = F.col("t_upd") + update
        x, y = F.col("x") + F.col("vx") * update, F.col("y") + F.col("vy") * update
        turned = at.select("mover_id", F.lit(k).alias("batch_no"), old.alias("old_m"), F.struct(t.alias("t_upd"), x.alias("x"), y.alias("y"), (-F.col("vx")).alias("vx"), (-F.col("vy")).alias("vy")).alias("new_m"))
        out = turned if out is None else out.unionByName(turned)
        at = turned.select("mover_id", "new_m.*")
    return out


def in_batches(reports: DataFrame, size: int) -> DataFrame:
    """Reports of one round with ``batch_no`` anew: runs of ``size`` in the order of their ticks, then movers.

    Ranks are taken within a tick; the counts of earlier ticks, at most one row for each tick, are added.
    """
    ticks = reports.groupBy(F.col("new_m.t_upd").alias("_t")).agg(F.count("*").alias("_n"))
    before = ticks.select("_t", (F.sum("_n").over(Window.orderBy("_t")) - F.col("_n")).alias("_before"))
    rank = F.row_number().over(Window.partitionBy("_t").orderBy("mover_id")) - 1
    ranked = reports.withColumn("_t", F.col("new_m.t_upd")).join(F.broadcast(before), "_t").withColumn("_rank", rank + F.col("_before"))
    return ranked.withColumn("batch_no", F.floor(F.col("_rank") / size).cast("int")).drop("_t", "_before", "_rank")


def drift_sweep(spark: SparkSession, sf_dir: str, g: int = 20, rounds: int = 4, batch: int = 1000, tenths: int = 20) -> DataFrame:
    """``tick, fp_rate, fn_rate, carry``: accuracy while spectra are kept up to date by batches of updates, probed after each update interval."""
    grid, time = GridSpec(), TimeSpec()
    m = written(movers(spark, sf_dir, "orders"), "movers")
    _, full = full_spectra(m, grid, time)
    spectra, pairs = truncate(full, g), re_reports(m, rounds, time.update)
    rows = []
    for k in range(rounds):
        mine = written(in_batches(pairs.where(F.col("batch_no") == k), batch), "round")
        last = mine.agg(F.max("batch_no")).first()[0]
        spectra = run_batches(spectra, mine, grid, time, g, 0 if last is None else last + 1)
        at = (k + 1) * time.update - 1 + 10
        exact = written(count_cells(mine.select("new_m.*"), at, grid), "counts")
        need = threshold(exact, tenths)
        r = set_rates(dense_cells(counts_at(spectra, at), need), dense_cells(exact, need), ["cx", "cy"]).first()
        rows.append((at, r.fp_rate, r.fn_rate, spectra.agg(F.max("carry")).first()[0]))
    return spark.createDataFrame(rows, "tick int, fp_rate double, fn_rate double, carry double")


def pruning_compare(spark: SparkSession, sf_dir: str, carrier: str = "orders", destinations: int = 50, tenths: tuple[int, ...] = (*TENTHS, 40, 80), l: int = 25_000, need: int | None = None, where: str = "") -> DataFrame:  # noqa: E741
    """``tenths, n_min`` and the I/O counters of the two-phase query and the block sweep."""
    grid = GridSpec(l)
    counts = written(count_cells(movers(spark, sf_dir, carrier, destinations, where=where), 15, grid), "counts")
    total = counts.agg(F.sum("n")).first()[0] or 0
    out = None
    for x in tenths:
        n_min = need or threshold(counts, x)
        row = io_counters(counts, DenseQuery.of_count(n_min, 15, grid)).select(F.lit(x).alias("tenths"), F.lit(n_min).cast("long").alias("n_min"), F.lit(total).cast("long").alias("movers"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def loss_compare(spark: SparkSession, sf_dir: str, tenths: tuple[int, ...] = (*TENTHS, 40)) -> DataFrame:
    """``tenths, squares, cells, loss_two_phase, loss_cells_only`` in percent of correct squares without a reported one."""
    m = movers(spark, sf_dir, "orders")
    rows = []
    for x in tenths:
        q = query_by_mean(m, x)
        truth = dense_squares(m, q, order="cells_first")
        truth = written(truth, "truth")
        ours, theirs = dense_squares(m, q), cells_only(m, q)
        rows.append((x, truth.count(), theirs.count(), fn_rate(ours, truth, q.grid.l), fn_rate(theirs, truth, q.grid.l)))
    return spark.createDataFrame(rows, "tenths int, squares long, cells long, loss_two_phase double, loss_cells_only double")


def threshold_size_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Threshold by window side; thresholds are densities, so the least number grows with the area."""
    out = None
    for l in PARAMS["side"]:  # noqa: E741
        row = pruning_compare(spark, sf_dir, tenths=TENTHS, l=l).withColumn("side", F.lit(l))
        out = row if out is None else out.unionByName(row)
    return out


def doubled(m: DataFrame) -> DataFrame:
    """Twice the movers: each again, a third of the space away."""
    moved = m.withColumns({c: F.pmod(F.col(c) + 333_333, F.lit(1_000_000).cast("long")) for c in ("x", "y")})
    return m.unionByName(moved)


def size_sweep(spark: SparkSession, sf_dir: str, steps: int = 6) -> DataFrame:
    """Growing shares of ``lineitem`` at one density threshold, and in the end all of it doubled (share ``2 * steps``)."""
    grid = GridSpec()
    whole = movers(spark, sf_dir, "lineitem")
    need, out = threshold(written(count_cells(whole, 15, grid), "counts"), 16), None
    q = DenseQuery.of_count(need, 15, grid)
    for j in (*range(1, steps + 1), 2 * steps):
        m = doubled(whole) if j > steps else movers(spark, sf_dir, "lineitem", where=f" WHERE l_orderkey % {steps} < {j}")
        counts = written(count_cells(m, 15, grid), "counts")
        total = counts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        row = io_counters(counts, q).select(F.lit(j).alias("share"), F.lit(need).cast("long").alias("n_min"), F.lit(total).cast("long").alias("movers"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def measured_reads(spark: SparkSession, m: DataFrame, grid: GridSpec, tenths: tuple[int, ...], ticks: int = 30, need: int | None = None) -> DataFrame:
    """``tenths`` and the mean page reads of a query, over ``ticks`` look-aheads, of the two-phase query and the sweep.

    100 queries use each look-ahead and threshold in turn; queries with the same two cost the same, so each is run once.
    """
    time = TimeSpec()
    index = MotionIndex.build(m, time)
    at = m.crossJoin(F.broadcast(spark.range(ticks).withColumnRenamed("id", "at")))
    counts = written(assign_cells(positions_at(at, F.col("at")), grid).groupBy("at", "cx", "cy").agg(F.count("*").alias("n")), "counts")
    first = counts.where("at = 15") if ticks > 15 else counts.where("at = 0")
    needs = {x: need or threshold(first, x) for x in tenths}
    asked = spark.createDataFrame([(n, t) for n in sorted(set(needs.values())) for t in range(ticks)], "n_min long, at long")
    per = written(page_reads(index, counts, asked, grid), "reads")
    names = spark.createDataFrame(list(needs.items()), "tenths int, n_min long")
    mean = lambda c: F.round(F.avg(c), 2).alias(c)
    return per.join(F.broadcast(names), "n_min").groupBy("tenths", "n_min").agg(*[mean(f"{k}_{p}") for p in ("two_phase", "sweep") for k in ("windows", "touched", "reads")])


def pruning_measured(spark: SparkSession, sf_dir: str, tenths: tuple[int, ...] = TENTHS) -> DataFrame:
    """Page reads of both plans for each threshold, over all look-aheads, and their ratio."""
    got = measured_reads(spark, movers(spark, sf_dir, "orders"), GridSpec(), tenths)
    return got.withColumn("ratio", F.round(F.col("reads_sweep") / F.greatest(F.col("reads_two_phase"), F.lit(1.0)), 2))


def threshold_size_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page reads and kernel time by threshold and window side, one look-ahead for the time."""
    m, out = movers(spark, sf_dir, "orders"), None
    for l in PARAMS["side"]:  # noqa: E741
        row = measured_reads(spark, m, GridSpec(l), TENTHS).withColumn("side", F.lit(l))
        out = row if out is None else out.unionByName(row)
    times = [(l, x, *kernel_time(m, query_by_mean(m, x, 15, GridSpec(l)))) for l in PARAMS["side"] for x in (TENTHS[0], TENTHS[-1])]  # noqa: E741
    return out.join(spark.createDataFrame(times, "side int, tenths int, ms_two_phase double, ms_sweep double, points_two_phase long, points_sweep long"), ["side", "tenths"], "left")


def skew_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page reads and kernel time by the number of destinations, at one threshold."""
    need, out, times = threshold(count_cells(movers(spark, sf_dir, "orders"), 15, GridSpec()), 16), None, []
    for d in PARAMS["destinations"]:
        m = movers(spark, sf_dir, "orders", d)
        row = measured_reads(spark, m, GridSpec(), (16,), need=need).withColumn("destinations", F.lit(d))
        out = row if out is None else out.unionByName(row)
        times.append((d, *kernel_time(m, DenseQuery.of_count(need, 15, GridSpec()))))
    return out.join(spark.createDataFrame(times, "destinations int, ms_two_phase double, ms_sweep double, points_two_phase long, points_sweep long"), "destinations")


def size_measured(spark: SparkSession, sf_dir: str, steps: int = 6, ticks: int = 5) -> DataFrame:
    """Page reads and kernel time by the number of movers (``lineitem`` in shares, then doubled), at one threshold."""
    grid = GridSpec()
    every = written(movers(spark, sf_dir, "lineitem", extra=f", l_orderkey % {steps} AS part"), "movers")  # derived once, not for each pass over a share
    whole = every.drop("part")
    need, out, times = threshold(count_cells(whole, 15, grid), 16), None, []
    for j in (*range(2, steps + 1, 2), 2 * steps):
        m = doubled(whole) if j > steps else every.where(F.col("part") < j).drop("part")
        row = measured_reads(spark, m, grid, (16,), ticks, need).withColumn("share", F.lit(j))
        out = row if out is None else out.unionByName(row)
        times.append((j, *kernel_time(m, DenseQuery.of_count(need, 15, grid))))
    return out.join(spark.createDataFrame(times, "share int, ms_two_phase double, ms_sweep double, points_two_phase long, points_sweep long"), "share")


def answer_rates(spark: SparkSession, sf_dir: str, gs: tuple[int, ...] = (1, 5, 10, 20), tenths: tuple[int, ...] = (16, 20, 24), at: int = 15) -> DataFrame:
    """``g, tenths, squares, fp_rate, fn_rate`` of the answer squares that the query gives on spectra, with trusted cells.

    False positives are reported squares with too few movers; misses are squares of the exact query that no reported one overlaps.
    """
    grid, time = GridSpec(), TimeSpec()
    m = movers(spark, sf_dir, "orders")
    tally, full = full_spectra(m, grid, time)
    exact, index, rows = written(tally_at(tally, at), "counts"), MotionIndex.build(m, time), []
    for x in tenths:
        q = DenseQuery.of_count(threshold(exact, x), at, grid)
        positions, truth = placed(m, q, time), written(dense_squares(m, q, time), "truth")
        for g in gs:
            got = written(dense_squares_indexed(index, truncate(full, g), q, time, verify_cells=False), "answers")
            rows.append((g, x, got.count(), fp_rate(got, positions, grid.l, q.n_min), fn_rate(got, truth, grid.l)))
    return spark.createDataFrame(rows, "g int, tenths int, squares long, fp_rate double, fn_rate double")


def drift_events(spark: SparkSession, sf_dir: str, g: int = 20, batch: int = 1000, probes: int = 4) -> DataFrame:
    """Accuracy while the event stream keeps spectra up to date in batches: after each of ``probes`` equal parts of the batches.

    Movers whose report is older than the horizon are gone; ``expired`` counts them.
    """
    grid, time = GridSpec(50_000), TimeSpec()
    reports = written(movers(spark, sf_dir, "events", extra=", event_id"), "reports")
    pairs = written(update_pairs(reports, batch).select("batch_no", "old_m", "new_m"), "pairs")
    times = written(batch_times(pairs), "times")
    last = times.agg(F.max("batch_no")).first()[0]
    count = 0 if last is None else last + 1
    ends = [k for k in range(count) if (k + 1) * probes % count < probes]
    clock_at = {r.batch_no: int(r.now) for r in times.where(F.col("batch_no").isin(ends)).collect()}
    spectra, rows, begin = empty_spectra(spark), [], 0
    for k in ends:
        if k not in clock_at:
            continue  # a batch without reports: its part goes on
        now = clock_at[k]
        spectra = run_batches(spectra, pairs.where(F.col("batch_no").between(begin, k)), grid, time, g, k + 1, times=times)
        begin = k + 1
        newest = written(motion_latest(reports.where(F.col("event_id") < (k + 1) * batch), now), "newest")
        exact = written(count_cells(newest, now, grid, time), "counts")
        r = set_rates(dense_cells(counts_at(spectra, now), 2), dense_cells(exact, 2), ["cx", "cy"]).first()
        rows.append((k, now, newest.where(F.col("t_upd") + time.horizon <= now).count(), float(r.fp_rate), float(r.fn_rate)))
    return spark.createDataFrame(rows, "batch_no int, tick long, expired long, fp_rate double, fn_rate double")


def skew_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numbers of destinations: fewer make the movers more skewed. The threshold is that of 50 destinations at 1.6 times the mean."""
    need = threshold(count_cells(movers(spark, sf_dir, "orders"), 15, GridSpec()), 16)
    out = None
    for d in PARAMS["destinations"]:
        row = pruning_compare(spark, sf_dir, "orders", d, (16,), need=need).withColumn("destinations", F.lit(d))
        out = row if out is None else out.unionByName(row)
    return out


def upkeep_cost(spark: SparkSession, sf_dir: str, batch: int = 1000) -> DataFrame:
    """``update, horizon``, cells touched and milliseconds of an insertion and of a deletion, by one batch of each on the spectra of all orders."""
    rows = []
    for u in PARAMS["update"]:
        time, grid = TimeSpec(u, PARAMS["ahead"]), GridSpec()
        m = movers(spark, sf_dir, "orders", update=u)
        spectra = written(compress(pack(build_tally(m, grid, time), 0, time.horizon), 20), "spectra")
        reports = in_batches(re_reports(m, 1, u), batch).where("batch_no = 0")
        for kind, gone in (("insert", "old_m"), ("delete", "new_m")):
            part = written(reports.select(*[F.lit(None).cast(reports.schema[c].dataType).alias(c) if c == gone else F.col(c) for c in ("old_m", "new_m")]), "batch")
            n, now = part.count(), reports.agg(F.max("new_m.t_upd")).first()[0]
            if not n:
                continue
            began = clock.perf_counter()
            written(maintain(spectra, part, grid, time, min(int(now), u), 20), "spectra")
            spent = (clock.perf_counter() - began) * 1000 / n
            cost = maintenance_cost(part.select(F.coalesce("new_m", "old_m").alias("new_m")), grid, time).first()
            rows.append((u, time.horizon, kind, n, float(cost.cells_per_update), spent))
    return spark.createDataFrame(rows, "update int, horizon int, kind string, updates long, cells_per_update double, ms_per_update double")


def maintenance_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``update, horizon`` and the cells that an update touches."""
    out = None
    for u in PARAMS["update"]:
        time = TimeSpec(u, PARAMS["ahead"])
        m = movers(spark, sf_dir, "orders", update=u)
        row = maintenance_cost(re_reports(m, 1, u), GridSpec(), time).select(F.lit(u).alias("update"), F.lit(time.horizon).alias("horizon"), "updates", F.round("cells_per_update", 6).alias("cells_per_update"), "most_cells")
        out = row if out is None else out.unionByName(row)
    return out
