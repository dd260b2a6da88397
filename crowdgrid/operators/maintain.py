"""Upkeep of spectra under location updates: delete the old trajectory, insert the new one, for whole batches at a time.

Cells that a batch doesn't touch are left as they are. A touched cell is unwrapped once: its lifespan starts now, restored counts get the batch's net changes from now
on, an insertion extends the lifespan to the report's tick plus the horizon with zeros, and the first g coefficients are
made anew. A batch of one update is the per-update form. ``carry`` adds up the largest bound of each spectrum that was
unwrapped, so estimates with error factor 1 stay upper bounds after lossy upkeep.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from crowdgrid.functions.dct import basis, forward, inverse, slack
from crowdgrid.functions.grid import cell_runs
from crowdgrid.operators.histogram import deltas
from crowdgrid.params import GridSpec, TimeSpec
from crowdgrid.schemas import SPECTRUM
from crowdgrid.workspace import by_runs, written

MOTION = ("t_upd", "x", "y", "vx", "vy")


def motion() -> Column:
    return F.struct(*MOTION)


def update_pairs(reports: DataFrame, batch_size: int = 1000, sequence: str = "event_id") -> DataFrame:
    """``mover_id, seq, batch_no, old_m, new_m``: each report with the one that it replaces."""
    order = Window.partitionBy("mover_id").orderBy("t_upd", sequence)
    return reports.select("mover_id", F.col(sequence).alias("seq"), F.floor(F.col(sequence) / batch_size).cast("int").alias("batch_no"), F.lag(motion()).over(order).alias("old_m"), motion().alias("new_m"))


def batch_times(pairs: DataFrame) -> DataFrame:
    """``batch_no, now``: a batch's time is that of its last report; a late batch doesn't turn the clock back. One row for each batch with reports."""
    last = pairs.groupBy("batch_no").agg(F.max("new_m.t_upd").alias("now")).where("now is not null")
    return last.select("batch_no", F.max("now").over(Window.orderBy("batch_no")).alias("now"))


STRIPE = 24  # cells of a stripe; a row holds what a batch changes in one stripe
SLICE = 4096  # trajectories whose ticks are laid out at once
CHANGES = "stripe int, batch_no int, now long, cell binary, until binary, steps binary, tick binary, d binary"


def stays(t_upd: np.ndarray, x: np.ndarray, y: np.ndarray, vx: np.ndarray, vy: np.ndarray, now: int, h: int, l: int, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:  # noqa: E741
    """``row, cell, tick, d``: 1 where a trajectory enters a cell (``cx * n + cy``) from ``now`` on, -1 where it has left; ticks count from now."""
    first, last = np.maximum(t_upd, now) - now, t_upd + h - 1 - now
    ticks = np.arange(max(0, int(last.max(initial=-1)) + 1))
    gone = now - t_upd
    cx, cy = (((p + v * gone)[:, None] + v[:, None] * ticks) // l for p, v in ((x, vx), (y, vy)))
    inside = (cx >= 0) & (cx < n) & (cy >= 0) & (cy < n) & (ticks >= first[:, None]) & (ticks <= last[:, None])
    cell = np.full((len(x), len(ticks) + 2), -1, np.int64)
    cell[:, 1:-1] = np.where(inside, cx * n + cy, -1)
    row, tick = np.nonzero(cell[:, 1:] != cell[:, :-1])
    left, entered = cell[row, tick], cell[row, tick + 1]
    a, b = entered >= 0, left >= 0
    return np.concatenate([row[a], row[b]]), np.concatenate([entered[a], left[b]]), np.concatenate([tick[a], tick[b]]), np.repeat([1, -1], [a.sum(), b.sum()])


def summed(key: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different keys, ascending, and the sum of ``d`` for each."""
    if len(key) and int(key.max()) < 8 * len(key) + (1 << 16):  # most keys are there: no need to sort
        seen = np.flatnonzero(np.bincount(key))
        return seen, np.rint(np.bincount(key, d)[seen]).astype(np.int64)
    keys, place = np.unique(key, return_inverse=True)
    return keys, np.rint(np.bincount(place, d, len(keys))).astype(np.int64)


def batch_changes(updates: DataFrame, grid: GridSpec, time: TimeSpec) -> DataFrame:
    """The net changes of all batches (``batch_no, now, old_m, new_m``), as CHANGES rows.

    Reports are dealt by batch, and a task lays out whole batches, so a report is shuffled once whatever the cells that it
    meets. A row holds arrays: the stripe's cells that the batch touches, the end of the lifespan that its insertions ask of
    each (0 without one), the number of steps of each, and the steps' ticks and changes.
    """
    h, l, n = time.horizon, grid.l, grid.cells  # noqa: E741
    stripes = -(-n * n // STRIPE)
    kinds = [("old", -1), ("new", 1)]
    flat = [F.col(f"{k}_m").isNotNull().cast("int").alias(k) for k, _ in kinds]
    flat += [F.coalesce(F.col(f"{k}_m.{c}"), F.lit(0)).cast("long").alias(f"{k}_{c}") for k, _ in kinds for c in MOTION]

    def lay(c: dict[str, np.ndarray], starts: np.ndarray) -> dict:
        out: dict = {k.split()[0]: [] for k in CHANGES.split(", ")}
        for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(c["now"])], strict=True):
            now = int(c["now"][a])
            ahead = max((int(c[f"{k}_t_upd"][a:z].max(initial=now)) for k, _ in kinds), default=now) - now
            wide, parts, ends = h + ahead + 1, [], []
            for k, sign in kinds:
                at = a + np.flatnonzero(c[k][a:z])
                for i in range(0, len(at), SLICE):
                    t, *motions = (c[f"{k}_{x}"][at[i : i + SLICE]] for x in MOTION)
                    row, cell, tick, d = stays(t, *motions, now, h, l, n)
                    cell = cell % stripes * STRIPE + cell // stripes  # by stripes
                    parts.append(summed(cell * wide + tick, d * sign))
                    if sign > 0:
                        ends.append((cell[d > 0], t[row[d > 0]] + h))
            key, d = summed(*(np.concatenate(v) for v in zip(*parts, strict=True))) if parts else (np.zeros(0, np.int64),) * 2
            cell, steps = np.unique(key // wide, return_counts=True)
            until = np.zeros(len(cell), np.int64)
            for where, end in ends:
                np.maximum.at(until, np.searchsorted(cell, where), end)
            stripe = np.unique(cell // STRIPE)
            edge = np.append(np.searchsorted(cell, stripe * STRIPE), len(cell))
            step = np.concatenate([[0], np.cumsum(steps)])[edge]
            own = (cell % STRIPE * stripes + cell // STRIPE).astype(np.int64)
            columns = {"cell": (own, edge), "until": (until, edge), "steps": (steps.astype(np.int32), edge), "tick": ((key % wide).astype(np.int32), step), "d": (d, step)}
            for name, (v, e) in columns.items():
                out[name] += [v[i:j].tobytes() for i, j in zip(e[:-1].tolist(), e[1:].tolist(), strict=True)]
            out["stripe"].append(stripe.astype(np.int32))
            out["batch_no"].append(np.full(len(stripe), c["batch_no"][a], np.int32))
            out["now"].append(np.full(len(stripe), now, np.int64))
        import pyarrow as pa

        return {k: pa.array(v, pa.binary()) if k not in ("stripe", "batch_no", "now") else np.concatenate(v) for k, v in out.items()}

    return by_runs(updates.select(F.col("batch_no").cast("int").alias("batch_no"), F.col("now").cast("long").alias("now"), *flat), ["batch_no"], CHANGES, lay)


def net_changes(updates: DataFrame, grid: GridSpec, time: TimeSpec, now: Column) -> DataFrame:
    """``cx, cy, steps`` (array of tick, d), ``until`` (end of the lifespan that insertions ask for; null without one)."""
    h = time.horizon
    old = updates.where("old_m is not null").select("old_m.*")
    new = updates.where("new_m is not null").select("new_m.*")
    gone = deltas(old, grid, F.greatest(F.col("t_upd"), now), F.col("t_upd") + h - 1, F.lit(-1))
    come = deltas(new, grid, F.greatest(F.col("t_upd"), now), F.col("t_upd") + h - 1, F.lit(1))
    steps = gone.unionByName(come).groupBy("cx", "cy", "tick").agg(F.sum("d").alias("d"))
    lists = steps.groupBy("cx", "cy").agg(F.array_sort(F.collect_list(F.struct("tick", "d"))).alias("steps"))  # at most 2 * horizon entries
    ends = cell_runs(new, grid, F.greatest(F.col("t_upd"), now), F.col("t_upd") + h - 1, ["t_upd"]).groupBy("cx", "cy").agg((F.max("t_upd") + h).alias("until"))
    return lists.join(ends, ["cx", "cy"], "left")


LIFESPANS = ("shrink", "pad")


def _arrays(batch) -> dict[str, np.ndarray]:
    """Numeric columns of a batch as arrays; a missing spectrum has length 0, a missing end is 0."""
    out = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in ("cx", "cy")}
    for c, kind in (("life_start", np.int64), ("life_len", np.int64), ("tail_max", np.float64), ("carry", np.float64), ("until", np.int64)):
        out[c] = batch.column(c).fill_null(0).to_numpy(zero_copy_only=False).astype(kind)
    return out


@lru_cache(maxsize=4096)
def _peak(g: int, length: int, skip: int) -> float:
    """The largest bound from tick ``skip`` on, of a spectrum with g coefficients whose largest trimmed one is 1."""
    return float(slack(np.ones(1), g, length)[skip:].max(initial=0))


def padded(coefs: list, g: int) -> tuple[np.ndarray, np.ndarray]:
    """Lists of coefficients (or None) as rows of one matrix, filled up with zeros, and their lengths."""
    kept = np.array([len(x) if x is not None else 0 for x in coefs], np.int64)
    out = np.zeros((len(coefs), max(g, int(kept.max(initial=0)))))
    for k, x in enumerate(coefs):
        out[k, : kept[k]] = x if x is not None else ()
    return out, kept


def unwrapped(c: dict[str, np.ndarray], coefs: np.ndarray, now: int, h: int, g: int, lifespan: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Coefficients (padded rows), their numbers, lengths, trimmed maxima and carries of touched cells after the changes ``row, tick, d``.

    Lifespans start now. One matrix product for all cells with one lifespan, and one for all with one new length, 0 where nothing is left.
    """
    start, length, kept_before = c["life_start"], c["life_len"], c["kept"]
    cells = len(start)
    skips = now - start
    if ((skips < 0) & (length > 0)).any():
        raise ValueError("a lifespan starts after now")
    end = np.maximum(np.where(length > 0, start + length, now), np.where(c["until"] > 0, c["until"], now))
    end = np.full_like(end, now + h) if lifespan == "pad" else end
    size = end - now
    width = int(max(0, size.max(initial=0)))
    values, carry = np.zeros((cells, width + 1)), c["carry"].copy()
    alive = np.flatnonzero((skips >= 0) & (skips < length))  # of the others nothing is left
    most = int(length.max(initial=0)) + 1
    kind = (skips[alive] * most + length[alive]) * most + kept_before[alive]
    for one in np.unique(kind).tolist():
        at = alive[kind == one]
        skip, n, kept = one // most // most, one // most % most, one % most
        old = inverse(coefs[at, :kept], n)[:, skip:]
        values[at, : old.shape[1]] = old[:, :width]
        if kept < n:
            carry[at] += np.abs(c["tail_max"][at]) * _peak(kept, n, skip)
    inside = c["tick"] < end[c["row"]]
    change = np.zeros_like(values)
    np.add.at(change, (c["row"][inside], np.maximum(0, c["tick"][inside] - now)), c["d"][inside])
    values += np.cumsum(change, axis=1)
    coef, tail = np.zeros((cells, g)), np.zeros(cells)
    for n in np.unique(size[size > 0]).tolist():
        at = np.flatnonzero(size == n)
        out = forward(values[at, :n])
        kept = min(g, n)
        tail[at] = np.abs(out[:, kept:]).max(1, initial=0)
        coef[at, :kept] = out[:, :kept]
    size = np.maximum(size, 0)
    return coef, np.minimum(size, g), size, tail, carry


def maintain(spectra: DataFrame, updates: DataFrame, grid: GridSpec, time: TimeSpec, now: int, g: int, lifespan: str = "shrink") -> DataFrame:
    """Spectra after the updates (``old_m, new_m``; either may be null) that arrive by ``now``.

    Cells that no update touches pass by. The others are worked on in Arrow batches. Lifespans ``shrink`` to what is known, or are filled up with zeros to
    the whole horizon (``pad``, which takes one basis only but compacts less well).
    """
    if lifespan not in LIFESPANS:
        raise ValueError(f"the lifespan is one of {LIFESPANS}")
    h = time.horizon
    changes = net_changes(updates, grid, time, F.lit(now).cast("long"))
    touched = changes.join(spectra, ["cx", "cy"], "left")

    def apply(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            c = _arrays(batch)
            steps = batch.column("steps")
            row = np.repeat(np.arange(batch.num_rows), steps.value_lengths().to_numpy(zero_copy_only=False))
            flat = steps.flatten()
            c |= {"row": row} | {k: flat.field(k).to_numpy(zero_copy_only=False) for k in ("tick", "d")}
            coefs, c["kept"] = padded(batch.column("coef").to_pylist(), g)
            coef, kept, c["life_len"], c["tail_max"], c["carry"] = unwrapped(c, coefs, now, h, g, lifespan)
            c["life_start"] = np.full(batch.num_rows, now, np.int64)
            live = np.flatnonzero(c["life_len"] > 0)
            columns = {k: pa.array(c[k][live].astype(np.int32) if k == "life_len" else c[k][live]) for k in ("cx", "cy", "life_start", "life_len")}
            columns |= {"coef": pa.array([coef[k, : kept[k]] for k in live], pa.list_(pa.float64())), "tail_max": pa.array(c["tail_max"][live]), "carry": pa.array(c["carry"][live])}
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    rows = touched.select("cx", "cy", "life_start", "life_len", "coef", "tail_max", "carry", "steps", "until")
    return spectra.join(changes.select("cx", "cy"), ["cx", "cy"], "left_anti").unionByName(rows.mapInArrow(apply, SPECTRUM))


def empty_spectra(spark) -> DataFrame:
    return spark.createDataFrame([], SPECTRUM)


def run_batches(spectra: DataFrame, pairs: DataFrame, grid: GridSpec, time: TimeSpec, g: int, batches: int, lifespan: str = "shrink", times: DataFrame | None = None) -> DataFrame:
    """Spectra after the batches in order, at ``times`` (``batch_times`` of the pairs unless given).

    A cell's spectrum depends on its own changes only, and on the times of the batches that touch it. So there is one job for
    all batches: cells are dealt out by stripes, and a task walks the batches in order, all its touched cells together.
    """
    if lifespan not in LIFESPANS:
        raise ValueError(f"the lifespan is one of {LIFESPANS}")
    h, n = time.horizon, grid.cells
    stripes = -(-n * n // STRIPE)
    pairs = pairs.where(F.col("batch_no") < batches)
    changes = batch_changes(pairs.join(F.broadcast(batch_times(pairs) if times is None else times), "batch_no"), grid, time)
    extra = ("life_start", "life_len", "coef", "tail_max", "carry")
    none = lambda kind: F.lit(None).cast(kind)
    kinds = dict(spectra.dtypes)
    named = [k.split() for k in CHANGES.split(", ")]
    begin = spectra.select(F.expr(f"cast((cx * {n} + cy) % {stripes} AS int)").alias("stripe"), F.lit(-1).alias("batch_no"), *[none(t).alias(k) for k, t in named[2:]], "cx", "cy", *extra)
    rows = begin.unionByName(changes.select("*", *[none(kinds[c]).alias(c) for c in ("cx", "cy", *extra)]))

    def walk(parts: Iterator) -> Iterator:
        import pyarrow as pa

        place: dict[int, int] = {}  # of a cell in the arrays
        state = {k: np.zeros(64, t) for k, t in (("life_start", np.int64), ("life_len", np.int64), ("kept", np.int64), ("tail_max", np.float64), ("carry", np.float64))}
        coefs = np.zeros((64, g))
        open_, pending = None, []

        def places(cells: list[int]) -> np.ndarray:
            nonlocal coefs
            at = np.array([place.setdefault(k, len(place)) for k in cells], np.int64)
            while len(place) > len(coefs):
                coefs = np.concatenate([coefs, np.zeros_like(coefs)])
                for k, v in state.items():
                    state[k] = np.concatenate([v, np.zeros_like(v)])
            return at

        def begun(batch) -> None:
            """Take over spectra as they are."""
            nonlocal coefs
            x, y = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("cx", "cy"))
            at = places((x * n + y).tolist())
            given, state["kept"][at] = padded(batch.column("coef").to_pylist(), g)
            if given.shape[1] > coefs.shape[1]:
                coefs = np.pad(coefs, ((0, 0), (0, given.shape[1] - coefs.shape[1])))
            coefs[at, : given.shape[1]] = given
            for c in ("life_start", "life_len", "tail_max", "carry"):
                state[c][at] = batch.column(c).to_numpy(zero_copy_only=False)

        def fold() -> None:
            """Apply the open batch's changes to the cells that it touches."""
            nonlocal pending
            if not pending:
                return
            cell, until, steps, tick, d = (np.concatenate(v) for v in zip(*pending, strict=True))
            at = places(cell.tolist())
            c = {k: v[at] for k, v in state.items()} | {"until": until, "row": np.repeat(np.arange(len(at)), steps), "tick": tick.astype(np.int64) + open_, "d": d}
            coef, state["kept"][at], state["life_len"][at], tail, carry = unwrapped(c, coefs[at], open_, h, g, lifespan)
            live = state["life_len"][at] > 0
            coefs[at] = 0
            coefs[at, :g] = coef
            state["life_start"][at], state["tail_max"][at], state["carry"][at] = open_, np.where(live, tail, 0), np.where(live, carry, 0)
            pending = []

        last = None
        for batch in parts:
            number = batch.column("batch_no").to_numpy()
            first = int(np.searchsorted(number, 0))
            if first:
                begun(batch.slice(0, first))
            batch, number = batch.slice(first), number[first:]
            if not len(number):
                continue
            arrays = [[np.frombuffer(v.as_buffer(), t) for v in batch.column(c)] for c, t in (("cell", np.int64), ("until", np.int64), ("steps", np.int32), ("tick", np.int32), ("d", np.int64))]
            now = batch.column("now").to_numpy()
            edge = np.flatnonzero(np.concatenate([[True], number[1:] != number[:-1]]))
            for a, z in zip(edge.tolist(), [*edge[1:].tolist(), len(number)], strict=True):
                if last != number[a]:
                    fold()
                    last, open_ = number[a], int(now[a])
                pending += zip(*(v[a:z] for v in arrays), strict=True)
        fold()
        cells = np.fromiter(place, np.int64, len(place))
        live = np.flatnonzero(state["life_len"][: len(cells)] > 0)
        columns = {"cx": cells[live] // n, "cy": cells[live] % n, "life_start": state["life_start"][live], "life_len": state["life_len"][live].astype(np.int32)}
        columns = {k: pa.array(v) for k, v in columns.items()} | {"coef": pa.array([coefs[k, : state["kept"][k]] for k in live], pa.list_(pa.float64()))}
        columns |= {k: pa.array(state[k][live]) for k in ("tail_max", "carry")}
        yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    return written(rows.repartition("stripe").sortWithinPartitions("batch_no", "stripe").mapInArrow(walk, SPECTRUM), "spectra")


def maintain_linear(coefficients: DataFrame, updates: DataFrame, grid: GridSpec, time: TimeSpec, g: int, start: int, length: int, now: int) -> DataFrame:
    """``cx, cy, k, coef`` after the updates, for one fixed lifespan: the transform is linear, so stays from ``now`` on are added and taken off."""
    first, last = F.greatest(F.col("t_upd"), F.lit(now).cast("long")), F.least(F.col("t_upd") + time.horizon - 1, F.lit(start + length - 1).cast("long"))
    part = lambda c, sign: linear_coefficients(cell_runs(updates.where(F.col(c).isNotNull()).select(f"{c}.*"), grid, first, last, []), g, start, length).withColumn("coef", sign * F.col("coef"))
    return coefficients.unionByName(part("old_m", -1)).unionByName(part("new_m", 1)).groupBy("cx", "cy", "k").agg(F.sum("coef").alias("coef"))


def linear_coefficients(runs: DataFrame, g: int, start: int, length: int) -> DataFrame:
    """``cx, cy, k, coef``: coefficients straight from runs, as the transform is linear; no unwrapping, no drift.

    A run adds to coefficient k the difference of two prefix sums of the basis; the table of those has g * (length + 1) rows.
    """
    spark = runs.sparkSession
    sums = np.concatenate([np.zeros((g, 1)), np.cumsum(basis(length)[:g], axis=1)], axis=1)
    table = F.broadcast(spark.createDataFrame([(k, sums[k].tolist()) for k in range(g)], "k int, p array<double>"))
    a, b = (F.col("t_in") - start).cast("int"), (F.col("t_out") - start).cast("int")
    return runs.crossJoin(table).groupBy("cx", "cy", "k").agg(F.sum(F.element_at("p", b + 2) - F.element_at("p", a + 1)).alias("coef"))


def maintenance_cost(updates: DataFrame, grid: GridSpec, time: TimeSpec) -> DataFrame:
    """One row: updates, and cells touched per deletion and insertion over the horizon."""
    h = time.horizon
    each = updates.where("new_m is not null").select("new_m.*").withColumn("id", F.monotonically_increasing_id())
    runs = cell_runs(each, grid, F.col("t_upd"), F.col("t_upd") + h - 1, ["id"])
    per = runs.groupBy("id").agg(F.countDistinct("cx", "cy").alias("cells"))
    return per.agg(F.count("*").alias("updates"), F.avg("cells").alias("cells_per_update"), F.max("cells").alias("most_cells"))
