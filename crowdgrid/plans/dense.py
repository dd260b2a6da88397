"""Dense-square queries: a maximal set of disjoint dense squares, by filter and refinement.

``colours`` (default) is the parallel plan. Dense cells are answers first; they are disjoint. Then four rounds take the
blocks of one parity class each: two blocks of a class share no cell, so their squares can't overlap, and each round is one
pass grouped by block. A round sees the answers of earlier rounds near its blocks as taken area; inside a block squares are
found until none is left. Every block has then been searched with all that was known, and later answers only take more, so the
set is maximal after a constant number of rounds. Each round's answers are written to the shared folder, which keeps plans
flat and limits what a lost executor costs. Movers of dense cells have left before, so a block, which is what a group holds,
has fewer than four times the least number of movers, however skewed the data.

Real positions come from a scan of the movers (``dense_squares``), or by key ranges of a motion index, for the cells of
candidate blocks only, with counts from spectra (``dense_squares_indexed``): the two-phase plan as a whole.

``figure`` and ``cells_first`` run the sequential scan in one group: a reference for small grids, whose answers differ but
are as valid.
"""

from __future__ import annotations

import time as clock
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.functions.dct import counts_at
from crowdgrid.functions.grid import assign_cells
from crowdgrid.functions.motion import live_at, positions_at
from crowdgrid.operators.filtering import candidates, dense_cells
from crowdgrid.operators.histogram import count_cells
from crowdgrid.operators.index import MotionIndex
from crowdgrid.operators.kernel import PAIRS_FIRST, WHOLE_BLOCK, block_squares, region_of, scan, shape_of, slide_2d
from crowdgrid.params import DenseQuery, GridSpec, TimeSpec
from crowdgrid.workspace import by_runs, write, written

ORDERS = ("colours", "cells_first", "figure")
CLASSES = ((0, 0), (1, 0), (0, 1), (1, 1))
FOUND = "x0 long, y0 long, n long, shape int"
SEARCHED = "query_id int, x0 long, y0 long, n long, shape int, blocks long, points long, nanos long"
BROADCAST_CELLS = 1 << 20  # cells of candidates that are broadcast, at most


def placed(movers: DataFrame, query: DenseQuery, time: TimeSpec | None) -> DataFrame:
    """``px, py, cx, cy`` of the movers in the space at the query's tick."""
    live = live_at(movers, query.at, time) if time else movers
    return assign_cells(positions_at(live, query.at), query.grid).select("px", "py", "cx", "cy")


def block_cells(blocks: DataFrame, *keys: str) -> DataFrame:
    """The different cells ``cx, cy`` of blocks ``bx, by`` (by ``keys``)."""
    four = F.array(*[F.struct((F.col("bx") + i).alias("cx"), (F.col("by") + j).alias("cy")) for i in (0, 1) for j in (0, 1)])
    return blocks.select(*keys, F.explode(four).alias("c")).select(*keys, "c.cx", "c.cy").distinct()


def fetch(positions: DataFrame, blocks: DataFrame, gone: DataFrame) -> DataFrame:
    """Positions in cells of candidate blocks, without those of cells that are answers."""
    return positions.join(block_cells(blocks), ["cx", "cy"], "left_semi").join(gone.select("cx", "cy"), ["cx", "cy"], "left_anti")


def round_of(points: DataFrame, answers: DataFrame, grid: GridSpec, parity: tuple[int, int], regions=PAIRS_FIRST) -> DataFrame:
    """Squares of one class of blocks, as SEARCHED rows: an answer, or (without place) what a batch of blocks took.

    ``points`` holds ``query_id, need, cx, cy, px, py``, ``answers`` ``query_id, x0, y0``. A point belongs to one block of the class.
    """
    l, side = grid.l, grid.side  # noqa: E741
    px, py = parity
    own = lambda c, p: f"{c} - pmod({c} - {p}, 2)"
    near = lambda c, p: f"explode(sequence({own(f'floor({c} / {l})', p)}, floor({c} / {l}) + 1, 2L))"  # noqa: E731  the class's blocks at the corner's cell or beside it
    mine = points.selectExpr("query_id", f"{own('cx', px)} AS bx", f"{own('cy', py)} AS by", "px AS x", "py AS y", "0 AS taken", "need")
    there = answers.selectExpr("query_id", f"{near('x0', px)} AS bx", "x0", "y0").selectExpr("query_id", "bx", f"{near('y0', py)} AS by", "x0", "y0", "1", "0L")
    both = mine.union(there).where("bx >= -1 and by >= -1")

    def search(c: dict[str, np.ndarray], starts: np.ndarray) -> dict[str, np.ndarray]:
        began = clock.perf_counter_ns()
        found = []
        for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(c["x"])], strict=True):
            held = c["taken"][a:z] == 1
            need = int(c["need"][a:z].max(initial=0))
            if not 0 < need <= (z - a) - int(held.sum()):
                continue
            x, y = c["x"][a:z], c["y"][a:z]
            found += [(int(c["query_id"][a]), *f) for f in block_squares(x[~held], y[~held], int(c["bx"][a]), int(c["by"][a]), l, side, need, np.stack([x[held], y[held]], 1), regions)]
        n = len(found) + 1
        out = {k: np.ma.masked_all(n, t) for k, t in (("query_id", np.int32), ("x0", np.int64), ("y0", np.int64), ("n", np.int64), ("shape", np.int32), ("blocks", np.int64), ("points", np.int64), ("nanos", np.int64))}
        for k, (q, x0, y0, m) in enumerate(found):
            out["query_id"][k], out["x0"][k], out["y0"][k], out["n"][k], out["shape"][k] = q, x0, y0, m, shape_of(x0, y0, l)
        out["blocks"][-1], out["points"][-1], out["nanos"][-1] = len(starts), int((c["taken"] == 0).sum()), clock.perf_counter_ns() - began
        return out

    return by_runs(both, ["query_id", "bx", "by"], SEARCHED, search)


def refined(points: DataFrame, found: DataFrame, avoid: DataFrame | None, grid: GridSpec, regions=PAIRS_FIRST, costs: list[DataFrame] | None = None) -> DataFrame:
    """``found`` (``query_id, x0, y0, n, shape``) and the squares of four rounds; ``costs`` gets each round's rows of work."""
    taken = found.select("query_id", "x0", "y0")
    if avoid is not None:
        taken = taken.unionByName(avoid.select("query_id", "x0", "y0"))
    read, paths, more = points.sparkSession.read.schema(SEARCHED), [], None
    for parity in CLASSES:
        paths.append(write(round_of(points, taken if more is None else taken.unionByName(more.select("query_id", "x0", "y0")), grid, parity, regions), "round"))
        if costs is not None:
            costs.append(read.parquet(paths[-1]).where("x0 is null").select("blocks", "points", "nanos"))
        more = read.parquet(*paths).where("x0 is not null")  # one table of all rounds, so plans don't grow by a union each
    return found.unionByName(more.select("query_id", "x0", "y0", "n", "shape"))


def unfound(positions: DataFrame, answers: DataFrame, query: DenseQuery) -> DataFrame:
    """Dense squares ``x0, y0`` that no answer overlaps, up to one of each block: none if the answers are maximal."""
    points = positions.select(F.lit(0).alias("query_id"), F.lit(query.n_min).cast("long").alias("need"), "cx", "cy", "px", "py")
    taken, out = answers.select(F.lit(0).alias("query_id"), "x0", "y0"), None
    for parity in CLASSES:
        new = round_of(points, taken, query.grid, parity, WHOLE_BLOCK).where("x0 is not null").select("x0", "y0")
        out = new if out is None else out.unionByName(new)
    return out


def first_squares(positions: DataFrame, grid: GridSpec, n_min: int) -> DataFrame:
    """``bx, by, x0, y0, n``: the first square that the kernel finds in each block, by itself."""
    l, side = grid.l, grid.side  # noqa: E741
    around = F.array(*[F.struct((F.col("cx") - i).alias("bx"), (F.col("cy") - j).alias("by")) for i in (0, 1) for j in (0, 1)])
    rows = positions.select("px", "py", F.explode(around).alias("b")).where("b.bx >= 0 and b.by >= 0").select("b.bx", "b.by", "px", "py")

    def search(c: dict[str, np.ndarray], starts: np.ndarray) -> dict[str, np.ndarray]:
        found = []
        for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(c["px"])], strict=True):
            bx, by = int(c["bx"][a]), int(c["by"][a])
            hit = slide_2d(c["px"][a:z], c["py"][a:z], *region_of(bx, by, 4, 0, l, side), l, n_min, np.zeros((0, 2), np.int64))
            if hit:
                found.append((bx, by, *hit))
        return dict(zip(("bx", "by", "x0", "y0", "n"), np.array(found, np.int64).reshape(-1, 5).T, strict=True))

    return by_runs(rows, ["bx", "by"], "bx long, by long, x0 long, y0 long, n long", search)


def _whole(grid: GridSpec):
    return (F.col("cx") * grid.l + grid.l <= grid.side) & (F.col("cy") * grid.l + grid.l <= grid.side)


def two_phases(counts: DataFrame, fetched: Callable[[DataFrame], DataFrame], query: DenseQuery, verify: bool, prune: bool = True, avoid: DataFrame | None = None, regions=PAIRS_FIRST, costs: list[DataFrame] | None = None) -> DataFrame:
    """Filter by ``counts`` (``cx, cy, n``), then refine positions that ``fetched(cells)`` gives for the cells of candidates.

    With ``verify`` the counts are estimates, and dense cells are checked against their movers' positions.
    """
    l, need = query.grid.l, query.n_min  # noqa: E741
    dense = dense_cells(counts, need).where(_whole(query.grid))
    if avoid is not None:
        cell = avoid.select(F.explode(F.array(*[F.struct(F.floor((F.col("x0") + i * (l - 1)) / l).alias("cx"), F.floor((F.col("y0") + j * (l - 1)) / l).alias("cy")) for i in (0, 1) for j in (0, 1)])).alias("c")).select("c.cx", "c.cy").distinct()
        dense = dense.join(cell, ["cx", "cy"], "left_anti")
    if verify:
        dense = dense_cells(fetched(written(dense.select("cx", "cy"), "asked")).groupBy("cx", "cy").agg(F.count("*").alias("n")), need)
    dense = written(dense.select("cx", "cy", F.round("n").cast("long").alias("n")), "dense")
    found = dense.select(F.lit(0).alias("query_id"), (F.col("cx") * l).alias("x0"), (F.col("cy") * l).alias("y0"), "n", F.lit(1).alias("shape"))
    if prune:
        rest = counts.join(dense.select("cx", "cy"), ["cx", "cy"], "left_anti")
        cells = written(block_cells(candidates(rest, query).where("shape = 4")).join(dense.select("cx", "cy"), ["cx", "cy"], "left_anti"), "cells")
        points = fetched(cells)
    else:
        points = fetched(counts.select("cx", "cy")).join(dense.select("cx", "cy"), ["cx", "cy"], "left_anti")
    points = written(points.select(F.lit(0).alias("query_id"), F.lit(need).cast("long").alias("need"), "cx", "cy", "px", "py"), "points")
    avoided = None if avoid is None else avoid.select(F.lit(0).alias("query_id"), "x0", "y0")
    return _finish(refined(points, found, avoided, query.grid, regions, costs), query)


def dense_squares(movers: DataFrame, query: DenseQuery, time: TimeSpec | None = None, order: str = "colours", counts: DataFrame | None = None, verify_cells: bool = True, prune: bool = True, avoid: DataFrame | None = None, issued: int = 0, regions=PAIRS_FIRST, costs: list[DataFrame] | None = None) -> DataFrame:
    """``x0, y0, side, tick, n, shape`` of the answer squares, from a scan of the movers.

    With ``time``, only valid movers count, and a tick outside the look-ahead of ``issued`` is refused. ``counts`` (from spectra
    or a tally) replaces the exact counts of the filter. Estimated dense cells are checked against real positions if
    ``verify_cells``, else trusted (the source of false positives). Without ``prune`` all blocks are searched: the block
    sweep. ``avoid`` holds squares (``x0, y0``) of the same side that answers must not overlap.
    """
    if order not in ORDERS:
        raise ValueError(f"order is one of {ORDERS}")
    if time:
        time.check(issued, query.at)
    positions = placed(movers, query, time)
    estimated = counts is not None
    if not estimated:
        counts = written(positions.groupBy("cx", "cy").agg(F.count("*").alias("n")), "counts")
    if order != "colours":
        return _finish(_scanned(positions, counts, query, order == "cells_first"), query)
    fetched = lambda cells: positions.join(cells, ["cx", "cy"], "left_semi")
    return two_phases(counts, fetched, query, estimated and verify_cells, prune, avoid, regions, costs)


def dense_squares_indexed(index: MotionIndex, spectra: DataFrame, query: DenseQuery, time: TimeSpec, issued: int = 0, verify_cells: bool = True, costs: list[DataFrame] | None = None) -> DataFrame:
    """The two-phase query as a whole: counts restored from spectra with the query's error factor, positions by the index.

    Movers are never scanned: key ranges of the candidates' cells are pushed down to the index's files.
    """
    time.check(issued, query.at)
    counts = written(counts_at(spectra, query.at, query.error_factor).where("n > 0"), "counts")
    return two_phases(counts, lambda cells: index.in_cells(cells, query.at, query.grid, time), query, verify_cells, costs=costs)


def _finish(found: DataFrame, query: DenseQuery) -> DataFrame:
    return found.select("x0", "y0", F.lit(query.grid.l).cast("long").alias("side"), F.lit(query.at).cast("long").alias("tick"), F.col("n").cast("long").alias("n"), F.col("shape").cast("int").alias("shape"))


def _one_group(positions: DataFrame, counts: DataFrame, schema: str, search) -> DataFrame:
    """``search(cells, px, py)`` on all counts and positions at once, in one task; it gives the columns of ``schema``.

    Many tasks pack their batches into arrays first, so the one task is handed few rows, each an array's bytes.
    """
    cells = counts.select(F.col("cx").alias("px"), F.col("cy").alias("py"), F.col("n").cast("double").alias("n"))
    points = positions.select("px", "py", F.lit(None).cast("double").alias("n"))

    def pack(batches):
        import pyarrow as pa

        for batch in batches:
            x, y, n = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("px", "py", "n"))
            at = batch.column("n").is_null().to_numpy(zero_copy_only=False)
            rows = [(x[m].tobytes(), y[m].tobytes(), more) for m, more in ((at, None), (~at, n[~at].tobytes())) if m.any()]
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.binary()) for v in zip(*rows, strict=True)] if rows else [pa.array([], pa.binary())] * 3, names=["px", "py", "n"])

    def run(batches):
        import pyarrow as pa

        parts, held = [], {}
        for batch in batches:
            for x, y, n in zip(*(batch.column(c).to_pylist() for c in ("px", "py", "n")), strict=True):
                x, y = np.frombuffer(x, np.int64), np.frombuffer(y, np.int64)
                if n is None:
                    parts.append((x, y))
                else:
                    held |= zip(zip(x.tolist(), y.tolist(), strict=True), np.frombuffer(n).tolist(), strict=True)
        if held or parts:
            px, py = (np.concatenate(v) for v in zip(*parts, strict=True)) if parts else np.zeros((2, 0), np.int64)
            parts.clear()
            yield pa.RecordBatch.from_pydict(search(held, px, py))

    packed = cells.unionByName(points).mapInArrow(pack, "px binary, py binary, n binary")
    return packed.repartition(1).mapInArrow(run, schema)


def _scanned(positions: DataFrame, counts: DataFrame, query: DenseQuery, cells_first: bool) -> DataFrame:
    """The sequential scan as one group; only for grids whose counts and candidates fit one task."""
    l, side, need = query.grid.l, query.grid.side, query.n_min  # noqa: E741

    def search(cells, px, py):
        found = np.array(scan(cells, px, py, l, side, need, cells_first)[0], np.int64).reshape(-1, 4).T
        return dict(zip(("x0", "y0", "n", "shape"), (*found[:3], found[3].astype(np.int32)), strict=True))

    return _one_group(positions, counts, FOUND, search)


def scan_counters(movers: DataFrame, query: DenseQuery, time: TimeSpec | None = None, **more) -> DataFrame:
    """``answers, windows, fetched, pool_hits, refinements, pool_peak, nanos`` of the sequential scan (``more`` as for ``kernel.scan``)."""
    positions = placed(movers, query, time)
    counts = written(positions.groupBy("cx", "cy").agg(F.count("*").alias("n")), "counts")
    l, side, need = query.grid.l, query.grid.side, query.n_min  # noqa: E741

    def search(cells, px, py):
        began = clock.perf_counter_ns()
        answers, io = scan(cells, px, py, l, side, need, **more)
        return {k: [v] for k, v in {"answers": len(answers), **io, "nanos": clock.perf_counter_ns() - began}.items()}

    return _one_group(positions, counts, "answers long, windows long, fetched long, pool_hits long, refinements long, pool_peak long, nanos long", search)


def dense_squares_multi(movers: DataFrame, query: DenseQuery, levels: int, time: TimeSpec | None = None) -> DataFrame:
    """Squares of sides l, 2l, 4l, ... with the same density: the largest first, smaller ones only where they overlap none.

    A larger answer is avoided as the smaller squares that tile it, so each size stays one run of the same plan.
    """
    out, avoid = None, None
    for k in reversed(range(levels)):
        side = query.grid.l << k
        grid = GridSpec(side, query.grid.side)
        got = dense_squares(movers, DenseQuery(query.rho, query.at, grid, query.strict), time, avoid=avoid)
        out = got if out is None else out.unionByName(got)
        half = side // 2
        tiles = out.select(F.explode(F.expr(f"transform(sequence(0L, pow(side div {half}, 2)::bigint - 1), i -> struct(x0 + (i % (side div {half})) * {half} as x0, y0 + (i div (side div {half})) * {half} as y0))")).alias("s")).select("s.*") if k else None
        avoid = tiles
    return out


def dense_squares_batch(movers: DataFrame, queries: DataFrame, grid: GridSpec, time: TimeSpec | None = None, costs: list[DataFrame] | None = None) -> DataFrame:
    """Answers of many queries (``query_id, n_min, at``) as one plan: keys are prefixed by the query.

    Positions are made once for each different tick; rounds run for all queries together. Cells of candidates are
    broadcast up to BROADCAST_CELLS, so positions are dealt out to queries without a shuffle.
    """
    l = grid.l  # noqa: E741
    asked = F.broadcast(queries.select(F.col("query_id").cast("int"), F.col("n_min").cast("long").alias("need"), F.col("at").cast("long").alias("at")))
    ticks = F.broadcast(queries.select(F.col("at").cast("long").alias("at")).distinct())
    at = movers.crossJoin(ticks)
    if time:
        at = at.where((F.col("at") >= F.col("t_upd")) & (F.col("at") < F.col("t_upd") + time.horizon))
    where = assign_cells(positions_at(at, F.col("at")), grid).select("at", "px", "py", "cx", "cy")
    counts = written(where.groupBy("at", "cx", "cy").agg(F.count("*").alias("n")), "counts").join(asked, "at")
    is_dense = (F.col("n") >= F.col("need")) & _whole(grid)
    dense = written(counts.where(is_dense).select("query_id", "cx", "cy", "n"), "dense")
    around = F.array(*[F.struct((F.col("cx") - i).alias("bx"), (F.col("cy") - j).alias("by")) for i in (0, 1) for j in (0, 1)])
    rest = counts.where(~is_dense).select("query_id", "need", "n", F.struct("at", "cx", "cy").alias("c"), F.explode(around).alias("b")).where("b.bx >= 0 and b.by >= 0")
    blocks = rest.groupBy("query_id", "need", "b.bx", "b.by").agg(F.sum("n").alias("n"), F.collect_list("c").alias("cells")).where("n >= need")
    cells = written(blocks.select("query_id", "need", F.explode("cells").alias("c")).select("query_id", "need", "c.*").distinct(), "cells")  # those with movers, which are not dense
    if cells.count() <= BROADCAST_CELLS:
        cells = F.broadcast(cells)
    points = written(where.join(cells, ["at", "cx", "cy"]).select("query_id", "need", "cx", "cy", "px", "py"), "points")
    found = dense.select("query_id", (F.col("cx") * l).alias("x0"), (F.col("cy") * l).alias("y0"), "n", F.lit(1).alias("shape"))
    found = refined(points, found, None, grid, costs=costs)
    return found.join(asked.select("query_id", "at"), "query_id").select("query_id", "x0", "y0", F.lit(l).cast("long").alias("side"), F.col("at").alias("tick"), "n", "shape")


def threshold(counts: DataFrame, tenths: int) -> int:
    """Least number of movers: ``tenths / 10`` times the mean count of non-empty cells, rounded up."""
    total, cells = counts.agg(F.sum("n"), F.count("*")).first()
    return max(1, -(-tenths * int(total or 0) // (10 * max(1, cells))))


def query_by_mean(movers: DataFrame, tenths: int, at: int = 15, grid=None, time: TimeSpec | None = None, **more) -> DenseQuery:
    grid = grid or GridSpec()
    return DenseQuery.of_count(threshold(count_cells(movers, at, grid, time), tenths), at, grid, **more)
