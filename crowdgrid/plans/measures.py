"""Accuracy and cost measures, and the audit of answer sets. Squares meet squares and points by neighbouring-cell keys."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.operators.kernel import distinct
from crowdgrid.params import GridSpec
from crowdgrid.workspace import by_runs


def _corner(side: int):
    return F.floor(F.col("x0") / side).alias("ax"), F.floor(F.col("y0") / side).alias("ay")


def _spread(squares: DataFrame, side: int, steps=(-1, 0, 1)) -> DataFrame:
    """Each square under the cells around its corner: overlapping squares have corner cells that differ by one at most."""
    ax, ay = F.floor(F.col("x0") / side), F.floor(F.col("y0") / side)
    around = F.array(*[F.struct((ax + i).alias("ax"), (ay + j).alias("ay")) for i in steps for j in steps])
    return squares.withColumn("_c", F.explode(around)).select("*", "_c.ax", "_c.ay").drop("_c")


def overlapping(a: DataFrame, b: DataFrame, side: int) -> DataFrame:
    """Pairs of squares (``x0, y0`` and ``bx0, by0``) that overlap."""
    left = a.select("x0", "y0", *_corner(side))
    right = _spread(b.select("x0", "y0"), side).select(F.col("x0").alias("bx0"), F.col("y0").alias("by0"), "ax", "ay")
    return left.join(right, ["ax", "ay"]).where((F.abs(F.col("x0") - F.col("bx0")) < side) & (F.abs(F.col("y0") - F.col("by0")) < side)).select("x0", "y0", "bx0", "by0")


def covered(positions: DataFrame, squares: DataFrame, side: int) -> DataFrame:
    """Positions inside any of disjoint squares (``x0, y0`` of the square appended): equi join on cells, then the exact test."""
    spread = _spread(squares.select("x0", "y0"), side, (0, 1)).select(F.col("x0"), F.col("y0"), F.col("ax").alias("cx"), F.col("ay").alias("cy"))
    return positions.join(spread, ["cx", "cy"]).where((F.col("px") >= F.col("x0")) & (F.col("px") < F.col("x0") + side) & (F.col("py") >= F.col("y0")) & (F.col("py") < F.col("y0") + side))


def true_counts(answers: DataFrame, positions: DataFrame, side: int) -> DataFrame:
    """``x0, y0, n_true`` of each answer; 0 where nobody is."""
    n = covered(positions, answers, side).groupBy("x0", "y0").agg(F.count("*").alias("n_true"))
    return answers.select("x0", "y0").join(n, ["x0", "y0"], "left").select("x0", "y0", F.coalesce("n_true", F.lit(0)).alias("n_true"))


def fp_rate(answers: DataFrame, positions: DataFrame, side: int, n_min: int) -> float:
    """Percentage of reported squares with fewer movers than needed."""
    wrong, total = true_counts(answers, positions, side).agg(F.count_if(F.col("n_true") < n_min), F.count("*")).first()
    return 100.0 * wrong / total if total else 0.0


def represented(truth: DataFrame, answers: DataFrame, side: int) -> DataFrame:
    return overlapping(truth, answers, side).select("x0", "y0").distinct()


def fn_rate(answers: DataFrame, truth: DataFrame, side: int) -> float:
    """Percentage of correct squares that no reported square overlaps (answer sets are not unique)."""
    total = truth.count()
    return 100.0 * (total - represented(truth, answers, side).count()) / total if total else 0.0


answer_loss = fn_rate


def set_rates(estimated: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """One row: sizes of two candidate sets, and the percentages only in the first (of it) and missing from it (of the second)."""
    both = estimated.select(*keys).distinct().withColumn("e", F.lit(1)).join(exact.select(*keys).distinct().withColumn("x", F.lit(1)), keys, "full")
    n = both.agg(F.count("e").alias("estimated"), F.count("x").alias("exact"), F.count_if(F.col("x").isNull()).alias("fp"), F.count_if(F.col("e").isNull()).alias("fn"))
    pct = lambda a, b: F.when(F.col(b) > 0, 100.0 * F.col(a) / F.col(b)).otherwise(0.0)
    return n.select("estimated", "exact", pct("fp", "estimated").alias("fp_rate"), pct("fn", "exact").alias("fn_rate"))


ENTRIES = 1 << 20  # counts that are held at once: left edges by heights of a block's movers


def window_counts(px: np.ndarray, py: np.ndarray, xs: np.ndarray, ys: np.ndarray, l: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:  # noqa: E741
    """Some of the ascending left edges ``xs`` and, for each of them and each of the lower edges ``ys``, the points of the square of side l.

    From one left edge to the next few points come and go, so a square costs a few sums whatever it holds.
    """
    if not len(xs) or not len(ys):
        return
    order = np.argsort(px, kind="stable")
    px, heights = px[order], np.unique(py)
    rank = np.searchsorted(heights, py[order])
    begin, end = np.searchsorted(px, xs), np.searchsorted(px, xs + l)
    lo, hi = np.searchsorted(heights, ys), np.searchsorted(heights, ys + l)
    wide = len(heights) + 1
    rows = max(1, ENTRIES // max(wide, len(ys)))
    for a in range(0, len(xs), rows):
        z = min(len(xs), a + rows)
        steps = np.zeros((z - a, wide), np.int32)
        np.add.at(steps, (0, rank[begin[a] : end[a]] + 1), 1)
        for edges, d in ((end, 1), (begin, -1)):
            moved = np.arange(edges[a], edges[z - 1])
            np.add.at(steps, (np.searchsorted(edges[a:z], moved, side="right"), rank[moved] + 1), d)
        below = np.cumsum(np.cumsum(steps, 0, dtype=np.int32), 1, dtype=np.int32)
        yield xs[a:z], below[:, hi] - below[:, lo]


def _edges(c: dict[str, np.ndarray], a: int, z: int, l: int, side: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:  # noqa: E741
    """For x and y: a block's movers, and the edges at movers or as far as the block goes; those on borders of cells come last."""
    out = []
    for p, b in (("px", "bx"), ("py", "by")):
        v, first = c[p][a:z], int(c[b][a]) * l
        last = min(first + l, side - l)
        at = np.unique(np.append(v, last))
        at = at[(at >= first) & (at <= last)]
        out.append((v, at[at % l != 0], at[at % l == 0]))
    return out


def _around_blocks(positions: DataFrame, *more: Column) -> DataFrame:
    around = F.array(*[F.struct((F.col("cx") - i).alias("bx"), (F.col("cy") - j).alias("by")) for i in (0, 1) for j in (0, 1)])
    return positions.select("px", "py", *more, F.explode(around).alias("b")).where("b.bx >= 0 and b.by >= 0").select("b.bx", "b.by", "px", "py", *[m for m in ("taken",) if more])


def _squares(edges: list[tuple[np.ndarray, np.ndarray, np.ndarray]], l: int, border: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:  # noqa: E741
    """Left edges, lower edges and counts (rows: left edges) of a block's squares: those with an edge on a border of cells, or the others."""
    (px, xi, xb), (py, yi, yb) = edges
    if not border:
        for at, n in window_counts(px, py, xi, yi, l):
            yield at, yi, n
        return
    ys = np.sort(np.concatenate([yi, yb]))
    for at, n in window_counts(px, py, xb, ys, l):
        yield at, ys, n
    for at, n in window_counts(py, px, yb, xi, l):
        yield xi, at, n.T


def dense_anchors(positions: DataFrame, grid: GridSpec, n_min: int) -> DataFrame:
    """``x0, y0, n`` of every dense square whose left and lower edges are at movers' coordinates or as far as the block goes.

    These are all dense squares up to sliding, most of them overlapping: what a disjoint answer avoids. Their number grows
    with the square of a block's movers. Only squares with an edge on a border of cells come from several blocks and
    are made different by a shuffle; the others are handed over as they are found.
    """
    l, side = grid.l, grid.side  # noqa: E741

    def search(border: bool):
        def make(c: dict[str, np.ndarray], starts: np.ndarray) -> Iterator[dict[str, np.ndarray]]:
            for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(c["px"])], strict=True):
                if z - a < n_min:
                    continue
                for xs, ys, n in _squares(_edges(c, a, z, l, side), l, border):
                    i, j = np.nonzero(n >= n_min)
                    if len(i):
                        yield {"x0": xs[i], "y0": ys[j], "n": n[i, j].astype(np.int64)}

        return make

    found = [by_runs(_around_blocks(positions), ["bx", "by"], "x0 long, y0 long, n long", search(border)) for border in (False, True)]
    return found[0].unionByName(found[1].distinct())


LEFTS = 32  # left edges of a run that is counted square by square
POINTS = 256  # points up to which that is a product of two small matrices


def dense_pairs(px: np.ndarray, py: np.ndarray, xs: np.ndarray, ys: np.ndarray, l: int, n_min: int) -> int:  # noqa: E741
    """How many squares of side l with a left edge of ``xs`` and a lower edge of ``ys`` (both ascending) hold ``n_min`` points.

    For a run of left edges, the points that all of its windows share bound each square from below, and those that any of them
    holds from above. Squares that the bounds leave open are counted in halves of the run, in short runs one by one.
    """
    if not len(xs) or not len(ys) or len(px) < n_min:
        return 0
    if len(ys) == 1:
        px, py, xs, ys = py, px, ys, xs
    if len(xs) == 1:
        v = np.sort(py[(px >= xs[0]) & (px < xs[0] + l)])
        return int(np.count_nonzero(np.searchsorted(v, ys + l) - np.searchsorted(v, ys) >= n_min))
    total, by_y = 0, np.argsort(py, kind="stable")
    runs = [(xs, ys, px[by_y], py[by_y])]
    while runs:
        xs, ys, px, py = runs.pop()
        some = (px >= xs[0]) & (px < xs[-1] + l)
        px, py = px[some], py[some]
        if len(px) < n_min:
            continue
        if len(xs) <= LEFTS:
            if len(px) <= POINTS:
                in_x, in_y = ((v >= e[:, None]) & (v < e[:, None] + l) for v, e in ((px, xs), (py, ys)))
                total += int(np.count_nonzero(in_x.astype(np.float32) @ in_y.T.astype(np.float32) >= n_min))
            else:
                total += sum(int(np.count_nonzero(n >= n_min)) for _, n in window_counts(px, py, xs, ys, l))
            continue
        every = py[(px >= xs[-1]) & (px < xs[0] + l)]
        least = np.searchsorted(every, ys + l) - np.searchsorted(every, ys)
        most = np.searchsorted(py, ys + l) - np.searchsorted(py, ys)
        total += len(xs) * int(np.count_nonzero(least >= n_min))
        ys = ys[(least < n_min) & (most >= n_min)]
        if len(ys):
            half = len(xs) // 2
            runs += [(xs[:half], ys, px, py), (xs[half:], ys, px, py)]
    return total


def lost_pairs(px: np.ndarray, py: np.ndarray, xs: np.ndarray, ys: np.ndarray, l: int, n_min: int, taken: np.ndarray) -> int:  # noqa: E741
    """The same for squares that overlap none of the ``taken`` ones (rows of x, y)."""
    if not len(xs) or not len(ys):
        return 0
    meets, over = np.abs(xs[:, None] - taken[:, 0]) < l, np.abs(taken[:, 1, None] - ys) < l
    cuts = [0, *(np.flatnonzero((meets[1:] != meets[:-1]).any(1)) + 1).tolist(), len(xs)]
    return sum(dense_pairs(px, py, xs[a:z], ys[~over[meets[a]].any(0)], l, n_min) for a, z in zip(cuts[:-1], cuts[1:], strict=True))


def _anchors_of(cell: Callable[[int, int], tuple[np.ndarray, np.ndarray]], cx: int, cy: int, l: int, side: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:  # noqa: E741
    """Left and lower edges of ``dense_anchors`` with the corner in one cell; a square is in one of these products only.

    ``cell`` gives a cell's points. A corner on a border of cells comes from the blocks to the left or below as well, whose
    edges go as far as that border.
    """
    first, most = (cx * l, cy * l), side - l
    if min(cx, cy) < 0 or max(first) > most:
        return
    inner, at_border = {}, {}  # by axis and by how far the block lies off along the other axis or both
    for axis in (0, 1):
        for k in (0, 1):
            along = (lambda i: cell(cx - k + i, cy)) if axis else (lambda i: cell(cx, cy - k + i))
            v = np.concatenate([along(0)[axis], along(1)[axis]])
            v = distinct(np.append(v, most) if most < first[axis] + l else v, first[axis], most)
            on = len(v) > 0 and v[0] == first[axis]
            inner[axis, k], at_border[axis, 0, k] = v[1:] if on else v, on
            at_border[axis, 1, k] = first[axis] > 0
    border = tuple(np.array([f]) for f in first)
    from_blocks = lambda axis: [inner[1 - axis, off] for off in (0, 1) if at_border[axis, off, 0]]
    yield inner[0, 0], inner[1, 0]
    if v := from_blocks(0):
        yield border[0], distinct(np.concatenate(v), 0, most)
    if v := from_blocks(1):
        yield distinct(np.concatenate(v), 0, most), border[1]
    if any(at_border[0, i, j] and at_border[1, j, i] for i in (0, 1) if i <= cx for j in (0, 1) if j <= cy):
        yield border


SPAN = 4  # cells along a tile's edge
FAULTS = ("anchors", "unrepresented", "overlap_pairs", "below", "wrong_n", "outside")


def audit_all(positions: DataFrame, answers: DataFrame, grid: GridSpec, n_min: int) -> DataFrame:
    """One row: ``anchors``, the number of ``dense_anchors``, ``unrepresented``, that of those which no answer overlaps, and the faults of ``audit``.

    One pass over tiles of cells. A tile gets the movers and the answers of its cells and of the cells around it, and
    speaks for the squares with their corner in it, so nothing has to be made different afterwards and no square is written out.
    """
    l, side = grid.l, grid.side  # noqa: E741
    near = lambda c: f"explode(sequence(floor(({c} - 1) / {SPAN}), floor(({c} + 1) / {SPAN})))"
    rows = positions.selectExpr("cx", "cy", "px", "py", "0 AS taken", "0L AS n").union(answers.selectExpr(f"floor(x0 / {l})", f"floor(y0 / {l})", "x0", "y0", "1", "coalesce(n, -1L)"))
    rows = rows.selectExpr(f"{near('cx')} AS gx", "cy", "px", "py", "taken", "n").selectExpr("gx", f"{near('cy')} AS gy", "px", "py", "taken", "n")

    def tile(gx: int, gy: int, px: np.ndarray, py: np.ndarray, squares: np.ndarray) -> np.ndarray:
        place = (px // l - (gx * SPAN - 1)) * (SPAN + 2) + (py // l - (gy * SPAN - 1))
        order = np.argsort(place, kind="stable")
        px, py = px[order], py[order]
        at = np.searchsorted(place[order], np.arange((SPAN + 2) ** 2 + 1))

        def cell(cx: int, cy: int) -> tuple[np.ndarray, np.ndarray]:
            k = (cx - gx * SPAN + 1) * (SPAN + 2) + cy - gy * SPAN + 1
            return px[at[k] : at[k + 1]], py[at[k] : at[k + 1]]

        def block(cx: int, cy: int) -> list[np.ndarray]:
            return [np.concatenate(v) for v in zip(*(cell(cx + i, cy + j) for i in (0, 1) for j in (0, 1)), strict=True)]

        corners, out = squares[:, :2] // l, np.zeros(len(FAULTS), np.int64)
        for cx in range(gx * SPAN, gx * SPAN + SPAN):
            for cy in range(gy * SPAN, gy * SPAN + SPAN):
                x, y = block(cx, cy)
                off = np.abs(corners - [cx, cy]).max(1)
                beside, own = squares[off <= 1], squares[off == 0]
                for xs, ys in _anchors_of(cell, cx, cy, l, side) if len(x) >= n_min else ():
                    out[0] += dense_pairs(x, y, xs, ys, l, n_min)
                    out[1] += 0 if len(own) else lost_pairs(x, y, xs, ys, l, n_min, beside)  # corners in one cell: the squares overlap
                for x0, y0, n in own.tolist():
                    true = np.count_nonzero((x >= x0) & (x < x0 + l) & (y >= y0) & (y < y0 + l))
                    meets = beside[(np.abs(beside[:, :2] - [x0, y0]) < l).all(1), :2]
                    # Each pair is seen from both squares, so in halves it is one; so are two answers at one place.
                    out[2:] += [len(meets) - 1, true < n_min, true != n, x0 < 0 or y0 < 0 or x0 + l > side or y0 + l > side]
        return out

    def search(c: dict[str, np.ndarray], starts: np.ndarray) -> dict[str, np.ndarray]:
        out = np.zeros(len(FAULTS), np.int64)
        for a, z in zip(starts.tolist(), [*starts[1:].tolist(), len(c["px"])], strict=True):
            taken = c["taken"][a:z] == 1
            squares = np.stack([c[k][a:z][taken] for k in ("px", "py", "n")], 1)
            out += tile(int(c["gx"][a]), int(c["gy"][a]), c["px"][a:z][~taken], c["py"][a:z][~taken], squares)
        return {k: out[i : i + 1] for i, k in enumerate(FAULTS)}

    found = by_runs(rows, ["gx", "gy"], ", ".join(f"{k} long" for k in FAULTS), search)
    total = {k: f"coalesce(sum({k}), 0L)" for k in FAULTS} | {"overlap_pairs": "ceil(coalesce(sum(overlap_pairs), 0L) / 2)"}
    return found.agg(*[F.expr(f"CAST({v} AS LONG)").alias(k) for k, v in total.items()])


def audit(answers: DataFrame, positions: DataFrame, grid: GridSpec, n_min: int, anchors: DataFrame | None = None) -> DataFrame:
    """One row of zeros if the answers are right: ``overlap_pairs, below, wrong_n, outside, unrepresented`` (the last with anchors only)."""
    l = grid.l  # noqa: E741
    n = true_counts(answers, positions, l).join(answers.select("x0", "y0", "n"), ["x0", "y0"])
    pairs = overlapping(answers, answers, l).where("x0 <> bx0 or y0 <> by0").agg((F.count("*") / 2).cast("long").alias("overlap_pairs"))
    twice = answers.groupBy("x0", "y0").count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("twice"))
    checks = n.agg(F.count_if(F.col("n_true") < n_min).alias("below"), F.count_if(F.col("n_true") != F.col("n")).alias("wrong_n"))
    outside = answers.agg(F.count_if((F.col("x0") < 0) | (F.col("y0") < 0) | (F.col("x0") + l > grid.side) | (F.col("y0") + l > grid.side)).alias("outside"))
    out = pairs.crossJoin(twice).crossJoin(checks).crossJoin(outside).select((F.col("overlap_pairs") + F.col("twice")).alias("overlap_pairs"), "below", "wrong_n", "outside")
    if anchors is not None:
        lost = anchors.select("x0", "y0").join(represented(anchors, answers, l), ["x0", "y0"], "left_anti").agg(F.count("*").alias("unrepresented"))
        out = out.crossJoin(lost)
    return out


def fidelity(tally: DataFrame, spectra: DataFrame) -> DataFrame:
    """One row: root mean square and largest error of restored counts, and the mean bound, over all cells and ticks of the lifespans."""
    from crowdgrid.functions.dct import restore_at, slack_at

    ticks = F.sequence(F.col("life_start"), F.col("life_start") + F.col("life_len") - 1)
    s = spectra.withColumn("tick", F.explode(ticks)).select("cx", "cy", "tick", restore_at(F.col("tick")).alias("s"), slack_at(F.col("tick")).alias("b"))
    e = s.join(tally, ["cx", "cy", "tick"], "left").withColumn("e", F.coalesce("n", F.lit(0)) - F.col("s"))
    return e.agg(F.sqrt(F.avg(F.col("e") * F.col("e"))).alias("rmse"), F.max(F.abs("e")).alias("max_error"), F.avg("b").alias("mean_slack"), F.count_if(F.abs("e") > F.col("b") + 1e-6).alias("beyond_slack"))


def space_ratio(spectra: DataFrame) -> DataFrame:
    """Stored values of spectra (coefficients and three scalars) against one count per tick."""
    return spectra.agg(F.sum(F.size("coef") + 3).cast("long").alias("stored"), F.sum("life_len").cast("long").alias("counts")).withColumn("saved", 1 - F.col("stored") / F.col("counts"))
