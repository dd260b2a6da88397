"""Finding dense squares among the points of a block.

A square can be slid right and then up until its left or lower edge meets a point, the far border or a taken square, and
loses no point that way (windows are half-open). So left edges need to be tried only at points' x, at the last place that
fits, and at a side's length before a taken square; lower edges alike. Edges are tried in ascending order, so the first
hit is the least square by x, then y. Runs of left edges are passed over at once: what all their windows together hold bounds
each of them, and halves of a run that the bound leaves are tried in order, so work hardly grows with the product of edges and
points, and the hit is the same. With a ``step``, windows start at the region's edge and every ``step`` units instead: the
literal counting, which can miss squares between two steps, and misses none with steps of one, as places are whole numbers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from crowdgrid.operators.filtering import BLOCK, CONFLICTS, X_PAIR, Y_PAIR

#: Regions of a block (shape, part) in the order of the search: pairs before the whole block.
PAIRS_FIRST = ((X_PAIR, 0), (X_PAIR, 1), (Y_PAIR, 0), (Y_PAIR, 1), (BLOCK, 0))
WHOLE_BLOCK = ((BLOCK, 0),)


def slide_2d(px: np.ndarray, py: np.ndarray, x0: int, y0: int, w: int, h: int, l: int, n_min: int, taken: np.ndarray, step: int = 0) -> tuple[int, int, int] | None:  # noqa: E741
    """The first dense square (x, y, points) inside the region at (x0, y0) of w by h that overlaps no taken square, or None.

    Type 2 is a region of two cells side by side (h = l), type 3 of two above each other, type 4 a whole block.
    """
    if len(px) < n_min or w < l or h < l:
        return None
    top_x, top_y = x0 + w - l, y0 + h - l
    if top_x == x0:  # one left edge: nothing to put in order along x
        inside = (px >= x0) & (px < x0 + l)
        return _lowest(py[inside], x0, y0, top_y, l, n_min, taken, step)
    order = np.argsort(px, kind="stable")  # points that came in order, or in a few runs, cost little
    px, py = px[order], py[order]
    lefts = distinct(np.arange(x0, top_x + 1, step) if step else np.concatenate([px, [top_x], taken[:, 0] - l] if len(taken) else [px, [top_x]]), x0, top_x)
    begin, end = np.searchsorted(px, lefts), np.searchsorted(px, lefts + l)
    enough = end - begin >= n_min
    lefts, begin, end = lefts[enough], begin[enough], end[enough]
    if top_y == y0:  # one lower edge: a window's points are a difference of sums
        below = np.concatenate([[0], np.cumsum((py >= y0) & (py < y0 + l))])
        n = below[end] - below[begin]
        ok = n >= n_min
        for tx, ty in taken.tolist():
            if abs(ty - y0) < l:
                ok &= np.abs(lefts - tx) >= l
        k = int(ok.argmax()) if len(ok) else 0
        return (int(lefts[k]), y0, int(n[k])) if ok.any() else None
    for k in _left_open(px, py, lefts, begin, end, y0, top_y, l, n_min, taken):
        hit = _lowest(py[int(begin[k]) : int(end[k])], int(lefts[k]), y0, top_y, l, n_min, taken, step)
        if hit:
            return hit
    return None


def distinct(values: np.ndarray, first: int, last: int) -> np.ndarray:
    """The different values from first to last, ascending; values mostly in order cost little."""
    values = np.sort(values[(values >= first) & (values <= last)], kind="stable")
    keep = np.ones(len(values), bool)
    np.not_equal(values[1:], values[:-1], out=keep[1:])
    return values[keep]


def _lowest(ys: np.ndarray, a: int, y0: int, top_y: int, l: int, n_min: int, taken: np.ndarray, step: int) -> tuple[int, int, int] | None:  # noqa: E741
    """The lowest dense square with the left edge ``a``, among whose points along x are those of ``ys``."""
    if len(ys) < n_min:
        return None
    ys = np.sort(ys)
    near = taken[np.abs(taken[:, 0] - a) < l, 1] if len(taken) else taken
    lows = distinct(np.arange(y0, top_y + 1, step) if step else np.concatenate([ys, [top_y], near - l] if len(near) else [ys, [top_y]]), y0, top_y)
    n = np.searchsorted(ys, lows + l) - np.searchsorted(ys, lows)
    ok = n >= n_min
    for ty in near.tolist() if len(near) else ():
        ok &= np.abs(lows - ty) >= l
    if not ok.any():
        return None
    k = int(ok.argmax())
    return a, int(lows[k]), int(n[k])


FEW = 4  # left edges that are tried one by one


def _left_open(px, py, lefts, begin, end, y0: int, top_y: int, l: int, n_min: int, taken) -> Iterator[int]:  # noqa: E741
    """Places of the left edges, ascending, whose windows the bound leaves. ``px`` ascends; a window is [begin, end) of the points.

    A run's bound counts the points that lie in any of its windows and in no taken square, in the fullest square's height
    that keeps clear of the taken squares that all of the run's squares would meet in x.
    """
    if not len(lefts):
        return
    if len(lefts) <= FEW:
        yield from range(len(lefts))
        return
    free = np.ones(len(px), bool)
    for tx, ty in taken.tolist():
        free &= ~((px >= tx) & (px < tx + l) & (py >= ty) & (py < ty + l))
    by_y = np.argsort(py)
    by_y = by_y[free[by_y]]
    runs = [(0, len(lefts), by_y)]
    while runs:
        a, z, at = runs.pop()
        at = at[(at >= begin[a]) & (at < end[z - 1])]
        if len(at) < n_min:
            continue
        ys = py[at]
        met = taken[(taken[:, 0] > lefts[z - 1] - l) & (taken[:, 0] < lefts[a] + l), 1] if len(taken) else taken
        lows = np.concatenate([ys, [top_y], met - l]) if len(met) else np.append(ys, top_y)
        lows = lows[(lows >= y0) & (lows <= top_y)]
        n = np.searchsorted(ys, lows + l) - np.searchsorted(ys, lows)
        for ty in met.tolist():
            n[np.abs(lows - ty) < l] = 0
        if n.max(initial=0) < n_min:
            continue
        if z - a == 1:
            yield a
        else:
            half = (a + z) // 2
            runs += [(half, z, at), (a, half, at)]


def every_square(px, py, x0, y0, w, h, l, n_min, taken, step=0) -> list[tuple[int, int, int]]:  # noqa: E741
    """Squares found one after another, each taken before the next search, until none is left; taken points drop out."""
    found = []
    taken = np.asarray(taken, np.int64).reshape(-1, 2)
    if w > l and len(px) >= n_min:
        order = np.argsort(px, kind="stable")  # once: what hits leave stays in order
        px, py = px[order], py[order]
    while (hit := slide_2d(px, py, x0, y0, w, h, l, n_min, taken, step)) is not None:
        found.append(hit)
        taken = np.concatenate([taken, [[hit[0], hit[1]]]])
        left = ~((px >= hit[0]) & (px < hit[0] + l) & (py >= hit[1]) & (py < hit[1] + l))
        px, py = px[left], py[left]
    return found


def block_squares(px, py, bx: int, by: int, l: int, side: int, n_min: int, taken, regions=PAIRS_FIRST) -> list[tuple[int, int, int]]:  # noqa: E741
    """All squares of a block (cells bx, bx + 1 by by, by + 1): those of its pairs of cells first, then those that need the whole block."""
    found: list[tuple[int, int, int]] = []
    taken = np.asarray(taken, np.int64).reshape(-1, 2)
    for shape, part in regions:
        x0, y0, w, h = region_of(bx, by, shape, part, l, side)
        inside = (px >= x0) & (px < x0 + w) & (py >= y0) & (py < y0 + h)
        hits = every_square(px[inside], py[inside], x0, y0, w, h, l, n_min, taken)
        for x, y, _ in hits:
            left = ~((px >= x) & (px < x + l) & (py >= y) & (py < y + l))
            px, py = px[left], py[left]
        if hits:
            taken = np.concatenate([taken, [[x, y] for x, y, _ in hits]])
        found += hits
    return found


def shape_of(x: int, y: int, l: int) -> int:  # noqa: E741
    """1 to 4 by how many cells the square touches, from its place."""
    return {(True, True): 1, (False, True): 2, (True, False): 3, (False, False): 4}[x % l == 0, y % l == 0]


def region_of(bx: int, by: int, shape: int, part: int, l: int, side: int) -> tuple[int, int, int, int]:  # noqa: E741
    """x0, y0, width and height of a candidate, clipped to the space."""
    cx, cy = bx + (part if shape == 3 else 0), by + (part if shape == 2 else 0)
    w, h = l * (2 if shape in (2, 4) else 1), l * (2 if shape in (3, 4) else 1)
    return cx * l, cy * l, min(w, side - cx * l), min(h, side - cy * l)


def scan(cells: dict[tuple[int, int], float], px: np.ndarray, py: np.ndarray, l: int, side: int, n_min: int, cells_first: bool = False, prune: bool = True, combos: str = "blocks", step: int = 0) -> tuple[list[tuple[int, int, int, int]], dict[str, int]]:  # noqa: E741
    """The sequential scan over cells from left to right, top to bottom: answers (x, y, n, shape) and counters.

    A visited cell is the top left corner of its block: the block reaches one cell to the right and one down, so no later
    block needs the corner, which leaves the pool. In the literal order a dense corner is reported and the rest of its block
    skipped; with ``cells_first`` all dense cells are reported before any pair. Shapes that conflict with what a block has given
    aren't searched. Counts are lowered by each answer. Without ``prune`` counts aren't read: every block gets a window query
    (the sweep), with ``combos`` "all" also every cell and pair by itself.

    Counters: windows and movers fetched, areas found in the pool, refinements, the most cells that the pool held.
    """
    size = -(-side // l)
    left = dict(cells) if prune else {}
    place = px // l * (size + 1) + py // l
    order = np.argsort(place * (side + 1) + px)  # along x within a cell, so an area's points are a few runs in order
    px, py, place = px[order], py[order], place[order]
    edges = np.flatnonzero(np.diff(place, prepend=-1, append=-1)) if len(place) else np.zeros(0, np.int64)
    where = {divmod(int(place[a]), size + 1): (a, z) for a, z in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)}  # a cell's points are a slice
    held = lambda c: where.get(c, (0, 0))
    used = np.zeros(len(px), bool)
    answers: list[tuple[int, int, int, int]] = []
    near: dict[tuple[int, int], list[tuple[int, int]]] = {}
    io = {"windows": 0, "fetched": 0, "pool_hits": 0, "refinements": 0, "pool_peak": 0}
    pool: set[tuple[int, int]] = set()

    def fetch(area: list[tuple[int, int]]) -> np.ndarray:
        new = [c for c in area if c not in pool]
        io["pool_hits"] += len(area) - len(new)
        io["windows"] += bool(new)
        io["fetched"] += sum(z - a for a, z in map(held, new))
        pool.update(new)
        io["pool_peak"] = max(io["pool_peak"], len(pool))
        return np.concatenate([np.zeros(0, np.int64), *(a + np.flatnonzero(~used[a:z]) for a, z in map(held, area))])

    def report(x: int, y: int, n: int) -> None:
        answers.append((x, y, n, shape_of(x, y, l)))
        for c in {(cx, cy) for cx in (x // l, (x + l - 1) // l) for cy in (y // l, (y + l - 1) // l)}:
            near.setdefault(c, []).append((x, y))
            a, z = held(c)
            hit = ~used[a:z] & (px[a:z] >= x) & (px[a:z] < x + l) & (py[a:z] >= y) & (py[a:z] < y + l)
            if hit.any():
                used[a:z] |= hit
                if prune:
                    left[c] = left.get(c, 0) - int(hit.sum())

    def free(x: int, y: int, area: list[tuple[int, int]]) -> bool:
        return all(abs(x - ex) >= l or abs(y - ey) >= l for c in area for ex, ey in near.get(c, ()))

    def refine(bx: int, by: int, shape: int, part: int) -> set[int]:
        """Shapes of the squares found in a region of the block whose lower left cell is (bx, by)."""
        x0, y0, w, h = region_of(bx, by, shape, part, l, side)
        area = [(cx, cy) for cx in range(x0 // l, -(-(x0 + w) // l)) for cy in range(y0 // l, -(-(y0 + h) // l))]
        io["refinements"] += 1
        at = fetch(area)
        taken = np.array(sorted({e for c in area for e in near.get(c, ())}), np.int64).reshape(-1, 2)
        hits = every_square(px[at], py[at], x0, y0, w, h, l, n_min, taken, step)
        for x, y, n in hits:
            report(x, y, n)
        return {shape_of(x, y, l) for x, y, _ in hits}

    if cells_first and prune:
        for cx, cy in sorted(cells, key=lambda c: (-c[1], c[0])):
            if cells[cx, cy] >= n_min and cx * l + l <= side and cy * l + l <= side:
                report(cx * l, cy * l, held((cx, cy))[1] - held((cx, cy))[0])
    for top in range(size - 1, -1, -1):
        for bx in range(size):
            by = max(top - 1, 0)  # the row below; the lowest row is a block of its own, without one
            rows = (0,) if top == 0 else (0, 1)
            corner = (bx, top)
            if not prune:
                if combos == "all":
                    for i, j in ((i, j) for i in (0, 1) for j in rows):
                        fetch([(bx + i, by + j)])
                    pairs = [(X_PAIR, j) for j in rows] + ([(Y_PAIR, 0), (Y_PAIR, 1)] if top else [])
                    for shape, part in pairs:
                        refine(bx, by, shape, part)
                refine(bx, by, BLOCK if top else X_PAIR, 0)
                pool.discard(corner)
                continue
            n = {(i, j): left.get((bx + i, by + j), 0) for i in (0, 1) for j in rows}
            at = (0, rows[-1])  # the corner in its block
            if sum(n.values()) < n_min:
                pool.discard(corner)
                continue
            fits = bx * l + l <= side and top * l + l <= side
            if not cells_first and n[at] >= n_min and fits and free(bx * l, top * l, [corner]):
                report(bx * l, top * l, int((~used[slice(*held(corner))]).sum()))
                pool.discard(corner)
                continue
            found: set[int] = set()
            allowed = lambda shape: all((f, shape) not in CONFLICTS for f in found)  # noqa: E731, B023
            for j in reversed(rows):
                if n[0, j] + n[1, j] >= n_min and allowed(X_PAIR):
                    found |= refine(bx, by, X_PAIR, j)
            for i in (0, 1) if top else ():
                if n[i, 0] + n[i, 1] >= n_min and allowed(Y_PAIR):
                    found |= refine(bx, by, Y_PAIR, i)
            if top and allowed(BLOCK):
                refine(bx, by, BLOCK, 0)
            pool.discard(corner)
    return answers, io
