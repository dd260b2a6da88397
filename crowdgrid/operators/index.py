"""The motion index: a Parquet layout in phases and speed bands, ordered by a space-filling curve, and window queries at a tick.

A mover is filed under the phase of its report time, with its place at the phase's label time, and under a band of its speed,
so that slow movers' windows grow little. A window at tick t is enlarged by the band's top speed times the time to the
label, turned into ranges of curve keys, and pushed down to the scan; the exact test follows. A page is a run of
``NODE`` entries of a file, as a node of a tree would hold. Any other index over current positions can take its place.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crowdgrid.functions.grid import assign_cells, hilbert_key, z_key
from crowdgrid.functions.motion import live_at, positions_at
from crowdgrid.params import GridSpec, TimeSpec
from crowdgrid.workspace import fresh_folder

CURVES = {"hilbert": hilbert_key, "zorder": z_key}
MAX_RANGES = 16  # of one phase and band
BANDS = 4  # speeds up to 1/8, 1/4, 1/2 and all of the top
NODE = 200


class MotionIndex:
    def __init__(self, spark: SparkSession, path: str, labels: dict[int, int], speed: int, curve: str, bits: int, side: int):
        self.spark, self.path, self.labels, self.speed, self.curve, self.bits, self.side = spark, path, labels, speed, curve, bits, side

    @classmethod
    def build(cls, movers: DataFrame, time: TimeSpec, phases: int = 3, curve: str = "hilbert", bits: int = 6, side: int = 1_000_000, path: str | None = None) -> MotionIndex:
        spark = movers.sparkSession
        span = -(-time.update // phases)
        cell = -(-side // (1 << bits))
        speed = F.greatest(F.abs("vx"), F.abs("vy"))
        top = movers.agg(F.max(speed)).first()[0] or 0
        band = sum(((speed * (1 << k) > top).cast("int") for k in range(1, BANDS)), F.lit(0))
        filed = movers.withColumns({"phase": F.floor(F.col("t_upd") / span).cast("int"), "band": band}).withColumn("label", (F.col("phase") + 1).cast("long") * span)
        at = positions_at(filed, F.col("label"))
        inside = lambda c: F.greatest(F.lit(0), F.least(F.lit((1 << bits) - 1), F.floor(F.col(c) / cell))).cast("long")
        keyed = at.withColumn("curve_key", CURVES[curve](inside("px"), inside("py"), bits)).drop("px", "py", "tick", "label")
        path = path or fresh_folder(spark, "index")
        keyed.repartitionByRange("phase", "band", "curve_key").sortWithinPartitions("phase", "band", "curve_key").write.partitionBy("phase", "band").parquet(path)
        labels = {r["phase"]: (r["phase"] + 1) * span for r in spark.read.parquet(path).select("phase").distinct().collect()}
        return cls(spark, path, labels, top, curve, bits, side)

    def reach(self, band: int, ticks: int) -> int:
        """How far a mover of a band gets from its filed place."""
        return -(-self.speed // (1 << (BANDS - 1 - band))) * abs(ticks)

    def _spans(self, keys: list[int]) -> list[tuple[int, int]]:
        """Ranges of the sorted keys; the closest are joined while there are more than MAX_RANGES, so the predicate stays small."""
        out: list[list[int]] = []
        for k in keys:
            if out and k == out[-1][1] + 1:
                out[-1][1] = k
            else:
                out.append([k, k])
        if len(out) > MAX_RANGES:
            gaps = sorted(sorted(range(1, len(out)), key=lambda j: out[j - 1][1] - out[j][0])[: MAX_RANGES - 1])
            out = [[out[a][0], out[b - 1][1]] for a, b in zip([0, *gaps], [*gaps, len(out)], strict=True)]
        return [(a, b) for a, b in out]

    def _clamp(self, v: int) -> int:
        return max(0, min((1 << self.bits) - 1, v // -(-self.side // (1 << self.bits))))

    def ranges(self, rect: tuple[int, int, int, int], reach: int) -> list[tuple[int, int]]:
        """Curve key ranges of a window enlarged by ``reach`` on each side; border cells hold what lies outside the space."""
        xs = range(self._clamp(rect[0] - reach), self._clamp(rect[2] - 1 + reach) + 1)
        ys = range(self._clamp(rect[1] - reach), self._clamp(rect[3] - 1 + reach) + 1)
        return self._spans(sorted(curve_point(self.curve, x, y, self.bits) for x in xs for y in ys))

    def _within(self, spans) -> Column:
        """Rows whose key is in ``spans(band, label)``; one SQL text, as a call to the JVM for each range takes longer than the read."""
        hits = []
        for phase, label in self.labels.items():
            for band in range(BANDS):
                keys = " OR ".join(f"curve_key BETWEEN {a} AND {b}" for a, b in spans(band, label))
                hits += [f"(phase = {phase} AND band = {band} AND ({keys}))"] if keys else []
        return F.expr(" OR ".join(hits) or "false")

    def rows(self) -> DataFrame:
        return self.spark.read.parquet(self.path)

    def window(self, rect: tuple[int, int, int, int], t: int, columns: list[str] | None = None) -> DataFrame:
        """Movers inside the half-open rectangle (x0, y0, x1, y1) at tick t, with ``px, py``."""
        near = self.rows().where(self._within(lambda band, label: self.ranges(rect, self.reach(band, t - label))))
        at = positions_at(near, t).where(F.col("px").between(rect[0], rect[2] - 1) & F.col("py").between(rect[1], rect[3] - 1))
        return at.select(*(columns or ["mover_id", "px", "py"]))

    def key_cells(self, cells: DataFrame, grid: GridSpec) -> np.ndarray:
        """Which of the index's own cells the given cells ``cx, cy`` meet: a bit map of 4^bits places, whatever the number of cells."""
        n, size = 1 << self.bits, -(-self.side // (1 << self.bits))
        place = lambda c, more: F.least(F.lit(n - 1), F.floor((F.col(c) * grid.l + more) / size)).cast("int")
        spread = lambda c: F.sequence(place(c, 0), place(c, grid.l - 1))
        met = cells.select(F.explode(spread("cx")).alias("x"), "cy").select("x", F.explode(spread("cy")).alias("y")).distinct().collect()  # 4^bits rows at most
        out = np.zeros((n, n), bool)
        for r in met:
            out[r["x"], r["y"]] = True
        return out

    def in_cells(self, cells: DataFrame, t: int, grid: GridSpec, time: TimeSpec | None = None) -> DataFrame:
        """``px, py, cx, cy`` of the movers in the cells at tick t: one pushed-down read for all of them, then the exact test."""
        met, size = self.key_cells(cells, grid), -(-self.side // (1 << self.bits))
        names = np.array([[curve_point(self.curve, x, y, self.bits) for y in range(1 << self.bits)] for x in range(1 << self.bits)])

        def spans(band: int, label: int) -> list[tuple[int, int]]:
            return self._spans(sorted(names[dilated(met, -(-self.reach(band, t - label) // size))].tolist()))

        near = self.rows().where(self._within(spans))
        near = live_at(near, t, time) if time else near
        return assign_cells(positions_at(near, t), grid).select("px", "py", "cx", "cy").join(cells.select("cx", "cy"), ["cx", "cy"], "left_semi")

    def touched(self, rect: tuple[int, int, int, int], t: int) -> DataFrame:
        """``files, entries``: what the pushed-down ranges leave to be read, before the exact test."""
        near = self.rows().where(self._within(lambda band, label: self.ranges(rect, self.reach(band, t - label))))
        return near.select(F.input_file_name().alias("f")).agg(F.countDistinct("f").alias("files"), F.count("*").alias("entries"))

    def pages(self) -> DataFrame:
        """``page, phase, band, curve_key``: the keys that each page (NODE entries of a file) holds; one row for each of them."""
        rows = self.rows().select("phase", "band", "curve_key", F.col("_metadata.file_path").alias("f"), F.floor(F.col("_metadata.row_index") / NODE).alias("k"))
        return rows.select("phase", "band", "curve_key", F.xxhash64("f", "k").alias("page")).distinct()


def dilated(met: np.ndarray, by: int) -> np.ndarray:
    """Places within ``by`` of a set one along each axis."""
    for axis in (0, 1):
        total = np.cumsum(np.insert(met.astype(np.int64), 0, 0, axis), axis)
        n = met.shape[axis]
        hi, lo = np.minimum(np.arange(n) + by + 1, n), np.maximum(np.arange(n) - by, 0)
        met = total.take(hi, axis) - total.take(lo, axis) > 0
    return met


def curve_point(curve: str, x: int, y: int, bits: int) -> int:
    """The key of one cell, on the driver."""
    if curve == "zorder":
        return sum(((x >> k & 1) << 2 * k) | ((y >> k & 1) << 2 * k + 1) for k in range(bits))
    d, s = 0, 1 << (bits - 1)
    while s:
        rx, ry = int(x & s > 0), int(y & s > 0)
        d += s * s * ((3 * rx) ^ ry)
        x, y = x & (s - 1), y & (s - 1)
        if not ry:
            if rx:
                x, y = s - 1 - x, s - 1 - y
            x, y = y, x
        s >>= 1
    return d


class PageBuffer:
    """A least-recently-used page buffer, as a counter of the reads that it doesn't save."""

    def __init__(self, size: int = 50):
        self.size, self.held, self.reads = size, {}, 0

    def touch(self, page: object) -> None:
        if page in self.held:
            self.held.pop(page)
        else:
            self.reads += 1
            if len(self.held) >= self.size:
                self.held.pop(next(iter(self.held)))
        self.held[page] = True

    def touch_all(self, pages: np.ndarray) -> None:
        """``touch`` each of the pages in turn, which are all different: only the few that are held before can be hits."""
        before = list(self.held)[::-1]  # the latest first
        where = {k: i for i, k in enumerate(before)}
        known = np.flatnonzero(np.isin(pages, np.array(before, np.int64))) if before else np.zeros(0, np.int64)
        seen: list[int] = []  # places among those held, of the ones touched so far
        for at in known.tolist():
            place = where[int(pages[at])]
            since = place + at - sum(i < place for i in seen)  # other pages since it was touched last
            self.reads -= since < self.size
            seen.append(place)
        self.reads += len(pages)
        late = pages[max(0, len(pages) - self.size) :].tolist()
        kept = {k: True for k in self.held}
        for k in late:
            kept.pop(k, None)
        early = {int(pages[at]) for at in known.tolist()} - set(late)
        kept = {k: True for k in kept if k not in early} | dict.fromkeys(late, True)
        self.held = dict(list(kept.items())[-self.size :])
