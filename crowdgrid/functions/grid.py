"""Cells, runs of ticks that a trajectory spends in a cell, and curve keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.params import GridSpec


def in_space(grid: GridSpec, px: str = "px", py: str = "py") -> Column:
    return F.col(px).between(0, grid.side - 1) & F.col(py).between(0, grid.side - 1)


def assign_cells(positions: DataFrame, grid: GridSpec) -> DataFrame:
    """Append ``cx, cy``; positions outside the space are dropped."""
    inside = positions.where(in_space(grid))
    return inside.withColumns({"cx": F.floor(F.col("px") / grid.l), "cy": F.floor(F.col("py") / grid.l)})


def _crossings(p: Column, v: Column, t0: Column, t1: Column, grid: GridSpec) -> Column:
    """Ticks in (t0, t1] at which a coordinate enters another cell: one per border passed, in closed form."""
    l = F.lit(grid.l).cast("long")  # noqa: E741
    first, last = F.floor(p / l), F.floor((p + v * (t1 - t0)) / l)
    # Borders beyond the space don't matter, so their number is bounded by the grid however fast the mover.
    lo, hi = F.lit(-1).cast("long"), F.lit(grid.cells + 1).cast("long")
    clamp = lambda c: F.greatest(lo, F.least(hi, c))
    up = F.when((v > 0) & (clamp(last) > clamp(first)), F.transform(F.sequence(clamp(first) + 1, clamp(last)), lambda c: t0 + F.ceil((c * l - p) / v)))
    down = F.when((v < 0) & (clamp(last) < clamp(first)), F.transform(F.sequence(clamp(last), clamp(first) - 1), lambda c: t0 + F.floor((p - (c + 1) * l) / -v) + 1))
    return F.coalesce(up, down, F.array().cast("array<bigint>"))


def cell_runs(movers: DataFrame, grid: GridSpec, t0: Column, t1: Column, keep: list[str]) -> DataFrame:
    """``keep`` columns and ``cx, cy, t_in, t_out``: one row for each stay of a trajectory in a cell during [t0, t1], by integer ticks."""
    at = movers.withColumns({"_t0": t0, "_t1": t1}).where("_t1 >= _t0")
    gone = F.col("_t0") - F.col("t_upd")
    at = at.withColumns({"_x": F.col("x") + F.col("vx") * gone, "_y": F.col("y") + F.col("vy") * gone})
    ticks = F.array_sort(F.array_distinct(F.concat(F.array("_t0"), _crossings(F.col("_x"), F.col("vx"), F.col("_t0"), F.col("_t1"), grid), _crossings(F.col("_y"), F.col("vy"), F.col("_t0"), F.col("_t1"), grid))))
    at = at.withColumn("_b", F.filter(ticks, lambda t: (t >= F.col("_t0")) & (t <= F.col("_t1"))))
    runs = F.transform(
        "_b",
        lambda t, i: F.struct(
            F.floor((F.col("_x") + F.col("vx") * (t - F.col("_t0"))) / grid.l).alias("cx"),
            F.floor((F.col("_y") + F.col("vy") * (t - F.col("_t0"))) / grid.l).alias("cy"),
            t.alias("t_in"),
            F.coalesce(F.try_element_at("_b", (i + 2).cast("int")) - 1, F.col("_t1")).alias("t_out"),
            (F.col("_x") + F.col("vx") * (t - F.col("_t0"))).alias("px"),
            (F.col("_y") + F.col("vy") * (t - F.col("_t0"))).alias("py"),
        ),
    )
    inside = F.filter(runs, lambda r: r["cx"].between(0, grid.cells - 1) & r["cy"].between(0, grid.cells - 1))
    rows = at.select(*keep, F.explode(inside).alias("r")).select(*keep, "r.cx", "r.cy", "r.t_in", "r.t_out")
    return rows


def cell_ticks(movers: DataFrame, grid: GridSpec, t0: Column, t1: Column, keep: list[str]) -> DataFrame:
    """The same as single ticks: ``keep`` columns and ``cx, cy, tick``."""
    rows = movers.withColumns({"_t0": t0, "_t1": t1}).where("_t1 >= _t0").withColumn("tick", F.explode(F.sequence("_t0", "_t1")))
    gone = F.col("tick") - F.col("t_upd")
    rows = rows.withColumns({"px": F.col("x") + F.col("vx") * gone, "py": F.col("y") + F.col("vy") * gone})
    return assign_cells(rows, grid).select(*keep, "cx", "cy", "tick")


BITS = 10


def z_key(x: Column, y: Column, bits: int = BITS) -> Column:
    """Bit interleaving."""
    out = F.lit(0).cast("long")
    for k in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x, k).bitwiseAND(1), 2 * k)).bitwiseOR(F.shiftleft(F.shiftright(y, k).bitwiseAND(1), 2 * k + 1))
    return out


def hilbert_key(x: Column, y: Column, bits: int = BITS) -> Column:
    """Place on a Hilbert curve, by the quadrant-wise turn and flip; built as nested structs, so each level is named once."""
    steps = F.array(*[F.lit(1 << k).cast("long") for k in reversed(range(bits))])
    start = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(acc: Column, s: Column) -> Column:
        rx = (acc["x"].bitwiseAND(s) > 0).cast("long")
        ry = (acc["y"].bitwiseAND(s) > 0).cast("long")
        d = acc["d"] + s * s * (rx * 3).bitwiseXOR(ry)
        a = F.when((ry == 0) & (rx == 1), s - 1 - acc["x"].bitwiseAND(s - 1)).otherwise(acc["x"].bitwiseAND(s - 1))
        b = F.when((ry == 0) & (rx == 1), s - 1 - acc["y"].bitwiseAND(s - 1)).otherwise(acc["y"].bitwiseAND(s - 1))
        return F.struct(F.when(ry == 0, b).otherwise(a).alias("x"), F.when(ry == 0, a).otherwise(b).alias("y"), d.alias("d"))

    return F.aggregate(steps, start, step, lambda acc: acc["d"])
