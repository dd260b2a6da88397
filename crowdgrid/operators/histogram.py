"""Counts per cell: at one tick, and for every tick of the horizon (the tally)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgrid.functions.grid import assign_cells, cell_runs, cell_ticks
from crowdgrid.functions.motion import live_at, positions_at
from crowdgrid.params import GridSpec, TimeSpec


def count_cells(movers: DataFrame, t: int, grid: GridSpec, time: TimeSpec | None = None) -> DataFrame:
    """``cx, cy, n`` at tick t; one partial and one final aggregation."""
    live = live_at(movers, t, time) if time else movers
    return assign_cells(positions_at(live, t), grid).groupBy("cx", "cy").agg(F.count("*").alias("n"))


def _span(time: TimeSpec, now: int):
    """Ticks of a mover that the tally covers: its validity, within [now, now + horizon)."""
    first = F.greatest(F.col("t_upd"), F.lit(now).cast("long"))
    last = F.least(F.col("t_upd"), F.lit(now).cast("long")) + time.horizon - 1
    return first, last


def deltas(movers: DataFrame, grid: GridSpec, first, last, sign=None) -> DataFrame:
    """``cx, cy, tick, d``: what each run adds at its first tick and takes back after its last, summed."""
    sign = F.lit(1) if sign is None else sign
    runs = cell_runs(movers.withColumn("_s", sign), grid, first, last, ["_s"])
    ends = F.array(F.struct(F.col("t_in").alias("tick"), F.col("_s").alias("d")), F.struct((F.col("t_out") + 1).alias("tick"), (-F.col("_s")).alias("d")))
    return runs.select("cx", "cy", F.explode(ends).alias("e")).groupBy("cx", "cy", F.col("e.tick").alias("tick")).agg(F.sum("e.d").alias("d"))


def build_tally(movers: DataFrame, grid: GridSpec, time: TimeSpec, now: int = 0, method: str = "runs") -> DataFrame:
    """``cx, cy, tick, n`` for ticks with n > 0 of [now, now + horizon).

    ``ticks`` makes a row for each mover and tick; ``runs`` two for each stay in a cell, and sums them up along time.
    """
    first, last = _span(time, now)
    if method == "ticks":
        return cell_ticks(movers, grid, first, last, []).groupBy("cx", "cy", "tick").agg(F.count("*").alias("n"))
    steps = deltas(movers, grid, first, last)
    order = Window.partitionBy("cx", "cy").orderBy("tick")
    levels = steps.withColumn("n", F.sum("d").over(order.rowsBetween(Window.unboundedPreceding, 0))).withColumn("next", F.lead("tick").over(order))
    return levels.where("n > 0").select("cx", "cy", F.explode(F.sequence(F.col("tick"), F.col("next") - 1)).alias("tick"), "n")


def pack(tally: DataFrame, start: int, length: int) -> DataFrame:
    """``cx, cy, life_start, life_len, counts``: one dense array for each cell (at most ``length`` entries are gathered)."""
    entries = F.map_from_entries(F.collect_list(F.struct("tick", F.col("n").cast("int"))))
    packed = tally.where(F.col("tick").between(start, start + length - 1)).groupBy("cx", "cy").agg(entries.alias("m"))
    ticks = F.sequence(F.lit(start).cast("long"), F.lit(start + length - 1).cast("long"))
    return packed.select("cx", "cy", F.lit(start).cast("long").alias("life_start"), F.lit(length).alias("life_len"), F.transform(ticks, lambda t: F.coalesce(F.try_element_at("m", t), F.lit(0))).alias("counts"))


def tally_at(tally: DataFrame, t: int) -> DataFrame:
    return tally.where(F.col("tick") == t).select("cx", "cy", "n")


def pyramid(counts: DataFrame, levels: int) -> DataFrame:
    """``level, cx, cy, n``: counts of cells 1, 2, 4, ... times as large, each level from the one below."""
    out, level = counts.select(F.lit(0).alias("level"), "cx", "cy", "n"), counts
    for k in range(1, levels):
        level = level.groupBy(F.floor(F.col("cx") / 2).alias("cx"), F.floor(F.col("cy") / 2).alias("cy")).agg(F.sum("n").alias("n"))
        out = out.unionByName(level.select(F.lit(k).alias("level"), "cx", "cy", "n"))
    return out
