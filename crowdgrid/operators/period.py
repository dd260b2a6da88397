"""Density over periods, the older definition: cells that stay dense, and the least density of given rectangles."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgrid.functions.motion import positions_at
from crowdgrid.workspace import written

BROADCAST_RECTS = 1 << 18  # cells of rectangles that are broadcast, at most


def period_dense_cells(tally: DataFrame, n_min: int, min_len: int = 1, l: int = 25_000, area_range: tuple[float, float] | None = None) -> DataFrame:  # noqa: E741
    """``cx, cy, t_from, t_to, least``: maximal runs of ticks with at least n_min movers. Areas are square units."""
    area = (l / 1000) ** 2
    if area_range and not area_range[0] <= area <= area_range[1]:
        return tally.where(F.lit(False)).select("cx", "cy", F.col("tick").alias("t_from"), F.col("tick").alias("t_to"), F.col("n").alias("least"))
    order = Window.partitionBy("cx", "cy").orderBy("tick")
    runs = tally.where(F.col("n") >= n_min).withColumn("island", F.col("tick") - F.row_number().over(order))
    found = runs.groupBy("cx", "cy", "island").agg(F.min("tick").alias("t_from"), F.max("tick").alias("t_to"), F.min("n").alias("least"))
    return found.where(F.col("t_to") - F.col("t_from") + 1 >= min_len).drop("island")


def region_density(movers: DataFrame, rects: DataFrame, t: int, cell: int = 50_000) -> DataFrame:
    """``rect_id, n, density`` at tick t of rectangles ``rect_id, x0, y0, x1, y1`` (half-open); per square unit.

    The range join runs as an equi join on grid cells that a rectangle touches, with the exact test behind it.
    """
    p = positions_at(movers, t).select("px", "py", F.floor(F.col("px") / cell).alias("gx"), F.floor(F.col("py") / cell).alias("gy"))
    xs, ys = (F.sequence(F.floor(F.col(a) / cell), F.floor((F.col(b) - 1) / cell)) for a, b in (("x0", "x1"), ("y0", "y1")))
    spread = rects.withColumn("gx", F.explode(xs)).withColumn("gy", F.explode(ys))
    hit = spread.join(p, ["gx", "gy"]).where("px >= x0 and px < x1 and py >= y0 and py < y1")
    n = hit.groupBy("rect_id").agg(F.count("*").alias("n"))
    area = (F.col("x1") - F.col("x0")).cast("double") * (F.col("y1") - F.col("y0")).cast("double") / 1e6
    return rects.join(n, "rect_id", "left").select("rect_id", F.coalesce("n", F.lit(0)).alias("n"), (F.coalesce("n", F.lit(0)) / area).alias("density"))


def dense_regions(movers: DataFrame, rects: DataFrame, t: int, rho: float, strict: bool = True) -> DataFrame:
    d = region_density(movers, rects, t)
    return d.where(F.col("density") > rho if strict else F.col("density") >= rho)


def period_region_density(movers: DataFrame, rects: DataFrame, t0: int, t1: int) -> DataFrame:
    """``rect_id, least``: the least number of movers inside at any tick of [t0, t1]."""
    ticks = movers.withColumn("tick", F.explode(F.sequence(F.lit(t0).cast("long"), F.lit(t1).cast("long"))))
    p = positions_at(ticks, F.col("tick"))
    cell = 50_000
    p = p.select("tick", "px", "py", F.floor(F.col("px") / cell).alias("gx"), F.floor(F.col("py") / cell).alias("gy"))
    xs, ys = (F.sequence(F.floor(F.col(a) / cell), F.floor((F.col(b) - 1) / cell)) for a, b in (("x0", "x1"), ("y0", "y1")))
    spread = written(rects.withColumn("gx", F.explode(xs)).withColumn("gy", F.explode(ys)), "rects")
    if spread.count() <= BROADCAST_RECTS:
        spread = F.broadcast(spread)  # movers are looked up once a tick, without a shuffle of them
    n = spread.join(p, ["gx", "gy"]).where("px >= x0 and px < x1 and py >= y0 and py < y1").groupBy("rect_id", "tick").agg(F.count("*").alias("n"))
    per = n.groupBy("rect_id").agg(F.min("n").alias("n"), F.count("*").alias("ticks"))
    least = F.when(F.col("ticks") == t1 - t0 + 1, F.col("n")).otherwise(0)
    return rects.select("rect_id").join(per, "rect_id", "left").select("rect_id", F.coalesce(least, F.lit(0)).alias("least"))
