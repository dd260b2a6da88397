"""What the two-phase query is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.operators.filtering import block_counts, candidates, dense_cells
from crowdgrid.operators.histogram import count_cells
from crowdgrid.operators.kernel import PAIRS_FIRST, WHOLE_BLOCK
from crowdgrid.params import DenseQuery, TimeSpec
from crowdgrid.plans.dense import dense_squares


COMBOS = {"blocks": WHOLE_BLOCK, "all": PAIRS_FIRST}


def block_sweep(movers: DataFrame, query: DenseQuery, time: TimeSpec | None = None, combos: str = "blocks", costs: list[DataFrame] | None = None) -> DataFrame:
    """The same refinement without counts to prune by: every block of four cells is searched, with ``combos`` "all" each pair before it."""
    return dense_squares(movers, query, time, prune=False, regions=COMBOS[combos], costs=costs)


def cells_only(movers: DataFrame, query: DenseQuery, time: TimeSpec | None = None) -> DataFrame:
    """Dense cells in place of arbitrary squares: ``x0, y0, side, tick, n, shape``; loses squares that straddle cells."""
    l = query.grid.l  # noqa: E741
    return dense_cells(count_cells(movers, query.at, query.grid, time), query.n_min).select((F.col("cx") * l).alias("x0"), (F.col("cy") * l).alias("y0"), F.lit(l).cast("long").alias("side"), F.lit(query.at).cast("long").alias("tick"), "n", F.lit(1).alias("shape"))


def io_counters(counts: DataFrame, query: DenseQuery, per_node: int = 200, exact: DataFrame | None = None) -> DataFrame:
    """One row: window queries, movers fetched and leaf pages of the two-phase query and of the block sweep.

    ``counts`` is what the filter reads (estimates or exact), ``exact`` the real counts that a fetch returns. The two-phase
    query fetches each cell of its candidate blocks once (the object pool); the sweep opens a window for every block.
    """
    exact = counts if exact is None else exact
    dense = dense_cells(counts, query.n_min).select("cx", "cy")
    rest = counts.join(dense, ["cx", "cy"], "left_anti")
    blocks = candidates(rest, query).where("shape = 4").select("bx", "by")
    cells = blocks.select(F.explode(F.array(*[F.struct((F.col("bx") + i).alias("cx"), (F.col("by") + j).alias("cy")) for i in (0, 1) for j in (0, 1)])).alias("c")).select("c.*").distinct()
    page = F.ceil(F.col("n") / per_node)
    two = exact.join(dense, ["cx", "cy"], "left_anti").join(cells, ["cx", "cy"], "left_semi").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("fetched_two_phase"), F.coalesce(F.sum(page), F.lit(0)).alias("pages_two_phase"))
    every = block_counts(exact, query.grid.cells).agg(F.count("*").alias("windows_sweep"), F.coalesce(F.sum("n_block"), F.lit(0)).alias("fetched_sweep"), F.coalesce(F.sum(F.ceil(F.col("n_block") / per_node)), F.lit(0)).alias("pages_sweep"))
    return blocks.agg(F.count("*").alias("windows_two_phase")).crossJoin(two).crossJoin(every)
