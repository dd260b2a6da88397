"""The filter phase: dense cells, and which blocks and pairs can hold a dense square."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.params import DenseQuery

CELL, X_PAIR, Y_PAIR, BLOCK = 1, 2, 3, 4
#: Shapes that can't be in one block together. Two pairs of the same direction in different rows can.
CONFLICTS = {(X_PAIR, Y_PAIR), (Y_PAIR, X_PAIR), *((BLOCK, s) for s in (CELL, X_PAIR, Y_PAIR, BLOCK)), *((s, BLOCK) for s in (CELL, X_PAIR, Y_PAIR))}


def dense_cells(counts: DataFrame, n_min: int | Column) -> DataFrame:
    """Cells that are answers themselves (by the counts given)."""
    return counts.where(F.col("n") >= n_min)


def block_counts(counts: DataFrame, cells: int) -> DataFrame:
    """``bx, by, n00, n10, n01, n11, n_block`` for each block with a counted cell; blocks at the far border are clipped."""
    around = F.array(*[F.struct((F.col("cx") - i).alias("bx"), (F.col("cy") - j).alias("by"), F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (0, 1) for j in (0, 1)])
    each = counts.select("n", F.explode(around).alias("b")).where("b.bx >= 0 and b.by >= 0").select("b.*", "n")
    part = lambda i, j: F.sum(F.when((F.col("i") == i) & (F.col("j") == j), F.col("n")).otherwise(0)).alias(f"n{i}{j}")
    return each.groupBy("bx", "by").agg(part(0, 0), part(1, 0), part(0, 1), part(1, 1), F.sum("n").alias("n_block"))


def candidates(counts: DataFrame, query: DenseQuery, n_min: int | None = None) -> DataFrame:
    """``bx, by, shape, part, n_upper``: cells, pairs and blocks whose count reaches the least number (part: 0 lower/left, 1 upper/right)."""
    need = query.n_min if n_min is None else n_min
    b = block_counts(counts, query.grid.cells).where(F.col("n_block") >= need)
    n = F.col
    shapes = F.array(
        F.struct(F.lit(CELL).alias("shape"), F.lit(0).alias("part"), n("n00").alias("n_upper")),
        F.struct(F.lit(X_PAIR).alias("shape"), F.lit(0).alias("part"), (n("n00") + n("n10")).alias("n_upper")),
        F.struct(F.lit(X_PAIR).alias("shape"), F.lit(1).alias("part"), (n("n01") + n("n11")).alias("n_upper")),
        F.struct(F.lit(Y_PAIR).alias("shape"), F.lit(0).alias("part"), (n("n00") + n("n01")).alias("n_upper")),
        F.struct(F.lit(Y_PAIR).alias("shape"), F.lit(1).alias("part"), (n("n10") + n("n11")).alias("n_upper")),
        F.struct(F.lit(BLOCK).alias("shape"), F.lit(0).alias("part"), n("n_block").alias("n_upper")),
    )
    return b.select("bx", "by", F.explode(shapes).alias("s")).select("bx", "by", "s.*").where(F.col("n_upper") >= need)


def pruned_blocks(counts: DataFrame, query: DenseQuery, n_min: int | None = None) -> DataFrame:
    """Blocks that can't hold a dense square, with their counts."""
    need = query.n_min if n_min is None else n_min
    return block_counts(counts, query.grid.cells).where(F.col("n_block") < need).select("bx", "by", "n_block")


def prune_power(counts: DataFrame, query: DenseQuery) -> DataFrame:
    """One row: cells, blocks and candidates of each shape."""
    blocks = block_counts(counts, query.grid.cells).agg(F.count("*").alias("blocks"), F.count_if(F.col("n_block") >= query.n_min).alias("blocks_left"))
    shapes = candidates(counts, query).agg(*[F.count_if(F.col("shape") == s).alias(f"shape_{s}") for s in (1, 2, 3, 4)])
    return counts.agg(F.count("*").alias("cells")).crossJoin(blocks).crossJoin(shapes)


def deduct(counts: DataFrame, positions: DataFrame, answers: DataFrame, side: int) -> DataFrame:
    """Counts less the movers that answers cover: covered movers are found by neighbouring-cell keys, not by all pairs."""
    from crowdgrid.plans.measures import covered

    taken = covered(positions, answers, side).groupBy("cx", "cy").agg(F.count("*").alias("taken"))
    return counts.join(taken, ["cx", "cy"], "left").select("cx", "cy", (F.col("n") - F.coalesce("taken", F.lit(0))).alias("n"))
