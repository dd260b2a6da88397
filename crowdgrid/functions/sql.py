"""SQL functions of the engine: expressions where SQL can say it, and a table function for the stays of one trajectory."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="cx bigint, cy bigint, t_in bigint, t_out bigint")
class RunsOf:
    """``runs_of(t_upd, x, y, vx, vy, l, t0, t1)``: for lateral joins; one row for each stay in a cell, by integer ticks."""

    def eval(self, t_upd: int, x: int, y: int, vx: int, vy: int, l: int, t0: int, t1: int):  # noqa: E741
        last = None
        for t in range(t0, t1 + 1):
            c = ((x + vx * (t - t_upd)) // l, (y + vy * (t - t_upd)) // l)
            if last and last[0] == c:
                last[2] = t
            else:
                if last:
                    yield last[0][0], last[0][1], last[1], last[2]
                last = [c, t, t]
        if last:
            yield last[0][0], last[0][1], last[1], last[2]


EXPRESSIONS = [
    "CREATE OR REPLACE TEMPORARY FUNCTION mover_at(p BIGINT, v BIGINT, t_upd BIGINT, t BIGINT) RETURNS BIGINT RETURN p + v * (t - t_upd)",
    "CREATE OR REPLACE TEMPORARY FUNCTION cell_of(p BIGINT, l BIGINT) RETURNS BIGINT RETURN floor(p / l)",
    "CREATE OR REPLACE TEMPORARY FUNCTION dct(a ARRAY<DOUBLE>, g INT) RETURNS ARRAY<DOUBLE> RETURN transform(sequence(0, g - 1), k -> aggregate(transform(a, (s, t) -> s * cos(pi() * (2 * t + 1) * k / (2 * size(a)))), 0D, (x, y) -> x + y) * if(k = 0, sqrt(1D / size(a)), sqrt(2D / size(a))))",
    "CREATE OR REPLACE TEMPORARY FUNCTION idct_at(c ARRAY<DOUBLE>, n INT, u INT) RETURNS DOUBLE RETURN aggregate(transform(c, (g, k) -> g * if(k = 0, sqrt(1D / n), sqrt(2D / n) * cos(pi() * (2 * u + 1) * k / (2 * n)))), 0D, (x, y) -> x + y)",
]


def register(spark: SparkSession) -> None:
    for text in EXPRESSIONS:
        spark.sql(text)
    spark.udtf.register("runs_of", RunsOf)
