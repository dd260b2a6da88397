"""Column contracts of the stages."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

MOVER = T.StructType([T.StructField(c, T.LongType()) for c in ("mover_id", "t_upd", "x", "y", "vx", "vy")])
MOTION = T.StructType([T.StructField(c, T.LongType()) for c in ("t_upd", "x", "y", "vx", "vy")])
ANSWER = T.StructType([T.StructField(c, T.LongType()) for c in ("x0", "y0", "side", "tick", "n")] + [T.StructField("shape", T.IntegerType())])
SPECTRUM = "cx long, cy long, life_start long, life_len int, coef array<double>, tail_max double, carry double"


def require(df: DataFrame, *columns: str) -> DataFrame:
    """The table itself if it has these columns."""
    if lost := [c for c in columns if c not in df.columns]:
        raise ValueError(f"columns are missing: {', '.join(lost)}")
    return df
