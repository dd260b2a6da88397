"""Linear motion: positions, validity, and which reports a tracked object has to send."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.window import WindowSpec

from crowdgrid.params import TimeSpec
from crowdgrid.schemas import require
from crowdgrid.workspace import by_runs


def positions_at(movers: DataFrame, t: int | Column) -> DataFrame:
    """Append ``tick, px, py``: the place of each mover at tick t. Whole-number arithmetic, no shuffle."""
    t = F.lit(t).cast("long") if isinstance(t, int) else t
    require(movers, "t_upd", "x", "y", "vx", "vy")
    gone = t - F.col("t_upd")
    return movers.withColumns({"tick": t, "px": F.col("x") + F.col("vx") * gone, "py": F.col("y") + F.col("vy") * gone})


def static(movers: DataFrame) -> DataFrame:
    """The constant model: movers stay where they reported."""
    return movers.withColumns({"vx": F.lit(0).cast("long"), "vy": F.lit(0).cast("long")})


def is_live(t: int | Column, time: TimeSpec) -> Column:
    t = F.lit(t).cast("long") if isinstance(t, int) else t
    return (t >= F.col("t_upd")) & (t < F.col("t_upd") + time.horizon)


def live_at(movers: DataFrame, t: int | Column, time: TimeSpec) -> DataFrame:
    """Movers whose last report still counts at tick t."""
    return movers.where(is_live(t, time))


def latest(reports: DataFrame, t: int) -> DataFrame:
    """As of tick t, each mover's last report (partial aggregation; no window)."""
    last = F.max_by(F.struct("t_upd", "x", "y", "vx", "vy"), F.struct("t_upd", *[c for c in ("event_id",) if c in reports.columns]))
    return reports.where(F.col("t_upd") <= t).groupBy("mover_id").agg(last.alias("m")).select("mover_id", "m.*")


def by_time() -> WindowSpec:
    return Window.partitionBy("mover_id").orderBy("t_upd", "event_id")


def report_filter(trace: DataFrame, eps: int, linear: bool = True) -> DataFrame:
    """Rows of ``mover_id, t, px, py, vx, vy`` that must be sent: the first, and those off by more than eps from dead reckoning.

    What is sent depends on what was sent last, so each mover's trace is walked in order; all traces of a batch take a
    step together. A trace is one object's readings.
    """
    import numpy as np

    names = trace.columns

    def walk(c: dict[str, np.ndarray], starts: np.ndarray) -> dict[str, np.ndarray]:
        t, x, y, vx, vy = (c[k] for k in ("t", "px", "py", "vx", "vy"))
        keep = np.zeros(len(t), bool)
        keep[starts] = True
        lengths = np.diff(starts, append=len(t))
        order = np.argsort(-lengths, kind="stable")
        first, last = starts[order], starts[order].copy()
        going = np.searchsorted(-lengths[order], -np.arange(lengths.max(initial=0)), side="left")  # traces longer than each step
        for step in range(1, len(going)):
            k, at = first[: going[step]] + step, last[: going[step]]
            gone = t[k] - t[at] if linear else 0
            dx, dy = x[at] + vx[at] * gone - x[k], y[at] + vy[at] * gone - y[k]
            off = dx * dx + dy * dy > eps * eps
            keep[k[off]] = True
            at[off] = k[off]
        return {n: c[n][keep] for n in names}

    return by_runs(trace, ["mover_id"], trace.schema, walk, ["t", "px", "py", "vx", "vy"])


def update_savings(trace: DataFrame, eps: int) -> DataFrame:
    """``model, updates``: reports sent under the linear and the constant model."""
    lines = report_filter(trace, eps).select(F.lit("linear").alias("model"))
    points = report_filter(trace, eps, linear=False).select(F.lit("constant").alias("model"))
    return lines.unionByName(points).groupBy("model").agg(F.count("*").alias("updates"))
