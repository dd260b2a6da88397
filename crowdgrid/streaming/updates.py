"""Streams of reports: pairing each with the one it replaces, upkeep by micro-batches, and windowed activity."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Any

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.params import GridSpec, TimeSpec

MOTION = "struct<t_upd:bigint,x:bigint,y:bigint,vx:bigint,vy:bigint>"
PAIR = f"mover_id long, seq long, old_m {MOTION}, new_m {MOTION}, late boolean"


def pair_updates(reports: DataFrame, sequence: str = "event_id") -> DataFrame:
    """Stateful pairing per mover. A report older than the stored one changes nothing; it comes out marked ``late``."""
    import pandas as pd

    names = ["t_upd", "x", "y", "vx", "vy"]

    def pair(key: tuple, batches: Iterator, state: Any) -> Iterator:
        last = list(state.get) if state.exists else None
        rows = pd.concat(batches).sort_values(["t_upd", "seq"], kind="stable")
        out = []
        for r in rows[["seq", *names]].itertuples(index=False):
            new = [int(getattr(r, c)) for c in names]
            late = last is not None and new[0] < last[0]
            old = dict(zip(names, last, strict=True)) if last is not None else None
            out.append((key[0], int(r.seq), None if late else old, dict(zip(names, new, strict=True)), late))
            if not late:
                last = new
        state.update(tuple(last))
        yield pd.DataFrame(out, columns=["mover_id", "seq", "old_m", "new_m", "late"])

    slim = reports.select("mover_id", F.col(sequence).alias("seq"), *names)
    return slim.groupBy("mover_id").applyInPandasWithState(pair, PAIR, "t_upd long, x long, y long, vx long, vy long", "append", "NoTimeout")


def foreach_batch(grid: GridSpec, time: TimeSpec, g: int, load: Callable[[], DataFrame], save: Callable[[DataFrame, int], None]) -> Callable[[DataFrame, int], None]:
    """Upkeep as a sink: each micro-batch of pairs changes the spectra once. ``save`` gets the batch number, so a replay overwrites."""
    from crowdgrid.operators.maintain import maintain

    def apply(batch: DataFrame, number: int) -> None:
        on_time = batch.where("not late").select("old_m", "new_m")
        now = on_time.agg(F.max("new_m.t_upd")).first()[0]
        if now is not None:
            save(maintain(load(), on_time, grid, time, now, g), number)

    return apply


def with_event_time(events: DataFrame) -> DataFrame:
    """``ts`` as a timestamp: one without time zone can't carry a watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling_counts(events: DataFrame, width: str = "1 day", delay: str | None = None) -> DataFrame:
    e = with_event_time(events)
    e = e.withWatermark("ts", delay) if delay else e
    return e.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding_counts(events: DataFrame, width: str = "2 days", slide: str = "1 day", delay: str | None = None) -> DataFrame:
    e = with_event_time(events)
    e = e.withWatermark("ts", delay) if delay else e
    return e.groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def session_activity(events: DataFrame, gap: str = "6 hours", delay: str | None = None) -> DataFrame:
    e = with_event_time(events)
    e = e.withWatermark("ts", delay) if delay else e
    return e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, delay: str = "1 day") -> DataFrame:
    return with_event_time(events).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
