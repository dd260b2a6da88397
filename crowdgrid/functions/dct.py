"""Spectra: truncated cosine transforms of per-cell counts, restored values and their error bounds.

A spectrum row is ``cx, cy, life_start, life_len, coef, tail_max, carry``: the first g coefficients of the counts over the
lifespan, the largest absolute trimmed coefficient, and a bound that maintenance has added up. Bulk transforms are one
matrix product per Arrow batch; reading one tick is a column expression without any shuffle.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.schemas import SPECTRUM

SLACKS = ("paper", "l1", "l2", "residual")


@lru_cache(maxsize=512)
def basis(length: int) -> np.ndarray:
    """Orthonormal rows c(k) cos(pi (2 t + 1) k / (2 length)), for k and t in 0..length-1."""
    k, t = np.arange(length)[:, None], np.arange(length)[None, :]
    out = np.cos(np.pi * (2 * t + 1) * k / (2 * length)) * math.sqrt(2 / length)
    out[0] = math.sqrt(1 / length)
    return out


def forward(counts: np.ndarray) -> np.ndarray:
    return counts @ basis(counts.shape[-1]).T


def inverse(coef: np.ndarray, length: int) -> np.ndarray:
    return coef @ basis(length)[: coef.shape[-1]]


def cosine_sum(g: int, length: int) -> np.ndarray:
    """For each tick, the sum of |cos| over the trimmed coefficients."""
    k, t = np.arange(g, length)[:, None], np.arange(length)[None, :]
    return np.abs(np.cos(np.pi * (2 * t + 1) * k / (2 * length))).sum(0)


def slack(tail: np.ndarray, g: int, length: int, kind: str = "paper") -> np.ndarray:
    """Bound on count minus restored count, by tick (rows: cells), from trimmed coefficients; g of at least 1."""
    scale = math.sqrt(2 / length)
    if kind == "paper":
        return scale * np.abs(tail).max(-1, initial=0)[..., None] * cosine_sum(g, length)
    if kind == "l1":
        return np.repeat(scale * np.abs(tail).sum(-1)[..., None], length, -1)
    if kind == "l2":
        rest = np.sqrt((basis(length)[g:] ** 2).sum(0))
        return np.sqrt((tail**2).sum(-1))[..., None] * rest
    if kind == "residual":
        return np.repeat(np.abs(tail @ basis(length)[g:]).max(-1, initial=0)[..., None], length, -1)
    raise ValueError(f"slack kind {kind!r} is none of {SLACKS}")


def compress(packed: DataFrame, g: int, slack_kind: str = "paper") -> DataFrame:
    """Packed counts to spectra. For ``slack_kind`` other than ``paper`` the scalar holds that bound's largest value instead."""

    def transform(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            lengths = batch.column("life_len").to_numpy()
            rows = batch.column("counts").to_pylist()
            coef: list = [None] * len(rows)
            tail = np.zeros(len(rows))
            for length in np.unique(lengths):
                at = np.flatnonzero(lengths == length)
                out = forward(np.array([rows[k] for k in at], np.float64))
                kept = min(g, int(length))
                rest = out[:, kept:]
                if slack_kind == "paper":
                    tail[at] = np.abs(rest).max(1, initial=0)
                elif rest.shape[1]:
                    tail[at] = slack(rest, kept, int(length), slack_kind).max(1)
                for k, row in zip(at, out[:, :kept], strict=True):
                    coef[k] = row
            names = ["cx", "cy", "life_start", "life_len", "coef", "tail_max", "carry"]
            yield pa.RecordBatch.from_arrays([batch.column("cx"), batch.column("cy"), batch.column("life_start"), batch.column("life_len"), pa.array(coef, pa.list_(pa.float64())), pa.array(tail), pa.array(np.zeros(len(rows)))], names=names)

    return packed.select("cx", "cy", "life_start", "life_len", "counts").mapInArrow(transform, SPECTRUM)


def truncate(full: DataFrame, g: int) -> DataFrame:
    """The spectrum with g coefficients from one that kept all: a sweep over g needs one transform only."""
    tail = F.slice("coef", g + 1, F.greatest(F.size("coef") - g, F.lit(0)))
    return full.withColumns({"tail_max": F.coalesce(F.array_max(F.transform(tail, F.abs)), F.lit(0.0)), "coef": F.slice("coef", 1, g)})


def _place(t) -> Column:
    """Tick within the lifespan."""
    t = F.lit(t).cast("long") if isinstance(t, int) else t
    return t - F.col("life_start")


def _cos(k: Column, u: Column) -> Column:
    return F.cos(F.lit(math.pi) * (2 * u + 1) * k / (2 * F.col("life_len")))


def within(t) -> Column:
    u = _place(t)
    return (u >= 0) & (u < F.col("life_len"))


def restore_at(t) -> Column:
    """The restored count at tick t; 0 outside the lifespan."""
    u, n = _place(t), F.col("life_len")
    terms = F.transform("coef", lambda c, k: c * F.when(k == 0, F.sqrt(1 / n)).otherwise(F.sqrt(2 / n) * _cos(k, u)))
    return F.when(within(t), F.aggregate(terms, F.lit(0.0), lambda a, x: a + x)).otherwise(F.lit(0.0))


def slack_at(t, slack_kind: str = "paper") -> Column:
    """The error bound at tick t: from the largest trimmed coefficient, or the stored scalar of another kind; 0 if nothing was trimmed."""
    u, n = _place(t), F.col("life_len")
    if slack_kind != "paper":
        return F.when(within(t), F.col("tail_max")).otherwise(F.lit(0.0))
    ks = F.when(F.size("coef") < n, F.sequence(F.size("coef"), n - 1))
    total = F.aggregate(F.transform(ks, lambda k: F.abs(_cos(k, u))), F.lit(0.0), lambda a, x: a + x)
    return F.when(within(t), F.coalesce(F.sqrt(2 / n) * F.col("tail_max") * total, F.lit(0.0))).otherwise(F.lit(0.0))


def estimate_at(t, error_factor: float = 0.0, slack_kind: str = "paper", round_counts: bool = False) -> Column:
    """Restored count plus ``error_factor`` times (slack + carry). Half-count rounding is an option; at factor 1 a tiny margin covers float error."""
    if not 0 <= error_factor <= 1:
        raise ValueError("the error factor lies between 0 and 1")
    s = restore_at(t)
    if error_factor:
        s = s + F.lit(error_factor) * (slack_at(t, slack_kind) + F.when(within(t), F.col("carry")).otherwise(0.0)) + F.lit(1e-9)
    return F.round(s) if round_counts else s


def counts_at(spectra: DataFrame, t: int, error_factor: float = 0.0, **more) -> DataFrame:
    """``cx, cy, n`` (double) from spectra: what the filter reads in place of counts.

    Six decimals, so that float noise of the transform doesn't part a whole count from a threshold; at factor 1 rounding is up.
    """
    n = estimate_at(t, error_factor, **more)
    return spectra.select("cx", "cy", F.round(n + 5e-7 if error_factor else n, 6).alias("n"))


def restore_all(spectra: DataFrame) -> DataFrame:
    """``cx, cy, tick, s`` over each lifespan."""
    ticks = F.sequence(F.col("life_start"), F.col("life_start") + F.col("life_len") - 1)
    return spectra.withColumn("tick", F.explode(ticks)).select("cx", "cy", "tick", restore_at(F.col("tick")).alias("s"))
