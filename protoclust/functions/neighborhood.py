"""Rank weights and their annealing."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .geometry import let

LAM0, LAM_END = 10.0, 0.01


def rank_weight(r: Column, lam: float, shift: str = "row") -> Column:
    """Exponential weights of an array of ranks.

    ``shift`` takes 0 (``none``), 1 (``one``) or the row's least rank (``row``) off first: weights of a row all scale by one
    factor, which a weighted mean does not see, but small ``lam`` no longer underflows. ``lam`` 0 leaves the least rank only.
    """
    if lam == 0:
        return let(r, lambda r: let(F.array_min(r), lambda least: F.transform(r, lambda v: F.when(v == least, F.lit(1.0)).otherwise(F.lit(0.0)))))
    off = {"none": lambda r: F.lit(0), "one": lambda r: F.lit(1), "row": F.array_min}[shift]
    return let(r, lambda r: let(off(r), lambda o: F.transform(r, lambda v: F.exp(-(v - o) / F.lit(float(lam) * float(lam))))))


def schedule(lam0: float = LAM0, lam_end: float = LAM_END, epochs: int = 10, kind: str = "geometric", final_hard: bool = False) -> list[float]:
    """The range at each epoch, from ``lam0`` to ``lam_end``; one epoch has ``lam_end``; ``final_hard`` ends in 0."""
    if epochs < 1:
        return []
    step = lambda e: e / (epochs - 1) if epochs > 1 else 1.0
    if kind == "geometric":
        out = [lam0 * (lam_end / lam0) ** step(e) for e in range(epochs)]
    elif kind == "linear":
        out = [lam0 + (lam_end - lam0) * step(e) for e in range(epochs)]
    elif kind == "constant":
        out = [lam0] * epochs
    else:
        raise ValueError(kind)
    return [*out[:-1], 0.0] if final_hard else out
