"""Squared distances and distance ranks as columns.

A codebook is a list of centres (lists of doubles) known when the plan is made. Small ones (k * n up to UNROLLED) become
plain arithmetic that stays inside generated code; larger ones a literal array under higher-order functions.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

UNROLLED = 64


def literal(centers: list[list[float]]) -> Column:
    """The codebook as an array of arrays."""
    return F.array(*[F.array(*[F.lit(float(v)) for v in w]) for w in centers])


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once a row, however often and however deep in lambdas it is used."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def sq_distance(x: Column, w: Column) -> Column:
    return F.aggregate(F.zip_with(x, w, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)


def distance_columns(x: Column, centers: list[list[float]]) -> list[Column]:
    """One squared distance a centre, unrolled."""
    out = []
    for w in centers:
        terms = [(x[i] - F.lit(float(v))) * (x[i] - F.lit(float(v))) for i, v in enumerate(w)]
        total = terms[0]
        for t in terms[1:]:
            total = total + t
        out.append(total)
    return out


def sq_distances(x: Column, centers: list[list[float]]) -> Column:
    """Array of squared distances of ``x`` to every centre."""
    if len(centers) * len(centers[0]) <= UNROLLED:
        return F.array(*distance_columns(x, centers))
    return let(x, lambda x: F.transform(literal(centers), lambda w: sq_distance(x, w)))


def ranks(d: Column, mode: str = "inclusive") -> Column:
    """Ranks of an array of distances.

    ``inclusive`` counts the centres that are no farther, itself included (ties share the larger rank, the best is 1);
    ``strict`` counts the closer ones (best 0); ``dense_order`` is the place in ascending distance, ties by position, from 1.
    """
    if mode == "inclusive":
        return let(d, lambda d: F.transform(d, lambda v: F.size(F.filter(d, lambda u: u <= v))))
    if mode == "strict":
        return let(d, lambda d: F.transform(d, lambda v: F.size(F.filter(d, lambda u: u < v))))
    if mode == "dense_order":
        return let(d, lambda d: F.transform(d, lambda v, i: F.size(F.filter(d, lambda u, j: (u < v) | ((u == v) & (j <= i))))))
    raise ValueError(mode)


def winner(d: Column) -> Column:
    """Position, from 0, of the smallest distance; the lowest position among ties. Without lambdas, so it stays in generated code."""
    return (F.array_position(d, F.array_min(d)) - 1).cast("int")
