"""Bounds as Column expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(w: Column) -> Column:
    return F.aggregate(w.cast("array<double>"), F.lit(0.0), lambda s, x: s + x)


def path_lower(weights: str | Column) -> Column:
    """Lower bound from one path: its heaviest edge less all the others, 0 where that is useless."""
    w = F.col(weights) if isinstance(weights, str) else weights
    return F.greatest(F.lit(0.0), 2.0 * F.array_max(w) - _sum(w))


def path_upper(weights: str | Column) -> Column:
    """Upper bound from one path: the sum of its edges."""
    return _sum(F.col(weights) if isinstance(weights, str) else weights)


def pivot_lower(a: str | Column, b: str | Column) -> Column:
    """Greatest difference of two objects' distances to the same pivots (arrays in the same order)."""
    return F.coalesce(F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y))), F.lit(0.0))


def pivot_upper(a: str | Column, b: str | Column) -> Column:
    """Least sum of two objects' distances to the same pivots."""
    return F.coalesce(F.array_min(F.zip_with(a, b, lambda x, y: x + y)), F.lit(float("inf")))


def _fold(name: str, xs: list[str]) -> Column:
    return F.expr(f"{name}({', '.join(xs)})" if len(xs) > 1 else xs[0])


# What follows takes column names, one for each pivot, so that bounds stay in generated code, and builds one SQL expression each.


def gap(a: Sequence[str], b: Sequence[str]) -> Column:
    """pivot_lower with each pivot's distance in a column of its own."""
    return _fold("greatest", [f"abs({x} - {y})" for x, y in zip(a, b, strict=True)])


def reach(a: Sequence[str], b: Sequence[str]) -> Column:
    """pivot_upper, likewise."""
    return _fold("least", [f"{x} + {y}" for x, y in zip(a, b, strict=True)])


def box_gap(a_low: Sequence[str], a_high: Sequence[str], b_low: Sequence[str], b_high: Sequence[str]) -> Column:
    """The least distance that two boxes of pivot distances allow (a point is a box whose low and high are the same)."""
    sides = [d for w, x, y, z in zip(a_low, a_high, b_low, b_high, strict=True) for d in (f"{w} - {z}", f"{y} - {x}")]
    return _fold("greatest", ["0D", *sides])


def box_reach(a_high: Sequence[str], b_high: Sequence[str]) -> Column:
    """The greatest distance that two boxes allow."""
    return reach(a_high, b_high)


def box_offset(a_low: Sequence[str], a_high: Sequence[str], b_low: Sequence[str], b_high: Sequence[str]) -> Column:
    """How far apart the middles of two boxes lie, summed over the pivots: which of several touching boxes to try first."""
    return F.expr(" + ".join(["0D", *[f"abs({w} + {x} - {y} - {z})" for w, x, y, z in zip(a_low, a_high, b_low, b_high, strict=True)]]))
