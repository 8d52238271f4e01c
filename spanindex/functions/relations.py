"""Interval predicates as Columns; ends are closed on both sides."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def intersects(lo: Column, hi: Column, a, b) -> Column:
    """Shares a point with [a, b]."""
    return (lo <= b) & (hi >= a)


def intersects_clauses(lo: Column, hi: Column, a, b) -> Column:
    """The same by its three ways: reaches over the whole query, begins in it, or ends in it."""
    return ((lo <= a) & (hi >= b)) | lo.between(a, b) | hi.between(a, b)


def alive(lo: Column, hi: Column, a) -> Column:
    return (lo <= a) & (hi >= a)


def contained(lo: Column, hi: Column, a, b) -> Column:
    return (lo >= a) & (hi <= b)


def covering(lo: Column, hi: Column, a, b) -> Column:
    return (lo <= a) & (hi >= b)


def classify(lo: Column, hi: Column, a, b) -> Column:
    """Where an interval lies against [a, b]; one equal to the query counts as covering."""
    return (
        F.when(hi < a, "before")
        .when(lo > b, "after")
        .when(covering(lo, hi, a, b), "covering")
        .when(contained(lo, hi, a, b), "contained")
        .when(lo < a, "over_left_edge")
        .otherwise("over_right_edge")
    )
