"""Predicates on attribute values, and their rewriting into bitmap plans.

A plan selects bins; where a condition covers a bin only in part, its rows are candidates, and the
predicate itself is applied to them again.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class BinMap:
    """An attribute's column and the values at which its bins 1, 2, ... begin (bin 0 below)."""

    column: str
    starts: tuple


@dataclass(frozen=True)
class Range:
    """low <= value <= high; either end open if None."""

    attr: str
    low: object = None
    high: object = None


@dataclass(frozen=True)
class In:
    attr: str
    values: tuple


@dataclass(frozen=True)
class And:
    parts: tuple


@dataclass(frozen=True)
class Or:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: object


def condition(node, bins: dict[str, BinMap]) -> Column:
    """The predicate itself, on the columns of the base table."""
    if isinstance(node, Range):
        column = F.col(bins[node.attr].column)
        out = F.lit(True)
        if node.low is not None:
            out = out & (column >= node.low)
        if node.high is not None:
            out = out & (column <= node.high)
        return out
    if isinstance(node, In):
        return F.col(bins[node.attr].column).isin(*node.values)
    if isinstance(node, Not):
        return ~condition(node.part, bins)
    whole = condition(node.parts[0], bins)
    for part in node.parts[1:]:
        other = condition(part, bins)
        whole = whole & other if isinstance(node, And) else whole | other
    return whole


def plan(node, bins: dict[str, BinMap], inside: bool = False) -> list:
    """A bitmap plan that selects at least the predicate's rows, or with `inside` at most them.

    Under a NOT the two change places, so that no row is lost by it.
    """
    if isinstance(node, Range):
        starts = bins[node.attr].starts
        first = 0 if node.low is None else bisect_right(starts, node.low)
        last = len(starts) if node.high is None else bisect_right(starts, node.high)
        if inside:
            if node.low is not None and not (first and starts[first - 1] == node.low):
                first += 1
            if node.high is not None:
                last -= 1
        return ["bins", node.attr, list(range(first, last + 1))]
    if isinstance(node, In):
        # A bin holds other values too unless it is one value wide, which starts do not tell.
        own = sorted({bisect_right(bins[node.attr].starts, v) for v in node.values})
        return ["bins", node.attr, [] if inside else own]
    if isinstance(node, Not):
        return ["not", plan(node.part, bins, not inside)]
    return ["and" if isinstance(node, And) else "or", *(plan(p, bins, inside) for p in node.parts)]
