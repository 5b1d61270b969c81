"""Containment predicates and key functions as Spark columns, and the page layout of the cost model."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def contains(a_start: Column, a_end: Column, d_start: Column) -> Column:
    """Intervals nest or are disjoint, so the start alone decides."""
    return (a_start < d_start) & (d_start < a_end)


def before(a_end: Column, b_start: Column) -> Column:
    return a_end < b_start


def between(x: Column, low: Column, high: Column) -> Column:
    return (low < x) & (x < high)


def is_parent(a_level: Column, d_level: Column) -> Column:
    """Of a containing pair: no level lies between."""
    return d_level == a_level + 1


def thin(key: Column, factor: int = 2654435761) -> Column:
    """0 to 99 by a multiplicative hash of an integer key (modulo 2**31, so no product overflows), the same in other SQL engines."""
    return F.floor(F.pmod(F.pmod(key, F.lit(2147483648)) * F.lit(factor).cast("long"), F.lit(4294967296)) / 65536).cast("long") % 100


FIRST, SECOND = 2654435761, 2246822519


@dataclass(frozen=True)
class PageLayout:
    """Bytes of a page, of a record and of its two links."""

    page_bytes: int = 8192
    rec_bytes: int = 32
    ptr_bytes: int = 16
    fanout: int = 256

    def records(self, linked: bool = False) -> int:
        return max(1, self.page_bytes // (self.rec_bytes + self.ptr_bytes * linked))
