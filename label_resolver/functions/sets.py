"""Predicates on sorted, duplicate-free arrays. The empty set is never a match."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .text import col


def is_subset(small: Column | str, large: Column | str) -> Column:
    a, b = col(small), col(large)
    return (F.size(a) > 0) & (F.size(a) <= F.size(b)) & (F.size(F.array_except(a, b)) == 0)


def is_proper_subset(small: Column | str, large: Column | str) -> Column:
    return is_subset(small, large) & (F.size(col(small)) < F.size(col(large)))


def equal(a: Column | str, b: Column | str) -> Column:
    return col(a) == col(b)


def disjoint(a: Column | str, b: Column | str) -> Column:
    return ~F.arrays_overlap(col(a), col(b))


def jaccard(a: Column | str, b: Column | str) -> Column:
    both = F.size(F.array_intersect(col(a), col(b)))
    either = F.size(col(a)) + F.size(col(b)) - both
    return F.when(either > 0, both / either).otherwise(F.lit(0.0))


def overlap(a: Column | str, b: Column | str) -> Column:
    least = F.least(F.size(col(a)), F.size(col(b)))
    return F.when(least > 0, F.size(F.array_intersect(col(a), col(b))) / least).otherwise(F.lit(0.0))
