"""Algebra of range sets, array<struct<s,e>>, as pure column expressions.

A canonical set is sorted, disjoint and merged; all functions accept any set and
return canonical ones.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TYPE = "array<struct<s:int,e:int>>"


def normalise(r: Column) -> Column:
    """Sort, drop empty ranges, merge those that touch."""
    clean = F.array_sort(F.filter(r, lambda x: x["s"] < x["e"]))

    def add(acc: Column, x: Column) -> Column:
        last = F.try_element_at(acc, F.lit(-1))
        joined = F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), F.array(F.struct(last["s"].alias("s"), F.greatest(last["e"], x["e"]).alias("e"))))
        return F.when((F.size(acc) > 0) & (x["s"] <= last["e"]), joined).otherwise(F.concat(acc, F.array(F.struct(x["s"].alias("s"), x["e"].alias("e")))))

    return F.aggregate(clean, F.array().cast(TYPE), add)


def minus(a: Column, b: Column) -> Column:
    """What of ``a`` is not in ``b``."""

    def cut(acc: Column, x: Column) -> Column:
        left = lambda r: F.struct(r["s"].alias("s"), F.least(r["e"], x["s"]).alias("e"))
        right = lambda r: F.struct(F.greatest(r["s"], x["e"]).alias("s"), r["e"].alias("e"))
        return F.filter(F.flatten(F.transform(acc, lambda r: F.array(left(r), right(r)))), lambda r: r["s"] < r["e"])

    return normalise(F.aggregate(b, normalise(a), lambda acc, x: F.when(x["s"] < x["e"], cut(acc, x)).otherwise(acc)))


def union(a: Column, b: Column) -> Column:
    return normalise(F.concat(a, b))


def intersect(a: Column, b: Column) -> Column:
    return minus(a, minus(a, b))


def length(r: Column) -> Column:
    return F.aggregate(normalise(r), F.lit(0), lambda acc, x: acc + x["e"] - x["s"])


def is_subset(a: Column, b: Column) -> Column:
    return F.size(minus(a, b)) == 0


def equal_modulo(a: Column, b: Column, ignored: Column) -> Column:
    """Equal but for the ignored ranges."""
    return minus(a, ignored) == minus(b, ignored)


def contains(r: Column, point: Column) -> Column:
    return F.exists(r, lambda x: (x["s"] <= point) & (point < x["e"]))
