"""Joins by strategy: small side broadcast, hashed, merged, theta, range, as-of, semi, anti, outer, lateral."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: rows up to which a side may be broadcast; beyond it the join is shuffled
SMALL_ROWS = 200_000


def small(big: DataFrame, few: DataFrame, on: list[str], how: str = "inner", limit: int = SMALL_ROWS) -> DataFrame:
    """Broadcast ``few`` if a bounded count shows that it is small, else let the optimizer choose."""
    return big.join(F.broadcast(few) if few.limit(limit + 1).count() <= limit else few, on, how)


def hashed(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def merged(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def theta(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Nested loop with a small right side, for conditions without an equality."""
    return a.join(F.broadcast(b), condition)


def in_range(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: float) -> DataFrame:
    """points.at in [lo, hi): ranges are cut into bins of ``width``, so the join is an equi-join with a residual filter."""
    p = points.withColumn("__bin", F.floor(F.col(at) / width))
    bins = F.sequence(F.floor(F.col(lo) / width).cast("long"), F.floor(F.col(hi) / width).cast("long"))
    r = ranges.withColumn("__bin", F.explode(bins))
    return p.join(r, "__bin").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("__bin")


def as_of(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str) -> DataFrame:
    """``left`` with the ``value`` of the latest row of ``right`` at or before it: one sort of the union, no pairs."""
    r = right.select(*by, on, F.lit(0).alias("__side"), F.col(value).alias("__v"))
    cols = [c for c in left.columns if c not in (*by, on)]
    tagged = left.withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(dict(right.dtypes)[value]))
    both = tagged.unionByName(r, allowMissingColumns=True)
    w = Window.partitionBy(*by).orderBy(on, "__side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("__v", ignorenulls=True).over(w)).where("__side = 1").select(*by, on, *cols, value)


def only(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    return a.join(b, on, "left_semi")


def without(a: DataFrame, b: DataFrame, on: list[str]) -> DataFrame:
    return a.join(b, on, "left_anti")


def outer(a: DataFrame, b: DataFrame, on: list[str], how: str = "full_outer") -> DataFrame:
    return a.join(b, on, how)
