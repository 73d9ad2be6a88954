"""Joins and windows the methods lean on that are more than one call."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, take: list[str]) -> DataFrame:
    """Each left row with the values of the latest right row of the same key at or before it (ties: the greatest values).

    One union and one window over the key: a single exchange, no pairs.
    """
    l = left.select("*", F.lit(1).alias("__side"), F.lit(None).cast(right.select(F.struct(at, *take).alias("s")).schema["s"].dataType).alias("__hit"))
    r = right.select(*[F.col(c) if c in (by, at) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(0).alias("__side"), F.struct(at, *take).alias("__hit"))
    w = Window.partitionBy(by).orderBy(at, "__side", "__hit").rowsBetween(Window.unboundedPreceding, 0)
    out = l.unionByName(r).withColumn("__last", F.last("__hit", ignorenulls=True).over(w)).where("__side = 1")
    return out.select(*left.columns, *[F.col(f"__last.{c}").alias(f"prev_{c}") for c in take])


def range_join(rows: DataFrame, bins: DataFrame, value: str, low: str = "lo", high: str = "hi", most: int = 100_000, buckets: int = 256) -> DataFrame:
    """Rows with the bin that holds their value (lo <= value < hi); bins must be disjoint. Few bins are broadcast. More are met bucket by
    bucket by a window over the sorted union: buckets are ranges of equally many bins, and a bin counts in each that it reaches into."""
    if bins.count() <= most:
        return rows.join(F.broadcast(bins), (F.col(value) >= F.col(low)) & (F.col(value) < F.col(high)))
    names = [c for c in bins.columns if c not in (low, high)]
    edges = sorted({float(x) for x in bins.approxQuantile(low, [i / buckets for i in range(1, buckets)], 0.001)})
    place = lambda c: F.size(F.filter(F.array(*[F.lit(e) for e in edges]), lambda e: e <= c)) if edges else F.lit(0)
    tagged = bins.withColumn("__part", F.explode(F.sequence(place(F.col(low)), place(F.col(high))))).withColumnRenamed(low, value)
    met = as_of(rows.withColumn("__part", place(F.col(value))), tagged, "__part", value, [high, *names])
    return met.where(F.col(value) < F.col(f"prev_{high}")).drop("__part")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Equi-join for a left side with hot keys: its rows are spread over `salts`, the right side's repeated.

    Both sides are sorted and merged: Spark's size estimate leaves out that the right side is repeated, so it would be sent whole to the driver.
    """
    l = left.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    r = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return l.join(r.hint("merge"), [key, "__salt"]).drop("__salt")


def top_k(rows: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    """The first k rows of each group."""
    return rows.withColumn("__place", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("__place") <= k).drop("__place")
