"""Operators around the methods that Spark has no single call for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, intervals: DataFrame, at: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points inside [lo, hi): both sides are cut into buckets of ``width``, joined on the bucket, then tested."""
    first, last = F.floor(F.col(lo) / width).cast("long"), (F.ceil(F.col(hi) / width) - 1).cast("long")
    spread = intervals.filter(F.col(lo) < F.col(hi)).withColumn("__b", F.explode(F.sequence(first, F.greatest(first, last))))
    dealt = points.withColumn("__b", F.floor(F.col(at) / width).cast("long"))
    return dealt.join(spread, "__b").filter((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("__b")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each left row with the right ``value`` of the same key latest at or before it: one union and one window, no range join.

    Both have ``key`` and ``at``; right rows come first at equal times.
    """
    rows = right.select(key, at, F.col(value).alias("__v"), F.lit(0).alias("__side"), *(F.lit(None).cast(t).alias(c) for c, t in left.dtypes if c not in (key, at)))
    own = left.select(key, at, F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"), F.lit(1).alias("__side"), *(c for c in left.columns if c not in (key, at)))
    seen = F.last("__v", ignorenulls=True).over(Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0))
    return rows.unionByName(own).withColumn(value, seen).filter("__side = 1").drop("__v", "__side")


def salted_join(hot: DataFrame, other: DataFrame, key: str, salts: int = 16, spread: Column | None = None) -> DataFrame:
    """Equi-join with the rows of a hot key dealt over ``salts`` tasks and the other side repeated for each."""
    a = hot.withColumn("__salt", F.pmod(spread if spread is not None else F.xxhash64(*hot.columns), F.lit(salts)).cast("int"))
    b = other.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "__salt"]).drop("__salt")


def sampled(df: DataFrame, key: str, share: float) -> DataFrame:
    """A repeatable sample of keys by a multiplicative hash."""
    return df.filter((F.col(key) * 2654435761) % 4294967296 < int(share * 4294967296))


def global_order(df: DataFrame, *keys: str, weight: str | None = None) -> DataFrame:
    """``df`` with ``rank`` (from 0) in the order of ``keys``, which should be unique together, and with ``weight`` the sum
    ``before`` of what comes earlier: rows are dealt by range, ranked inside each range, and moved up by what the ranges before
    hold. No task sees more than a range."""
    from forestbalance.shared import cut_lineage

    dealt = cut_lineage(df.repartitionByRange(*keys).withColumn("__range", F.spark_partition_id()), "order")
    counts = dealt.groupBy(F.col("__range").alias("__r")).agg(F.count(F.lit(1)).alias("n"), (F.sum(weight) if weight else F.lit(0)).alias("s"))
    # As many rows as there are ranges.
    earlier = Window.orderBy("__r").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("__r", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("__n"), F.coalesce(F.sum("s").over(earlier), F.lit(0)).alias("__s"))
    own = Window.partitionBy("__range").orderBy(*keys)
    ranked = dealt.withColumn("__k", F.row_number().over(own))
    if weight:
        ranked = ranked.withColumn("__w", F.sum(weight).over(own.rowsBetween(Window.unboundedPreceding, 0)) - F.col(weight))
    ranked = ranked.join(base, F.col("__range") == F.col("__r")).withColumn("rank", F.col("__n") + F.col("__k") - 1)
    if weight:
        ranked = ranked.withColumn("before", F.col("__s") + F.col("__w"))
    return ranked.drop("__range", "__r", "__n", "__s", "__k", "__w")
