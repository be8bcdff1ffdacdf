"""Joins that the engine needs and SQL has no direct form for: bucketed range, interval, as-of."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def near_join(left: DataFrame, right: DataFrame, keys: list[str], value: str, width: float, condition: Column) -> DataFrame:
    """Inner join on ``keys`` of rows whose ``value`` differs by at most ``width``, then ``condition``.

    Values are cut into buckets of that width; the right side is written to its
    own bucket and both neighbours, so an equality join finds every match once.
    Columns of the sides must differ but for the keys; values are ``l_<value>`` and ``r_<value>``.
    """
    cell = lambda c: F.floor(F.col(c) / F.lit(float(width))).cast("long")
    a = left.withColumn("_cell", cell(f"l_{value}"))
    b = right.withColumn("_cell", F.explode(F.array(cell(f"r_{value}") - 1, cell(f"r_{value}"), cell(f"r_{value}") + 1)))
    close = F.abs(F.col(f"l_{value}") - F.col(f"r_{value}")) <= width
    return a.join(b, [*keys, "_cell"]).filter(close & condition).drop("_cell")


def as_of(left: DataFrame, right: DataFrame, keys: list[str], time: str, tie: str, carried: list[str], strict: bool = True) -> DataFrame:
    """Each left row with the latest right row of its keys before it (or at its time, if not ``strict``): union and one window, no self join.

    ``tie`` orders rows of one time. Both sides have ``keys``, ``time``, ``tie``; ``carried`` are taken from the right.
    """
    both = left.select("*", F.lit(True).alias("_asks"))
    packed = right.select(*keys, time, tie, F.struct(*carried).alias("_found"))
    merged = both.unionByName(packed, allowMissingColumns=True)
    order = Window.partitionBy(*keys).orderBy(F.col(time), F.col("_asks").isNotNull() if not strict else F.col("_asks").isNull(), tie)
    latest = F.last("_found", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1))
    out = merged.withColumn("_latest", latest).filter("_asks").drop("_asks", "_found")
    return out.select(*[c for c in out.columns if c != "_latest"], *[F.col(f"_latest.{c}").alias(f"latest_{c}") for c in carried])
