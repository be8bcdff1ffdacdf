"""Matching pairs (R-21): unordered, left < right, from clusters or from labels."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize

PART = 16384  # a group of more rows is dealt into parts


def canonical(pairs: DataFrame, left: str = "left_id", right: str = "right_id") -> DataFrame:
    """left < right, no self pairs, each pair once; other columns are dropped."""
    ends = pairs.select(F.least(left, right).alias("left_id"), F.greatest(left, right).alias("right_id"))
    return ends.filter("left_id < right_id").distinct()


def giants(clusters: DataFrame, max_pairs: int) -> DataFrame:
    """Clusters that would emit more pairs than ``max_pairs``: ``(cluster_id, members)``."""
    return clusters.groupBy("cluster_id").agg(F.count("*").alias("members")).filter(F.col("members") * (F.col("members") - 1) / 2 > max_pairs)


def emit(clusters: DataFrame, max_cluster_pairs: int | None = None, on_giant: str = "fail") -> DataFrame:
    """All pairs of each cluster, by a self join on the cluster; no row ever holds a cluster.

    With ``max_cluster_pairs`` a guard counts first: ``fail`` raises and names
    the clusters, ``skip`` leaves them out, ``clusters_only`` gives no pairs at
    all. Scores do not need pairs: see ``metrics.cluster_scores``.
    """
    rows = clusters.select("cluster_id", "spec_id")
    if on_giant == "clusters_only":
        return rows.select(F.col("spec_id").alias("left_id"), F.col("spec_id").alias("right_id")).limit(0)
    if max_cluster_pairs is not None:
        large = giants(clusters, max_cluster_pairs)
        if on_giant == "fail" and (found := large.orderBy(F.desc("members")).take(3)):
            raise ValueError(f"clusters over {max_cluster_pairs} pairs, the largest: {[tuple(r) for r in found]}")
        rows = rows.join(large.select("cluster_id"), "cluster_id", "left_anti") if on_giant == "skip" else rows
    left, right = rows.withColumnRenamed("spec_id", "left_id"), rows.withColumnRenamed("spec_id", "right_id")
    return left.join(right, "cluster_id").filter("left_id < right_id").select("left_id", "right_id")


def within(rows: DataFrame, key: str, others: tuple[str, ...] = ()) -> DataFrame:
    """Rows ``(key, spec_id, *others)`` -> all pairs of a key as ``(left_id, right_id, left_<other>, right_<other>)``.

    A group of more than ``PART`` rows is dealt into parts, and each two parts
    meet in a tile. Parts move as arrays, once for each part they meet, and
    become rows again where they are joined. The number of partitions is
    fixed, since a short input makes a long output that must not be drawn
    together.
    """
    tasks = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * rows.sparkSession.sparkContext.defaultParallelism)
    rows = rows.select(F.col(key).alias("_key"), "spec_id", *[F.col(c).alias(f"_{c}") for c in others]).filter("_key is not null and spec_id is not null")
    large = materialize(rows.groupBy("_key").agg(F.count("*").alias("_n")).filter(F.col("_n") > PART), "large-groups")
    dealt = rows.join(large, "_key", "left").withColumn("_parts", F.ceil(F.coalesce("_n", F.lit(1)) / F.lit(float(PART))).cast("int"))
    dealt = dealt.withColumn("_part", F.pmod(F.xxhash64("spec_id"), "_parts").cast("int"))
    member = F.struct("spec_id", *[f"_{c}" for c in others]) if others else F.col("spec_id")
    parts = dealt.groupBy("_key", "_parts", "_part").agg(F.sort_array(F.collect_list(member)).alias("_ids"))
    left = parts.select("_key", F.col("_part").alias("_x"), F.explode(F.sequence("_part", F.col("_parts") - 1)).alias("_y"), F.col("_ids").alias("_left"))
    right = parts.select("_key", F.explode(F.sequence(F.lit(0), "_part")).alias("_x"), F.col("_part").alias("_y"), F.col("_ids").alias("_right"))
    left, right = (side.repartition(tasks, "_key", "_x", "_y").select("_key", "_x", "_y", F.explode(f"_{name}").alias(f"_{end}")) for side, name, end in ((left, "left", "a"), (right, "right", "b")))
    met = left.join(right.hint("merge"), ["_key", "_x", "_y"])
    a, b = ("_a.spec_id", "_b.spec_id") if others else ("_a", "_b")
    met = met.filter((F.col("_x") < F.col("_y")) | (F.col(a) < F.col(b)))
    first = F.col(a) < F.col(b)
    carried = [F.when(first if side == "left" else ~first, F.col(f"_a._{c}")).otherwise(F.col(f"_b._{c}")).alias(f"{side}_{c}") for side in ("left", "right") for c in others]
    return met.select(F.least(a, b).alias("left_id"), F.greatest(a, b).alias("right_id"), *carried)


def memberships(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two clusterings of the same specs -> ``(spec_id, a, b)``: the cluster in each, null where a spec is in none. Written once."""
    left, right = (x.select("spec_id", F.col("cluster_id").alias(n)) for x, n in ((a, "a"), (b, "b")))
    return materialize(left.join(right, "spec_id", "full"), "memberships")


def shared(both: DataFrame) -> DataFrame:
    """Pairs of both clusterings: those of each common part. No pair that is in one alone is made."""
    return emit(both.filter("a is not null and b is not null").select(F.struct("a", "b").alias("cluster_id"), "spec_id"))


def only(both: DataFrame, first: str = "a", second: str = "b") -> DataFrame:
    """Pairs of the first clustering that the second does not have; pairs of the second are never made."""
    apart = F.coalesce(F.col(f"left_{second}") != F.col(f"right_{second}"), F.lit(True))
    return within(both, first, (second,)).filter(apart).select("left_id", "right_id")


def either(both: DataFrame) -> DataFrame:
    """Pairs of one clustering or the other, each once without a distinct: all of the first, and those that only the second has."""
    return within(both, "a").unionAll(only(both, "b", "a"))


def operation_counts(both: DataFrame) -> DataFrame:
    """``(union_all, intersect_all, except_all)`` of the pairs of two clusterings, from the sizes of their parts; no pairs are made."""
    cells = materialize(both.groupBy("a", "b").agg(F.count("*").alias("n")), "cells")
    n = F.col("n")
    total = lambda df, name: df.agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).cast("long").alias(name))
    a, b = (total(cells.filter(F.col(c).isNotNull()).groupBy(c).agg(F.sum(n).alias("n")), c) for c in ("a", "b"))
    row = a.crossJoin(b).crossJoin(total(cells.filter("a is not null and b is not null"), "same"))
    return row.select((F.col("a") + F.col("b")).alias("union_all"), F.col("same").alias("intersect_all"), (F.col("a") - F.col("same")).alias("except_all"))
