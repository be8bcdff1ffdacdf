"""Clusters by equality: identity key for solved specs, title for the others (R-18..R-20)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize


def keyed(resolved: DataFrame, title_fallback: bool = True, title_key: str = "clean") -> DataFrame:
    """``(spec_id, origin, k1, k2)``: what a spec is grouped on. k2, the brand's length, keeps ab + c apart from a + bc. Specs with neither key nor title get none and are left out."""
    title = F.col("clean") if title_key == "clean" else F.col("title")
    by_title = F.when(F.lit(title_fallback) & (F.col("clean") != ""), title)
    solved = F.col("is_solved")
    rows = resolved.select(
        "spec_id", F.when(solved, "key").otherwise("title").alias("origin"), F.when(solved, F.col("identity_key")).otherwise(by_title).alias("k1"),
        F.when(solved & (F.col("identity_key") == F.concat("brand", F.lit("_"), "model")), F.length("brand")).otherwise(0).alias("k2"),
    )
    return rows.filter("k1 is not null")


def grouped(rows: DataFrame, keep_singletons: bool = False, shared: bool = False) -> DataFrame:
    """Keyed specs -> ``(spec_id, cluster_id, origin)``; cluster_id is the least spec_id.

    Sizes come from partial counts. Only groups of two or more are joined back,
    from a written table when ``shared``, so that one very large group is
    split by adaptive execution rather than gathered.
    """
    hashed = rows.withColumn("h", F.xxhash64("origin", "k1", "k2"))
    heads = hashed.groupBy("origin", "h", "k1", "k2").agg(F.min("spec_id").alias("cluster_id"), F.count("*").alias("members"))
    heads = heads if keep_singletons else heads.filter("members > 1")
    heads = materialize(heads, "clusters") if shared else heads
    return hashed.join(heads, ["origin", "h", "k1", "k2"]).select("spec_id", "cluster_id", "origin")


def by_key(resolved: DataFrame, keep_singletons: bool = False) -> DataFrame:
    """Solved specs with equal identity key."""
    return grouped(keyed(resolved.filter("is_solved")), keep_singletons)


def by_title(resolved: DataFrame, on: str = "clean", keep_singletons: bool = False) -> DataFrame:
    """Unsolved specs with equal title; blank titles match nothing."""
    return grouped(keyed(resolved.filter("not is_solved"), True, on), keep_singletons)


def resolve_clusters(resolved: DataFrame, title_fallback: bool = True, title_key: str = "clean", keep_singletons: bool = False, shared: bool = False) -> DataFrame:
    """Both in one pass: rows carry their origin, so they share one exchange and never mix."""
    return grouped(keyed(resolved, title_fallback, title_key), keep_singletons, shared)


def profile(clusters: DataFrame, resolved: DataFrame) -> DataFrame:
    """Per cluster: members, sources, spellings of the title, and the longest title (U-04); built-in aggregates, no Python."""
    rows = clusters.join(resolved.select("spec_id", "source", "title"), "spec_id")
    longest = F.max_by("title", F.struct(F.length("title"), -F.col("spec_id")))
    return rows.groupBy("cluster_id").agg(F.count("*").alias("members"), F.countDistinct("source").alias("sources"), F.countDistinct("title").alias("spellings"), longest.alias("longest"))
