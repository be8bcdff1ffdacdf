"""Transitive closure of matches as connected components (L-04, L-05).

Star contraction: each round hooks every vertex's larger neighbours to its
smallest neighbour, then every smaller neighbour to the smallest one. The edge
set shrinks to one star per component in O(log n) rounds. Each round is two
aggregations and two joins; a vertex with very many neighbours only ever meets
a partial minimum (aggregation) or a join that adaptive execution can split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize


def _state(edges: DataFrame) -> tuple:
    """A fingerprint of the edge set that does not depend on row order."""
    row = edges.agg(
        F.count("*").alias("n"), F.bit_xor(F.xxhash64("child", "parent")).alias("x"), F.sum(F.pmod(F.xxhash64("parent", "child"), F.lit(1 << 31))).alias("s")
    ).first()
    return tuple(row)


def _large_star(edges: DataFrame, label: str) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("parent").alias("child"), F.col("child").alias("parent")))
    least = materialize(both.groupBy("child").agg(F.least(F.min("parent"), F.col("child")).alias("root")), f"{label}-large")
    return both.filter("parent > child").join(least, "child").select(F.col("parent").alias("child"), F.col("root").alias("parent")).distinct()


def _small_star(edges: DataFrame, label: str) -> DataFrame:
    least = materialize(edges.groupBy("child").agg(F.min("parent").alias("root")), f"{label}-small")
    hooked = edges.join(least, "child").filter("parent <> root").select(F.col("parent").alias("child"), F.col("root").alias("parent"))
    return hooked.unionByName(least.select("child", F.col("root").alias("parent"))).distinct()


def connected_components(links: DataFrame, left: str = "left_id", right: str = "right_id", max_rounds: int = 60) -> DataFrame:
    """Links between ids -> ``(id, component_id)``, one row per id that occurs in a link.

    ``component_id`` is the least id reachable. Null ends, self links, repeated
    and mirrored links are allowed: links with a null end are ignored, and a
    self link only makes its id appear.
    """
    ends = links.select(F.col(left).alias("a"), F.col(right).alias("b")).filter("a is not null and b is not null")
    edges = materialize(ends.filter("a <> b").select(F.greatest("a", "b").alias("child"), F.least("a", "b").alias("parent")).distinct(), "edges")
    before, settled = _state(edges), False
    for turn in range(max_rounds):
        edges = materialize(_small_star(materialize(_large_star(edges, f"cc{turn}"), f"cc{turn}-l"), f"cc{turn}"), f"cc{turn}-s")
        now = _state(edges)
        if now == before:
            settled = True
            break
        before = now
    if not settled and before[0]:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    loops = ends.filter("a = b").select(F.col("a").alias("id"), F.col("a").alias("component_id"))
    stars = edges.select(F.col("child").alias("id"), F.col("parent").alias("component_id"))
    roots = edges.select(F.col("parent").alias("id"), F.col("parent").alias("component_id"))
    return stars.unionByName(roots).unionByName(loops).groupBy("id").agg(F.min("component_id").alias("component_id"))


def transitive(pairs: DataFrame) -> DataFrame:
    """Matched pairs -> ``(spec_id, entity_id)`` under closure (L-04)."""
    return connected_components(pairs).select(F.col("id").alias("spec_id"), F.col("component_id").alias("entity_id"))


def violations(labels: DataFrame) -> DataFrame:
    """Labelled pairs that closure of the matches contradicts: both ends in one entity, label 0 (L-05)."""
    entity = materialize(transitive(labels.filter("label = 1").select("left_id", "right_id")), "entities")
    return (
        labels.filter("label = 0")
        .join(entity.select(F.col("spec_id").alias("left_id"), F.col("entity_id").alias("left_entity")), "left_id")
        .join(entity.select(F.col("spec_id").alias("right_id"), F.col("entity_id").alias("right_entity")), "right_id")
        .filter("left_entity = right_entity")
        .select("left_id", "right_id", F.col("left_entity").alias("entity_id"))
    )
