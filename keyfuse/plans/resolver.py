"""End to end: specs to matching pairs by rules (R-22, R-23, R-25)."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.operators import cluster, extract, metrics, pairs
from keyfuse.operators.lexicon import Lexicon
from keyfuse.plans.config import STAGES, ResolverConfig
from keyfuse.plans.workspace import materialize


def resolve_clusters(specs: DataFrame, lexicon: Lexicon, cfg: ResolverConfig = ResolverConfig()) -> DataFrame:
    """Specs -> ``(spec_id, cluster_id, origin)``.

    Clusters and pairs read a spec's key several times; the keys (ids and keys
    only) are written once, so titles are read and resolved in a single pass.
    """
    keys = cluster.keyed(extract.resolve(specs, lexicon, cfg), cfg.use_title_fallback, cfg.title_key)
    return cluster.grouped(materialize(keys, "keys"))


def resolve_pairs(specs: DataFrame, lexicon: Lexicon, cfg: ResolverConfig = ResolverConfig(), guard: bool = False) -> DataFrame:
    """Specs ``(spec_id, source, title)`` -> ``(left_id, right_id)``. ``guard`` spends one count on giant clusters first."""
    return pairs.emit(resolve_clusters(specs, lexicon, cfg), cfg.max_cluster_pairs if guard else None, cfg.on_giant)


def resolve_simple_clusters(specs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """Clusters of the simple variant: no lists but the brands, no fallback to titles."""
    keys = cluster.keyed(extract.resolve_simple(specs, lexicon).filter("is_solved"))
    return cluster.grouped(materialize(keys, "keys"))


def resolve_simple_pairs(specs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """Pairs of the simple variant. A word that many titles of a brand share makes one large cluster there, whose pairs grow with its square."""
    return pairs.emit(resolve_simple_clusters(specs, lexicon))


def ablation(specs: DataFrame, truth: DataFrame, lexicon: Lexicon, stages: tuple[str, ...] = STAGES) -> DataFrame:
    """One row of scores with all stages on, and one for each stage turned off. Scored on clusters; no pairs are made."""
    base = ResolverConfig()
    runs = [("all", base), *[(s, replace(base, **{s: False})) for s in stages]]
    out = None
    for name, cfg in runs:
        row = metrics.cluster_scores(resolve_clusters(specs, lexicon, cfg), truth).withColumn("stage_off", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out
