"""Switches of the rule resolver. Each stage can be turned off for ablation."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ResolverConfig:
    first_n: int = 4  # words kept for blocking and matching
    use_alias: bool = True
    use_phrase_alias: bool = True
    use_affixes: bool = True
    use_prefixes: bool = True
    use_suffixes: bool = True
    use_model_list: bool = True
    use_exceptions: bool = True
    use_measures: bool = True
    use_rewrites: bool = True
    use_equivalences: bool = True
    use_editions: bool = True
    use_title_fallback: bool = True
    title_key: str = "clean"  # or "raw"
    key_parts: str = "brand_model"  # or "model", "brand"
    edition_style: str = "both"  # "separate", "glued" or "both"
    max_tokens: int | None = None
    broadcast_limit: int = 200_000  # lexicon entries; beyond that a shuffle join
    inline_limit: int = 50_000  # listed models that become a hash set in the plan; beyond that tokens meet them in a join
    max_cluster_pairs: int = 10_000_000
    on_giant: str = "fail"  # or "skip", "clusters_only"


STAGES = ("use_alias", "use_phrase_alias", "use_affixes", "use_model_list", "use_exceptions", "use_measures", "use_rewrites", "use_equivalences", "use_editions", "use_title_fallback")
