"""Model names brought to one standard: affix rewrites, equivalences, editions (R-13..R-15), in that order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.operators import lexicon as lx
from keyfuse.plans.config import ResolverConfig


def rewrite_affixes(model: Column, rewrites: Column) -> Column:
    """Each (pattern, replacement) of the brand in turn; an empty replacement removes."""
    return F.aggregate(rewrites, model, lambda m, r: F.regexp_replace(m, r["pattern"], r["replacement"]))


def equivalences(df: DataFrame, table: DataFrame, limit: int = 200_000) -> DataFrame:
    """``model`` becomes the standard of its variant, for its own brand or for all ('*').

    The relation may have a row for every product: it is broadcast only when it
    has at most ``limit`` rows, and otherwise meets the specs in a shuffle join.
    """
    small = table.limit(limit + 1).count() <= limit
    hint = F.broadcast if small else (lambda t: t)
    own = hint(table.filter("brand <> '*'").select("brand", F.col("variant").alias("model"), F.col("standard").alias("_own")))
    everywhere = hint(table.filter("brand = '*'").select(F.col("variant").alias("model"), F.col("standard").alias("_all")))
    joined = df.join(own, ["brand", "model"], "left").join(everywhere, "model", "left")
    return joined.withColumn("model", F.coalesce("_own", "_all", "model")).drop("_own", "_all")


def edition_of(tokens: Column, markers: Column, values: dict[str, str], style: str = "both") -> Column:
    """``mark`` + edition as ``mark3``: the first marker word with a known value after it, or glued to it."""
    table = lx.literal_map(values)
    spots = F.sequence(F.lit(0), F.size(tokens) - 1)

    def at(i):
        token, after = F.get(tokens, i), F.get(tokens, i + 1)
        apart = F.when(F.array_contains(markers, token), F.concat(token, F.try_element_at(table, after)))
        fitting = F.filter(markers, lambda m: F.startswith(token, m) & F.try_element_at(table, F.substring(token, F.length(m) + 1, F.length(token))).isNotNull())
        glued = F.get(F.transform(fitting, lambda m: F.concat(m, F.try_element_at(table, F.substring(token, F.length(m) + 1, F.length(token))))), F.lit(0))
        return {"separate": apart, "glued": glued, "both": F.coalesce(apart, glued)}[style]

    return F.when(F.size(tokens) > 0, F.get(F.filter(F.transform(spots, at), lambda x: x.isNotNull()), F.lit(0)))


def attach_edition(model: Column, tokens: Column, sensitive: Column, markers: Column, values: dict[str, str], style: str = "both") -> Column:
    """Models on the sensitive list get the title's edition; others stay as they are."""
    return F.when(sensitive, F.concat_ws("_", model, edition_of(tokens, markers, values, style))).otherwise(model)


def normalised(rows: DataFrame, lexicon: lx.Lexicon, cfg: ResolverConfig, sets: tuple[list[str], list[str]] | None = None) -> DataFrame:
    """``model_raw`` -> ``model`` for rows that carry their brand's lists; ``sets`` has the sensitive models when the rows do not; without either they come by a join."""
    model = F.col("model_raw")
    if cfg.use_rewrites:
        model = F.when(F.col("rewrites").isNotNull() & model.isNotNull(), rewrite_affixes(model, F.col("rewrites"))).otherwise(model)
    rows = rows.withColumn("model", model)
    if cfg.use_equivalences and lexicon.equivalences is not None:
        rows = equivalences(rows, lexicon.equivalences, cfg.broadcast_limit)
    if cfg.use_editions:
        none = F.array().cast("array<string>")
        if "edition_models" in rows.columns:
            on_row = F.array_contains(F.coalesce("edition_models", none), F.col("model"))
        elif sets is not None:
            on_row = F.expr(lx.in_set("concat_ws('|', brand, model)", sets[1]))
        else:
            rows = rows.join(lexicon.listed("edition_models", "model").withColumn("_sensitive", F.lit(True)), ["brand", "model"], "left")
            on_row = F.col("_sensitive").isNotNull()
        edited = attach_edition(F.col("model"), F.col("tokens"), F.col("model").isNotNull() & on_row, F.coalesce("edition_markers", none), lexicon.edition_values, cfg.edition_style)
        rows = rows.withColumn("model", edited).drop("_sensitive")
    return rows
