"""Brand and model from a title's tokens (R-05..R-12, R-16, R-17). Expressions only; the lists arrive by one join on brand."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.functions import text
from keyfuse.operators import lexicon as lx
from keyfuse.plans.config import ResolverConfig


def tokenised(df: DataFrame, lexicon: lx.Lexicon, cfg: ResolverConfig = ResolverConfig()) -> DataFrame:
    """Adds ``clean`` and ``tokens``, aliases applied."""
    found = text.tokens(text.clean_title(F.col("title")), cfg.max_tokens)
    found = lx.apply_phrase_aliases(found, lexicon.phrase_aliases if cfg.use_phrase_alias else {})
    return df.withColumn("clean", text.clean_title(F.col("title"))).withColumn("tokens", lx.apply_aliases(found, lexicon.aliases if cfg.use_alias else {}))


def find_brand(tokens: Column, lexicon: lx.Lexicon) -> Column:
    """The first token in the brand list, which is a set in the plan."""
    return F.get(F.filter(tokens, lambda t: t.isin(lexicon.brands) if lexicon.brands else F.lit(False)), F.lit(0))


def with_rules(df: DataFrame, lexicon: lx.Lexicon, cfg: ResolverConfig = ResolverConfig(), without: tuple[str, ...] = ()) -> DataFrame:
    """The brand's lists on each row, but for those named in ``without``. The rules are broadcast if they have at most ``broadcast_limit`` entries; else the join is left to the planner."""
    rules = lexicon.brand_rules.drop(*without)
    small = without or rules.agg(F.count("*") + F.coalesce(F.sum(F.size("models")), F.lit(0)).alias("n")).first()[0] <= cfg.broadcast_limit
    return df.join(F.broadcast(rules) if small else rules, "brand", "left")


def glue_affixes(tokens: Column, prefixes: Column, suffixes: Column) -> Column:
    """Tokens i and i+1 become one when i is a prefix or i+1 is a suffix; chains grow, ends stay alone.

    Tokens hold no blanks, so it is enough to leave out the blank between two
    that belong together and to split the line again: linear in the title.
    """
    together = lambda t, k: (k > 0) & (F.array_contains(prefixes, F.get(tokens, k - 1)) | F.array_contains(suffixes, t))
    line = F.array_join(F.transform(tokens, lambda t, k: F.when(F.coalesce(together(t, k), F.lit(False)) | (k == 0), t).otherwise(F.concat(F.lit(" "), t))), "")
    return F.when(F.size(tokens) > 0, F.split(line, " ")).otherwise(tokens)


def find_model(tokens: Column, brand: Column, models: Column, exceptions: Column, units: list[str], listed: Column | None = None) -> Column:
    """The first token that is mixed and no exception or measure, or pure and on the model list. The brand itself is no model.

    ``listed``, one flag a token, stands in for ``models`` where the list is a set in the plan.
    """

    def is_model(t, k):
        mixed = text.is_mixed(t)
        on_list = F.array_contains(models, t) if listed is None else F.get(listed, k)
        return (t != brand) & ((mixed & ~F.array_contains(exceptions, t) & ~text.is_measure(t, units)) | (~mixed & on_list))

    return F.get(F.filter(tokens, is_model), F.lit(0))


def first_listed(rows: DataFrame, models: DataFrame) -> DataFrame:
    """``(spec_id, _listed)``: where in ``glued`` the first pure token stands that is on its brand's list ``models`` (brand, token).

    For lists too long for a set in the plan: tokens meet them in a join on both, and no list travels on a row.
    """
    pure = rows.select("spec_id", "brand", F.posexplode("glued").alias("_at", "token")).filter(~text.is_mixed(F.col("token")) & (F.col("token") != F.col("brand")))
    return pure.join(models, ["brand", "token"], "left_semi").groupBy("spec_id").agg(F.min("_at").alias("_listed"))


def key_of(brand: Column, model: Column, parts: str) -> Column:
    if parts == "brand_model":
        return F.when(brand.isNotNull() & model.isNotNull(), F.concat_ws("_", brand, model))
    return {"model": model, "brand": brand}[parts]


def resolve(df: DataFrame, lexicon: lx.Lexicon, cfg: ResolverConfig = ResolverConfig()) -> DataFrame:
    """Specs ``(spec_id, source, title, ...)`` -> plus ``clean, tokens, brand, model_raw, model, identity_key, is_solved`` (R-02..R-17).

    One scan, narrow but for the joins with lists that are too long to be
    broadcast or to be a set in the plan. ``spec_id`` must be unique for those;
    on a stream, which cannot be joined back to itself, long lists ride on the rows.
    """
    from keyfuse.operators import normalize

    none = F.array().cast("array<string>")
    rows = tokenised(df, lexicon, cfg)
    sets = lexicon.sets(cfg.inline_limit)
    large = () if sets is None and df.isStreaming else ("models", "edition_models")
    rows = with_rules(rows.withColumn("brand", find_brand(F.col("tokens"), lexicon)), lexicon, cfg, large)
    lists = {c: F.coalesce(F.col(c), none) if c not in large else none for c in ("prefixes", "suffixes", "models", "exceptions")}
    prefixes = lists["prefixes"] if cfg.use_affixes and cfg.use_prefixes else none
    suffixes = lists["suffixes"] if cfg.use_affixes and cfg.use_suffixes else none
    glued = glue_affixes(F.col("tokens"), prefixes, suffixes)
    rows = rows.withColumn("glued", F.when(F.col("brand").isNotNull(), glued).otherwise(F.col("tokens")))
    listed = None
    if sets is not None and cfg.use_model_list:
        listed = F.expr(f"transform(glued, t -> {lx.in_set("concat_ws('|', brand, t)", sets[0])})")
    elif large and cfg.use_model_list:
        rows = rows.join(first_listed(rows, lexicon.listed("models", "token")), "spec_id", "left")
        listed = F.transform("glued", lambda t, k: k == F.coalesce("_listed", F.lit(-1)))
    exceptions, units = lists["exceptions"] if cfg.use_exceptions else none, lexicon.units if cfg.use_measures else []
    model = find_model(F.col("glued"), F.col("brand"), lists["models"] if cfg.use_model_list else none, exceptions, units, listed)
    rows = rows.withColumn("model_raw", F.when(F.col("brand").isNotNull(), model))
    rows = normalize.normalised(rows, lexicon, cfg, sets)
    rows = rows.withColumn("identity_key", key_of(F.col("brand"), F.col("model"), cfg.key_parts)).withColumn("is_solved", F.col("identity_key").isNotNull())
    return rows.drop("_listed", "prefixes", "suffixes", "models", "exceptions", "rewrites", "edition_models", "edition_markers")


def resolve_simple(df: DataFrame, lexicon: lx.Lexicon) -> DataFrame:
    """The simple variant (R-23): cleaning, the brand list and the first mixed token, nothing else."""
    rows = tokenised(df, lexicon, ResolverConfig(use_alias=False))
    rows = rows.withColumn("brand", find_brand(F.col("tokens"), lexicon))
    model = F.get(F.filter("tokens", lambda t: text.is_mixed(t) & (t != F.coalesce(F.col("brand"), F.lit("")))), F.lit(0))
    rows = rows.withColumn("model_raw", model).withColumn("model", model)
    return rows.withColumn("identity_key", key_of(F.col("brand"), F.col("model"), "brand_model")).withColumn("is_solved", F.col("identity_key").isNotNull())


def coverage(resolved: DataFrame) -> DataFrame:
    """Solved and all specs, and the share (R-26, M-09)."""
    return resolved.agg(F.count_if("is_solved").alias("solved"), F.count("*").alias("specs"), F.round(F.count_if("is_solved") / F.nullif(F.count("*"), F.lit(0)), 6).alias("share"))
