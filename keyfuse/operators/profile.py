"""What a collection looks like before anything is resolved (P-01..P-07)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyfuse.functions import text
from keyfuse.operators import extract, lexicon as lx


def sources(df: DataFrame) -> DataFrame:
    """Specs per source with share, rank and running share; the windows run over one row a source."""
    counts = df.groupBy("source").agg(F.count("*").alias("specs"))
    order = Window.orderBy(F.desc("specs"), "source")
    total = F.sum("specs").over(Window.partitionBy())
    return counts.select(
        "source", "specs", F.round(F.col("specs") / total, 6).alias("share"), F.row_number().over(order).cast("long").alias("rank"),
        F.round(F.sum("specs").over(order.rowsBetween(Window.unboundedPreceding, 0)) / total, 6).alias("running_share"),
    )


def attributes(df: DataFrame, exact: bool = True) -> DataFrame:
    """Specs and sources of each attribute name of an open map, and whether every source, and every spec, has it."""
    count = F.countDistinct if exact else F.approx_count_distinct
    each = df.select("spec_id", "source", F.explode(F.map_keys("attrs")).alias("name"))
    named = each.groupBy("name").agg(F.count("*").alias("specs"), count("source").alias("sources"))
    total = df.agg(F.count("*").alias("all_specs"), count("source").alias("all_sources"))
    out = named.crossJoin(F.broadcast(total))
    return out.select("name", "specs", "sources", (F.col("sources") == F.col("all_sources")).alias("in_all_sources"), (F.col("specs") == F.col("all_specs")).alias("universal"))


def title_present(df: DataFrame) -> DataFrame:
    blank = F.col("title").isNull() | (F.trim("title") == "")
    return df.agg(F.count("*").alias("specs"), F.count_if(F.col("title").isNull()).alias("missing"), F.count_if(blank).alias("blank"))


def name_overlap(df: DataFrame, min_shared: int = 1) -> DataFrame:
    """Pairs of attribute names by the values they share: many shared values hint at synonyms, none under one name at homonyms."""
    values = df.select(F.explode("attrs").alias("name", "value")).distinct()
    left, right = (values.select(F.col("name").alias(f"{s}_name"), "value") for s in ("left", "right"))
    met = left.join(right, "value").filter("left_name < right_name").groupBy("left_name", "right_name").agg(F.count("*").alias("shared"))
    return met.filter(F.col("shared") >= min_shared)


def positions(df: DataFrame, lexicon: lx.Lexicon) -> DataFrame:
    """Where in the title the brand and the first mixed word stand: why a cut after a few words can work."""
    rows = extract.tokenised(df, lexicon).withColumn("brand", extract.find_brand(F.col("tokens"), lexicon))
    mixed = F.get(F.filter("tokens", lambda t: text.is_mixed(t) & (t != F.coalesce(F.col("brand"), F.lit("")))), F.lit(0))
    at = rows.select(F.size("tokens").alias("words"), F.nullif(F.array_position("tokens", F.col("brand")), F.lit(0)).alias("brand_at"), F.nullif(F.array_position("tokens", mixed), F.lit(0)).alias("model_at"))
    return at.groupBy("brand_at", "model_at").agg(F.count("*").alias("specs"), F.max("words").alias("most_words"))


def dirty_sources(resolved: DataFrame) -> DataFrame:
    """Entities that one source lists more than once."""
    return resolved.filter("is_solved").groupBy("source", "identity_key").agg(F.count("*").alias("specs")).filter("specs > 1")


def unseen_brands(resolved: DataFrame, labels: DataFrame) -> DataFrame:
    """Brands of the collection that no labelled spec has."""
    labelled = labels.select(F.explode(F.array("left_id", "right_id")).alias("spec_id")).distinct()
    seen = resolved.join(labelled, "spec_id", "left_semi").select("brand").distinct()
    return resolved.filter("brand is not null").groupBy("brand").agg(F.count("*").alias("specs")).join(seen, "brand", "left_anti")
