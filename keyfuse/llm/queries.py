"""The operators of this package as registered queries over whole tables.

Each query is a thin layer: it reads its table, calls the operator with
production parameters and derives the columns that its contract names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyfuse.llm import bitsliced, chat_tree, html_text, importance, mixing, oracles, packing, quality_rules, simhash, substring_dedup, url_filter


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer(name: str) -> str:
    """The file of a public tokenizer on this machine; executors have the same."""
    from keyfuse import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return html_text.extract(pages).withColumn("n_chars", F.length("text").cast("long"))


#: (verdict, host, path prefix); fixed by the query's contract.
URL_RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page's outcome is the label of the row with its number: good if of quality and not toxic."""
    labels = _table(spark, sf_dir, "labels")
    good = ((F.col("quality") == 1) & (F.col("toxic") == 0)).cast("int")
    outcomes = labels.select(F.col("doc_id").alias("page"), good.alias("good"))
    return url_filter.judge(_table(spark, sf_dir, "pages"), outcomes, URL_RULES)


def op3_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = _table(spark, sf_dir, "embeddings")
    return bitsliced.top_k(vectors, vectors.filter("vec_id % 20 = 0"), k=20, scale=64)


def op4_chat_prefix_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    control = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", control), (-7, 1, "assistant", control)], "conv_id long, turn long, role string, text string")
    vocabulary = tokenizer("byte_bpe_50k.json")
    return chat_tree.digests(chat_tree.format_conversations(rows.unionByName(extra), vocabulary), vocabulary)


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sampled documents with their cell, token count, raked weight of the cell and probability."""
    mixed = mixing.mix(_table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source"), budget=0.5)
    return mixed.select("doc_id", "source", "lang", "mix.topic", F.col("mix.tokens").alias("n_tokens"), F.round("mix.weight", 6).alias("cell_weight"), F.round("mix.probability", 6).alias("probability"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer("word_bpe_49k.json"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(_table(spark, sf_dir, "documents"))


def op8_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(_table(spark, sf_dir, "documents"), shingle=4, max_bits=4)


def op9_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Target: labelled documents of quality that are not toxic. As many are drawn as the labels say have quality."""
    labels = _table(spark, sf_dir, "labels")
    share = labels.agg(F.avg((F.col("quality") == 1).cast("int")).alias("s")).first()["s"]
    good = labels.filter("quality = 1 and toxic = 0").select("doc_id")
    drawn = importance.select(_table(spark, sf_dir, "documents"), good, 1.0 if share is None else share)
    return drawn.select("doc_id", F.round("log_importance", 6).alias("log_importance"), F.round("key", 6).alias("draw_key"), F.lit(True).alias("kept"))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document's text after the cut and what was removed from it: spans as ``start-stop`` in the original text."""
    out = substring_dedup.deduplicate(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    spans = F.transform("removed_spans", lambda s: F.concat_ws("-", s["start"], s["stop"]))
    gone = F.aggregate("removed_spans", F.lit(0).cast("long"), lambda a, s: a + s["stop"] - s["start"])
    return out.select("doc_id", "text", F.array_join(spans, ",").alias("removed"), F.size("removed_spans").cast("long").alias("n_removed"), gone.alias("removed_chars"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_html_extraction, op2_url_filter, op3_exact_top_k, op4_chat_prefix_tree, op5_source_mixing, op6_packing, op7_quality_rules, op8_simhash_near_dedup, op9_importance_resampling, op10_substring_dedup)}


def oracle_sql() -> dict[str, str]:
    return oracles.oracle_sql(URL_RULES)
