"""A training corpus from raw documents, in five stages that each decide on all that the one before kept.

Quality rules drop documents they reject; of each group of near copies the one
with the least id stays; text that an earlier document holds is cut out; what
is left is sampled to target weights and packed into windows of tokens. All but
the last stage return the columns of ``documents``.

What a stage wrote for itself is deleted as the next one begins, whose input is
by then the written result; where it is not, and its plan still reads from such
a table, everything stays until ``workspace.discard``.

Defined results: null and empty texts have no words and fail the quality rules.
Rows that repeat another are exact copies, and rows that share an id stay
together. Rows without an id are judged for quality, are no copy of any other,
and count in the mixture as one. ``documents`` needs doc_id, text, lang and
source; n_chars, where there is one, follows the text; other columns may have
any name and come through all stages but the last. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyfuse.llm import mixing, packing, quality_rules, simhash, substring_dedup
from keyfuse.llm.queries import tokenizer
from keyfuse.llm.worker_memory import trim_driver
from keyfuse.plans.workspace import drop_tables, materialize, reads, recorded


_spent: dict[tuple[str, str], list[str]] = {}


def _stage(fn: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """``fn`` as a stage that deletes what the stage before it on the same input wrote for itself."""

    @wraps(fn)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        key = spark.sparkContext.applicationId, sf_dir
        before = _spent.pop(key, []) if fn.__name__ != STAGES[0][1].__name__ else []
        kept = [] if drop_tables(spark, before, docs) else before
        trim_driver(spark)
        with recorded() as paths:
            out = fn(docs)
        _spent[key] = [*kept, *paths]
        return out

    return run


@_stage
def good_documents(docs: DataFrame) -> DataFrame:
    return quality_rules.keep_good(docs)


@_stage
def one_of_each_group(docs: DataFrame) -> DataFrame:
    return simhash.keep_one(docs)


@_stage
def without_repeats(docs: DataFrame) -> DataFrame:
    cut = substring_dedup.deduplicate(docs)
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return cut.select(*docs.columns)


@_stage
def mixed(docs: DataFrame) -> DataFrame:
    return mixing.mix(docs, budget=0.8).select(*docs.columns)


@_stage
def packed(docs: DataFrame) -> DataFrame:
    return packing.pack(docs, tokenizer("word_bpe_49k.json"), keep_words=False)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", good_documents),
    ("simhash_near_dedup", one_of_each_group),
    ("substring_dedup", without_repeats),
    ("source_mixing", mixed),
    ("packing", packed),
]

#: Expectation-maximisation, fingerprints and a tokenizer are beyond SQL; the tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The packed pieces of the whole table ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        before = reads(docs) if name != STAGES[0][0] else []
        docs = materialize(stage(spark, docs, sf_dir), name)
        _spent[spark.sparkContext.applicationId, sf_dir] += before
    return STAGES[-1][1](spark, docs, sf_dir)
