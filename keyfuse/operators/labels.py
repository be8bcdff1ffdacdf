"""Labelled pairs: making, profiling, splitting (L-01..L-08). Closure of matches is in ``closure``."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


MOST_SPECS = 20_000  # of a sample that people label; every pair of it is made


def all_pairs(sample: DataFrame) -> DataFrame:
    """Every pair of a sample ``(spec_id, entity)`` with its label (L-01). A sample of more than ``MOST_SPECS`` is refused, not cut."""
    if sample.limit(MOST_SPECS + 1).count() > MOST_SPECS:
        raise ValueError(f"all pairs of more than {MOST_SPECS} specs: label a sample, or block")
    left = sample.select(F.col("spec_id").alias("left_id"), F.col("entity").alias("e1"))
    right = sample.select(F.col("spec_id").alias("right_id"), F.col("entity").alias("e2"))
    return left.crossJoin(right).filter("left_id < right_id").select("left_id", "right_id", (F.col("e1") == F.col("e2")).cast("int").alias("label"))


def expand(y: DataFrame, sample: DataFrame, keep=None) -> DataFrame:
    """A larger, incomplete label set that contains ``y`` (L-02). ``keep`` is a condition on the new pairs."""
    more = all_pairs(sample)
    return y.unionByName(more.filter(keep) if keep is not None else more).dropDuplicates(["left_id", "right_id"])


def profile(labels: DataFrame) -> DataFrame:
    """Couples, matches, non-matches, share and the number of specs (L-03, P-08, M-12)."""
    counts = labels.agg(F.count("*").alias("couples"), F.count_if(F.col("label") == 1).alias("matches"), F.count_if(F.col("label") == 0).alias("non_matches"))
    specs = labels.select(F.explode(F.array("left_id", "right_id")).alias("id")).agg(F.countDistinct("id").alias("specs"))
    return counts.crossJoin(specs).withColumn("share", F.round(F.col("matches") / F.nullif(F.col("couples"), F.lit(0)), 6))


def split(labels: DataFrame, exact: bool = True) -> DataFrame:
    """Adds ``split``: train, valid or test in the ratio 3:1:1 with the same share of matches (L-06).

    Exact: rank within each label, for label sets of a size people can make. Otherwise by a hash of the pair, without a shuffle.
    """
    if exact:
        turn = (F.row_number().over(Window.partitionBy("label").orderBy("left_id", "right_id")) - 1) % 5
    else:
        turn = F.pmod(F.xxhash64("left_id", "right_id"), F.lit(5))
    return labels.withColumn("split", F.when(turn < 3, "train").when(turn == 3, "valid").otherwise("test"))


def split_audit(parts: DataFrame) -> DataFrame:
    """Couples and match share of each part (L-07)."""
    return parts.groupBy("split").agg(F.count("*").alias("couples"), F.count_if(F.col("label") == 1).alias("matches"), F.round(F.avg("label"), 6).alias("share"))


def with_titles(labels: DataFrame, specs: DataFrame) -> DataFrame:
    """Both titles on each pair (L-08)."""
    sides = [specs.select(F.col("spec_id").alias(f"{s}_id"), F.col("title").alias(f"{s}_title")) for s in ("left", "right")]
    return labels.join(sides[0], "left_id").join(sides[1], "right_id")
