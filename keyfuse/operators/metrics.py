"""Precision, recall and F, over pairs or straight from clusters (M-01..M-14)."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize


def _ratio(a: Column, b: Column) -> Column:
    return F.round(a / F.nullif(b, F.lit(0)), 6)


def f_ceil2(tp: Column, fp: Column, fn: Column) -> Column:
    """F to two decimals, rounded up, in integers throughout."""
    whole = 2 * tp + fp + fn
    return (F.floor((200 * tp + whole - 1) / F.nullif(whole, F.lit(0))) / 100).cast("decimal(3,2)")


def f_pct(tp: Column, fp: Column, fn: Column) -> Column:
    """F in percent to two decimals, rounded half up."""
    return F.round(200 * tp / F.nullif(2 * tp + fp + fn, F.lit(0)), 2)


def scores(counts: DataFrame) -> DataFrame:
    """``(tp, fp, fn)`` -> all measures. A measure without a denominator is null."""
    tp, fp, fn = (F.col(c).cast("long") for c in ("tp", "fp", "fn"))
    others = [c for c in counts.columns if c not in ("tp", "fp", "fn")]
    return counts.select(
        *others, tp.alias("tp"), fp.alias("fp"), fn.alias("fn"), _ratio(tp, tp + fp).alias("precision"), _ratio(tp, tp + fn).alias("recall"),
        _ratio(2 * tp, 2 * tp + fp + fn).alias("f"), f_ceil2(tp, fp, fn).cast("double").alias("f_ceil2"),
    )


def pair_states(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Every pair of either side as TP, FP or FN."""
    both = pred.select("left_id", "right_id", F.lit(1).alias("p")).join(truth.select("left_id", "right_id", F.lit(1).alias("t")), ["left_id", "right_id"], "full")
    return both.select("left_id", "right_id", F.when(F.col("t").isNull(), "FP").when(F.col("p").isNull(), "FN").otherwise("TP").alias("state"))


def pair_scores(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Both sides must be canonical pairs (M-01)."""
    counted = pair_states(pred, truth).agg(*[F.count_if(F.col("state") == s).alias(s.lower()) for s in ("TP", "FP", "FN")])
    return scores(counted)


def labelled_scores(pred: DataFrame, labels: DataFrame) -> DataFrame:
    """Only labelled pairs are judged; other predictions do not count (M-02, M-06)."""
    hit = labels.join(pred.select("left_id", "right_id", F.lit(1).alias("p")), ["left_id", "right_id"], "left")
    said, match = F.col("p").isNotNull(), F.col("label") == 1
    return scores(hit.agg(F.count_if(said & match).alias("tp"), F.count_if(said & ~match).alias("fp"), F.count_if(~said & match).alias("fn")))


def pairs_in(n: Column) -> Column:
    return n * (n - 1) / 2


def cluster_scores(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """Clusters ``(spec_id, cluster_id)`` against ``(spec_id, entity)``, both partitions: three counts of group sizes, no pairs (M-05). The sizes of their common parts are written once and counted three ways."""
    joined = truth.select("spec_id", "entity").join(clusters.select("spec_id", "cluster_id"), "spec_id", "left")
    cells = materialize(joined.groupBy("entity", "cluster_id").agg(F.count("*").alias("n")), "cells")
    inside = cells.filter("cluster_id is not null")
    total = lambda df, name: df.agg(F.coalesce(F.sum(pairs_in(F.col("n"))), F.lit(0)).cast("long").alias(name))
    same = total(inside, "both")
    said = total(inside.groupBy("cluster_id").agg(F.sum("n").alias("n")), "said")
    true = total(cells.groupBy("entity").agg(F.sum("n").alias("n")), "true")
    counted = same.crossJoin(said).crossJoin(true)
    return scores(counted.select(F.col("both").alias("tp"), (F.col("said") - F.col("both")).alias("fp"), (F.col("true") - F.col("both")).alias("fn")))


def errors(pred: DataFrame, truth: DataFrame, resolved: DataFrame) -> DataFrame:
    """False pairs with the likely stage (M-13): what the two ends' keys say."""
    wrong = pair_states(pred, truth).filter("state <> 'TP'")
    ends = resolved.select("spec_id", "brand", "model", "is_solved")
    sides = [ends.select(*[F.col(c).alias(f"{s}_{c}") for c in ends.columns]) for s in ("left", "right")]
    rows = wrong.join(sides[0], F.col("left_id") == F.col("left_spec_id")).join(sides[1], F.col("right_id") == F.col("right_spec_id"))
    blame = (
        F.when(F.col("left_brand").isNull() | F.col("right_brand").isNull(), "brand")
        .when(F.col("left_model").isNull() | F.col("right_model").isNull(), "model")
        .when(F.col("left_brand") != F.col("right_brand"), "brand differs")
        .when(F.col("left_model") != F.col("right_model"), "model differs")
        .otherwise("key too coarse")
    )
    return rows.select("left_id", "right_id", "state", F.when((F.col("state") == "FP") & ~F.col("left_is_solved"), "title").otherwise(blame).alias("stage"))


def by_group(clusters: DataFrame, truth: DataFrame, groups: list[str]) -> DataFrame:
    """Scores for each value of each group column, and for all (M-14): pairs count for the group of both ends.

    Listings are read and joined once: the sizes of their common parts, by all
    group columns together, are written, and each group column adds those up.
    """
    joined = truth.select("spec_id", "entity", *groups).join(clusters.select("spec_id", "cluster_id"), "spec_id", "left")
    common = materialize(joined.groupBy(*groups, "entity", "cluster_id").agg(F.count("*").alias("n")), "cells")
    out = None
    for g in [None, *groups]:
        value = F.lit("all") if g is None else F.col(g).cast("string")
        cells = common.groupBy(value.alias("value"), "entity", "cluster_id").agg(F.sum("n").alias("n"))
        said = cells.filter("cluster_id is not null").groupBy("value", "cluster_id").agg(F.sum("n").alias("m"), F.sum(pairs_in(F.col("n"))).alias("same"))
        hit = said.groupBy("value").agg(F.sum("same").alias("tp"), F.sum(pairs_in(F.col("m"))).alias("said"))
        true = cells.groupBy("value", "entity").agg(F.sum("n").alias("m")).groupBy("value").agg(F.sum(pairs_in(F.col("m"))).alias("true"))
        both = true.join(hit, "value", "left").fillna(0, ["tp", "said"])
        row = scores(both.select(F.lit(g or "all").alias("grouped_by"), "value", "tp", (F.col("said") - F.col("tp")).alias("fp"), (F.col("true") - F.col("tp")).alias("fn")))
        out = row if out is None else out.unionByName(row)
    return out


def reduction_ratio(candidates: Column, specs: Column) -> Column:
    """Share of all pairs that blocking leaves out (M-08)."""
    return F.round(1 - candidates / F.nullif(pairs_in(specs), F.lit(0)), 6)


def timed(fn, *args, limit_s: float = 12 * 3600, **kwargs):
    """Result and wall seconds of a run (M-10); a run over its limit is an error."""
    began = time.perf_counter()
    out = fn(*args, **kwargs)
    took = time.perf_counter() - began
    if took > limit_s:
        raise TimeoutError(f"{took:.0f} s; the limit is {limit_s:.0f} s")
    return out, took
