"""The learned approach end to end (B-15, B-16): block, predict, threshold, score."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from keyfuse.operators import blocking, closure, labels, metrics, ml_classic, ml_neural
from keyfuse.plans import tiles
from keyfuse.plans.workspace import materialize


def fit(kind: str, train: DataFrame, n: int | None = 4):
    return (ml_neural if kind in ml_neural.KINDS else ml_classic).fit(kind, train, n)


def best_of(kinds, train: DataFrame, valid: DataFrame, n: int | None = 4):
    """The matcher of all ``kinds`` with the highest F on the validation part, at the threshold that gives it (B-14). Each is fitted by few tasks or one, so all are fitted and tuned side by side."""
    with ThreadPoolExecutor(len(kinds)) as pool:
        made = pool.map(inheritable_thread_target(train.sparkSession)(lambda kind: ml_classic.tuned(fit(kind, train, n), valid)), kinds)
        return max(made, key=lambda x: x[1])[0]


def run_ml(specs: DataFrame, matcher, n: int | None = 4, close: bool = False, **options) -> DataFrame:
    """Specs -> predicted pairs: token blocking, then the matcher on each candidate; closure of its output only if asked for."""
    if tiles.fits(matcher, n, options):
        said = tiles.matched(specs, matcher, n, **{k: v for k, v in options.items() if k != "max_size"})
    else:
        found = labels.with_titles(blocking.candidates(specs, n=n, **options), specs.select("spec_id", "title"))
        said = matcher.predict(found).filter("prediction = 1").select("left_id", "right_id")
    if not close:
        return said
    from keyfuse.operators import pairs

    entity = closure.transitive(said)
    return pairs.emit(entity.select("spec_id", F.col("entity_id").alias("cluster_id")))


def generalisation_gap(matcher, test: DataFrame, specs: DataFrame, truth_pairs: DataFrame, n: int | None = 4, brands: DataFrame | None = None, known: DataFrame | None = None, **options) -> DataFrame:
    """Scores on the labelled test part and on the whole collection, side by side (B-16).

    With ``brands`` (spec_id, brand) and ``known`` (brand: those of labelled
    specs) also on the pairs of which neither end has a brand in the labels.
    """
    there = ml_classic.evaluate(matcher, test).withColumn("judged_on", F.lit("labelled test"))
    names, new = ["whole collection"], None
    if brands is not None and known is not None:
        names.append("brands absent from the labels")
        new = brands.join(known.select("brand").distinct(), "brand", "left_anti").select("spec_id")
        new = materialize(new.unionByName(brands.filter("brand is null").select("spec_id")).distinct(), "unseen-specs")

    def unseen(pairs: DataFrame) -> DataFrame:
        for side in ("left_id", "right_id"):
            pairs = pairs.join(new.withColumnRenamed("spec_id", side), side, "left_semi")
        return pairs

    if tiles.fits(matcher, n, options) and tiles.counts(matcher):
        scored = _counted(matcher, specs, truth_pairs, n, new, unseen, {k: v for k, v in options.items() if k != "max_size"})
    else:
        found = materialize(run_ml(specs, matcher, n, **options), "matched")
        scored = [metrics.pair_scores(found, truth_pairs), *([metrics.pair_scores(unseen(found), unseen(truth_pairs))] if new is not None else [])]
    out = there
    for name, row in zip(names, scored):
        out = out.unionByName(row.withColumn("judged_on", F.lit(name)))
    return out


def _counted(matcher, specs: DataFrame, truth_pairs: DataFrame, n: int, new: DataFrame | None, unseen, options: dict) -> list[DataFrame]:
    """Scores on all specs and on those in ``new``: what is said is counted in tiles, and only true pairs are scored one by one, to see which of them are said."""
    listed = specs.select("spec_id", "title", F.lit(1).alias("n"))
    if new is not None:
        listed = listed.join(new.withColumn("new", F.lit(1)), "spec_id", "left").fillna(0, ["new"])
    counted = ["n", "new"] if new is not None else ["n"]
    said = tiles.matched_counts(listed, matcher, n, counted, **options).first()
    true = labels.with_titles(truth_pairs.select("left_id", "right_id"), specs.select("spec_id", "title"))
    words = [blocking.words(F.col(f"{side}_title"), n=n, **options) for side in ("left", "right")]
    hit = materialize(matcher.predict(true.filter(F.arrays_overlap(*words))).filter("prediction = 1").select("left_id", "right_id"), "true-and-matched")
    out = []
    for name in counted:
        of = unseen if name == "new" else lambda pairs: pairs
        both = of(hit).agg(F.count("*").alias("tp")).crossJoin(of(truth_pairs).agg(F.count("*").alias("all")))
        out.append(metrics.scores(both.select("tp", (F.lit(said[name]) - F.col("tp")).alias("fp"), (F.col("all") - F.col("tp")).alias("fn"))))
    return out


class UserMatcher:
    """A matcher from a function of one's own (U-05): it gets a pandas frame of pairs with both titles and returns scores.

    Batches stream through ``mapInPandas``; a partition is never held whole.
    """

    def __init__(self, score, threshold: float = 0.5):
        self.kind, self.score, self.threshold = "user", score, threshold

    def predict(self, pairs: DataFrame) -> DataFrame:
        score, threshold = self.score, self.threshold

        def run(batches):
            for frame in batches:
                made = [float(x) for x in score(frame)]
                yield frame.assign(score=made, prediction=[int(x >= threshold) for x in made])

        return pairs.mapInPandas(run, StructType([*pairs.schema, *StructType.fromDDL("score double, prediction int")]))
