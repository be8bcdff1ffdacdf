"""The classical matchers over pair features (B-03..B-09, B-14). Defaults of the library, fixed seeds."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.ml.classification import DecisionTreeClassifier, LinearSVC, LogisticRegression, NaiveBayes, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.ml.regression import LinearRegression
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyfuse.operators import features, metrics

KINDS = ("tree", "forest", "svm", "logistic", "linear", "bayes")


@dataclass
class Matcher:
    """A fitted matcher. ``predict`` takes pairs with both titles and adds ``score`` and ``prediction``."""

    kind: str
    model: object
    n: int | None
    threshold: float = 0.5

    def predict(self, pairs: DataFrame) -> DataFrame:
        made = assembled(pairs, self.n)
        out = self.model.transform(made)
        if self.kind == "linear":
            score = F.col("prediction")
        elif self.kind == "svm":
            score = 1 / (1 + F.exp(-vector_to_array("rawPrediction")[1]))
        else:
            score = vector_to_array("probability")[1]
        out = out.withColumn("score", score).withColumn("said", (F.col("score") >= self.threshold).cast("int"))
        return out.select(*pairs.columns, "score", F.col("said").alias("prediction"))


def assembled(pairs: DataFrame, n: int | None = 4) -> DataFrame:
    made = features.pair_features(pairs, n)
    return VectorAssembler(inputCols=list(features.NAMES), outputCol="features").transform(made).withColumn("label_d", F.col("label").cast("double") if "label" in pairs.columns else F.lit(0.0))


def fit(kind: str, train: DataFrame, n: int | None = 4, seed: int = 1) -> Matcher:
    """``train``: pairs with both titles and ``label``. A label set is of a size people can make, so its features are kept in memory while fitting."""
    common = {"featuresCol": "features", "labelCol": "label_d"}
    made = {
        "tree": lambda: DecisionTreeClassifier(seed=seed, **common),
        "forest": lambda: RandomForestClassifier(seed=seed, **common),
        "svm": lambda: LinearSVC(maxIter=50, **common),
        "logistic": lambda: LogisticRegression(**common),
        "linear": lambda: LinearRegression(solver="normal", **common),
        "bayes": lambda: NaiveBayes(modelType="gaussian", **common),
    }[kind]()
    rows = assembled(train, n).select("features", "label_d").cache()
    try:
        return Matcher(kind, made.fit(rows), n)
    finally:
        rows.unpersist()


def evaluate(matcher, labelled: DataFrame) -> DataFrame:
    """Scores of a matcher on labelled pairs with titles."""
    said = matcher.predict(labelled)
    hit, match = F.col("prediction") == 1, F.col("label") == 1
    return metrics.scores(said.agg(F.count_if(hit & match).alias("tp"), F.count_if(hit & ~match).alias("fp"), F.count_if(~hit & match).alias("fn")))


def tuned(matcher, valid: DataFrame, steps: int = 20):
    """``matcher`` with the threshold, of ``steps - 1`` even ones and its own, that has the best F on the validation part; and that F. One pass, counts only."""
    levels = sorted({matcher.threshold, *(k / steps for k in range(1, steps))})
    said = matcher.predict(valid)
    counts = [F.count_if(F.col("label") == 1).alias("matches")]
    for k, t in enumerate(levels):
        counts += [F.count_if(F.col("score") >= t).alias(f"said{k}"), F.count_if((F.col("score") >= t) & (F.col("label") == 1)).alias(f"hit{k}")]
    row = said.agg(*counts).first()
    f = [2 * row[f"hit{k}"] / max(1, row[f"said{k}"] + row["matches"]) for k in range(len(levels))]
    best = max(range(len(levels)), key=lambda k: (f[k], levels[k] == matcher.threshold, -abs(levels[k] - 0.5)))
    return replace(matcher, threshold=levels[best]), f[best]


def select_best(matchers: list, valid: DataFrame):
    """The matcher with the highest F on the validation part (B-14), at the threshold that gives it."""
    return max((tuned(m, valid) for m in matchers), key=lambda x: x[1])[0]
