"""Queries of the learned baselines: features, each matcher on both label sets, the full collection, the gap."""

from __future__ import annotations

from pyspark.sql import functions as F

from keyfuse.operators import features, labels, ml_classic, ml_neural
from keyfuse.plans import matching
from keyfuse.plans.workspace import materialize
from keyfuse.workloads import oracles as o
from keyfuse.workloads import views
from keyfuse.workloads.registry import query
from keyfuse.workloads.rules import LABELS, label_set_w, label_set_y, true_pairs


def parts(spark, d, which: str = "y"):
    """Train, valid and test pairs of a label set, with titles."""
    made, most = (label_set_y(spark, d), 12) if which == "y" else (label_set_w(spark, d), 35)
    rows = materialize(labels.with_titles(labels.split(made), views.listings_by_seller(spark, d, most)), f"labels-{which}")
    return [rows.filter(F.col("split") == s) for s in ("train", "valid", "test")]


_WORDS = r"""tw AS (SELECT spec_id, (list_filter(regexp_split_to_array(lower(title),'\s+'), lambda x: x<>''))[1:4] w FROM lp),
t0 AS (SELECT spec_id, w, array_to_string(w,' ') s FROM tw),
t1 AS (SELECT *, list_distinct(w) x, list_distinct(list_transform(range(1, greatest(length(s)-2,1)+1), lambda i: substr(s,i,3))) g, list_filter(w, lambda z: regexp_matches(z,'\p{L}') AND regexp_matches(z,'\p{N}'))[1] mx FROM t0),
ff AS (SELECT ly.*, a.w a, b.w b, a.s s, b.s t, len(list_intersect(a.x,b.x)) c, len(a.x) m, len(b.x) n, len(list_intersect(a.g,b.g)) gc, len(a.g) gm, len(b.g) gn, a.mx am, b.mx bm FROM ly JOIN t1 a ON a.spec_id=left_id JOIN t1 b ON b.spec_id=right_id)"""
_SAME = ", ".join(f"coalesce(CAST(a[{k}]=b[{k}] AS DOUBLE),0.0) AS same_{k}" for k in range(1, 5))


@query(o.q(*LABELS, _WORDS, select=f"SELECT left_id, right_id, round(c/(m+n-c),6) AS jaccard, round(c/least(m,n),6) AS overlap, round(2*c/(m+n),6) AS dice, round(c/sqrt(m*n),6) AS cosine, round(gc/(gm+gn-gc),6) AS grams, round(1-levenshtein(s,t)/greatest(length(s),length(t)),6) AS edit, CAST(s=t AS DOUBLE) AS exact, CAST(a[1]=b[1] AS DOUBLE) AS first_same, {_SAME}, coalesce(CAST(am=bm AS DOUBLE),0.0) AS mixed_same, round(abs(len(a)-len(b))/greatest(len(a),len(b)),6) AS length_gap FROM ff"))
def features_pairs(spark, d):
    titled = labels.with_titles(label_set_y(spark, d), views.listings_by_seller(spark, d, 12))
    made = features.pair_features(titled)
    return made.select("left_id", "right_id", *[F.round(c, 6).alias(c) for c in features.NAMES])


def _scored(spark, d, kind, which, n=4):
    train, valid, test = parts(spark, d, which)
    matcher, _ = ml_classic.tuned(matching.fit(kind, train, n), valid)
    return ml_classic.evaluate(matcher, test).withColumn("matcher", F.lit(kind)).withColumn("label_set", F.lit(which))


def _register(kind):
    @query(name=f"ml_{kind}")
    def run(spark, d):
        """Scores on the test fifth of the small and of the large label set, at the threshold that the validation fifth prefers."""
        return _scored(spark, d, kind, "y").unionByName(_scored(spark, d, kind, "w"))


for _kind in (*ml_classic.KINDS, *ml_neural.KINDS):
    _register(_kind)


@query()
def ml_untruncated(spark, d):
    """The classical matchers over whole titles, on the small label set."""
    out = None
    for kind in ml_classic.KINDS:
        row = _scored(spark, d, kind, "y", None)
        out = row if out is None else out.unionByName(row)
    return out


@query()
def ml_truncation(spark, d):
    """A learned matcher for each number of words kept, and for whole titles, on the small label set."""
    out = None
    for n in (1, 2, 4, 6, 8, None):
        row = _scored(spark, d, "forest", "y", n).withColumn("first_n", F.lit(n).cast("int"))
        out = row if out is None else out.unionByName(row)
    return out


_best: dict[tuple[str, str], object] = {}


def best_matcher(spark, d):
    """The matcher, of all ten, with the best F on the validation part of the small label set; chosen once a session and table."""
    key = spark.sparkContext.applicationId, d
    if key not in _best:
        train, valid, _ = parts(spark, d)
        _best[key] = matching.best_of((*ml_classic.KINDS, *ml_neural.KINDS), train, valid)
    return _best[key]


#: Words that say nothing, as the list of frequent words shows them; blocking leaves them out.
USELESS = ["new!"]


@query()
def ml_best(spark, d):
    best = best_matcher(spark, d)
    return ml_classic.evaluate(best, parts(spark, d)[2]).withColumn("matcher", F.lit(best.kind))


@query()
def generalisation_gap(spark, d):
    """The best matcher on the test part of its labels, on the whole collection, and on brands that no label has."""
    specs = views.listings_by_part(spark, d)
    brands = specs.select("spec_id", F.split("entity", r"\|")[0].alias("brand"))
    labelled = views.listings_by_seller(spark, d, 12).select(F.split("entity", r"\|")[0].alias("brand"))
    return matching.generalisation_gap(best_matcher(spark, d), parts(spark, d)[2], specs, true_pairs(specs), brands=brands, known=labelled, useless=USELESS)


@query()
def ml_full_collection(spark, d):
    """Pairs that the best matcher predicts over all token-block candidates of the collection."""
    return matching.run_ml(views.listings_by_part(spark, d), best_matcher(spark, d), useless=USELESS)


@query()
def vector_lsh(spark, d):
    return features.cosine_lsh(views.table(spark, d, "embeddings"), 1.14)


@query("SELECT CAST(1 AS BOOLEAN) AS recall_is_0_9, CAST(1 AS BOOLEAN) AS all_are_near")
def vector_lsh_recall(spark, d):
    """The approximate pairs against the exact ones of the same distance: nine tenths are found, and none is further apart."""
    vectors = views.table(spark, d, "embeddings")
    near = 1 - 1.14 * 1.14 / 2
    found = materialize(features.cosine_lsh(vectors, 1.14).select("left_id", "right_id"), "lsh")
    exact = materialize(features.cosine_tiles(vectors, round(near, 6)), "exact")
    both = found.join(exact, ["left_id", "right_id"], "left_semi")
    row = both.agg(F.count("*").alias("both")).crossJoin(exact.agg(F.count("*").alias("exact"))).crossJoin(found.agg(F.count("*").alias("found")))
    return row.select((F.col("both") >= 0.9 * F.col("exact")).alias("recall_is_0_9"), (F.col("found") - F.col("both") <= 0.001 * F.col("exact") + 1).alias("all_are_near"))
