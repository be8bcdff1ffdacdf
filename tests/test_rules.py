"""The rule method on worked values, and its invariants."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from keyfuse.functions import text
from keyfuse.operators import blocking, cluster, extract, lexicon as lx, metrics, normalize, pairs
from keyfuse.plans import resolver
from keyfuse.plans.config import ResolverConfig
from keyfuse.plans.workspace import reads
from keyfuse.workloads import views

SF = "/root/testdata/sf0.001"


def one(spark, column, **values):
    kinds = {str: "string", list: "array<string>", type(None): "string"}
    schema = ", ".join(f"{k} {kinds[type(v)]}" for k, v in values.items()) or "x int"
    return spark.createDataFrame([tuple(values.values()) or (1,)], schema).select(column.alias("out")).first()["out"]


@pytest.mark.parametrize(("title", "clean"), [("EOS-450D, (New)!", "eos450d new"), (None, None), ("###", ""), ("Café_Noir", "café noir"), ("", "")])
def test_clean(spark, title, clean):
    assert one(spark, text.clean_title(F.col("t")), t=title) == clean


def test_cleaning_twice_changes_nothing(spark):
    rows = views.listings_by_part(spark, SF).select(text.clean_title(F.col("title")).alias("c"))
    assert rows.filter(text.clean_title(F.col("c")) != F.col("c")).count() == 0


def test_aliases(spark):
    found = one(spark, lx.apply_aliases(F.col("t"), {"fuji": "fujifilm", "cannon": "canon"}), t=["fuji", "cannon", "nikon"])
    assert found == ["fujifilm", "canon", "nikon"]
    assert one(spark, lx.apply_phrase_aliases(F.col("t"), {("brand", "1"): "brand1"}), t=["a", "brand", "1", "1", "brand"]) == ["a", "brand1", "1", "brand"]


def test_phrases_against_brute_force(spark):
    """Entries that overlap are used from left to right, each token once; a fused word begins no other."""
    import random

    rng, phrases = random.Random(3), {("a", "b"): "ab", ("b", "c"): "bc", ("b", "b"): "bb", ("ab", "c"): "no"}
    lists = [[rng.choice("abcx") for _ in range(rng.randrange(9))] for _ in range(400)]

    def slow(tokens):
        out, last = [], None
        for t in tokens:
            if last is not None and (last, t) in phrases:
                out[-1], last = phrases[last, t], None
            else:
                out.append(t)
                last = t
        return out

    rows = spark.createDataFrame([(k, t) for k, t in enumerate([*lists, None])], "k int, t array<string>")
    got = {r["k"]: r["o"] for r in rows.select("k", lx.apply_phrase_aliases(F.col("t"), phrases).alias("o")).collect()}
    assert [got[k] for k in range(len(lists))] == [slow(t) for t in lists] and got[len(lists)] is None


@pytest.mark.parametrize(("token", "mixed", "measure"), [("a1", True, False), ("abc", False, False), ("123", False, False), ("", False, False), ("50mm", True, True), ("16gb", True, True), ("d50", True, False)])
def test_token_kinds(spark, token, mixed, measure):
    assert one(spark, text.is_mixed(F.col("t")), t=token) == mixed
    assert one(spark, text.is_measure(F.col("t"), ["mm", "gb"]), t=token) == measure


@pytest.mark.parametrize(("tokens", "glued"), [("p x", "px"), ("x s", "xs"), ("p x s", "pxs"), ("x p", "x|p"), ("s x", "s|x"), ("p p x", "ppx"), ("", ""), ("a p x s b", "a|pxs|b"), ("p s", "ps")])
def test_glue(spark, tokens, glued):
    p, s = F.array(F.lit("p")), F.array(F.lit("s"))
    assert "|".join(one(spark, extract.glue_affixes(F.col("t"), p, s), t=tokens.split())) == glued


def test_first_model_wins(spark):
    find = lambda tokens, exceptions=(): one(spark, extract.find_model(F.col("t"), F.lit("canon"), F.array(F.lit("mavica")), F.array(*[F.lit(x) for x in exceptions]).cast("array<string>"), ["mm"]), t=tokens.split())
    assert find("canon a1 b2") == "a1"
    assert find("canon usb3 b2", ["usb3"]) == "b2"
    assert find("canon 50mm b2") == "b2"
    assert find("canon mavica b2") == "mavica"
    assert find("canon plain words") is None


@pytest.fixture(scope="module")
def cameras(spark):
    rules = spark.createDataFrame(
        [("canon", ["eos", "rebel", "kiss"], ["d"], [], [], [("^eos", "")], ["5d"], ["mark"]), ("fujifilm", [], [], ["finepix"], [], [], [], [])], lx.BRAND_RULES
    )
    same = spark.createDataFrame([("canon", "rebelxsi", "450d"), ("canon", "kissx2", "450d")], lx.EQUIVALENCES)
    rules = rules.withColumn("models", F.when(F.col("brand") == "canon", F.array(F.lit("rebelxsi"))).otherwise(F.col("models")))
    return lx.Lexicon(["canon", "fujifilm"], rules, same, {"fuji": "fujifilm", "cannon": "canon"}, {}, ["mm", "gb"], [], {"ii": "2", "iii": "3", "iv": "4"})


def keys(spark, lexicon, *titles):
    rows = spark.createDataFrame([(k, "s", t) for k, t in enumerate(titles)], "spec_id long, source string, title string")
    return [r["identity_key"] for r in extract.resolve(rows, lexicon).orderBy("spec_id").collect()]


def test_regional_names(spark, cameras):
    assert keys(spark, cameras, "Canon EOS 450D", "Cannon Rebel XSi kit", "canon kiss x2 body") == ["canon_450d"] * 3


def test_editions(spark, cameras):
    found = keys(spark, cameras, "Canon 5D Mark II", "canon 5d mark iii kit", "5D markiv canon", "Canon 5D", "Canon 450D mark ii")
    assert found == ["canon_5d_mark2", "canon_5d_mark3", "canon_5d_mark4", "canon_5d", "canon_450d"]


def test_missing_parts(spark, cameras):
    assert keys(spark, cameras, "450d", "canon camera", None, "", "Fuji FinePix") == [None, None, None, None, "fujifilm_finepix"]


def test_unsolved_by_title_only(spark, cameras):
    titles = ["canon camera", "Canon  camera!", "canon 450d", "450d", "", "", None]
    rows = spark.createDataFrame([(k, "s", t) for k, t in enumerate(titles)], "spec_id long, source string, title string")
    assert [tuple(r) for r in resolver.resolve_pairs(rows, cameras).collect()] == [(0, 1)]


@pytest.mark.parametrize(("size", "count"), [(1, 0), (2, 1), (4, 6)])
def test_pairs_of_a_cluster(spark, size, count):
    rows = spark.range(size).select(F.col("id").alias("spec_id"), F.lit(0).alias("cluster_id"))
    assert pairs.emit(rows).count() == count


def test_giant_guard(spark):
    rows = spark.range(10).select(F.col("id").alias("spec_id"), F.when(F.col("id") < 8, 0).otherwise(1).alias("cluster_id"))
    with pytest.raises(ValueError, match="over 5 pairs"):
        pairs.emit(rows, 5, "fail")
    assert pairs.emit(rows, 5, "skip").count() == 1
    assert pairs.emit(rows, 5, "clusters_only").count() == 0


@pytest.fixture(scope="module")
def resolved(spark):
    specs, lexicon = views.listings_by_part(spark, SF), views.lexicon(spark, SF)
    return specs, lexicon, extract.resolve(specs, lexicon).cache()


def test_reaches_the_ideal(spark, resolved):
    specs, lexicon, rows = resolved
    score = metrics.cluster_scores(cluster.resolve_clusters(rows), specs).first()
    assert (score["tp"] + score["fp"], score["tp"], score["tp"] + score["fn"]) == (1044, 1044, 1312)
    known = specs.filter("v <= 17")
    score = metrics.cluster_scores(cluster.resolve_clusters(rows).join(known.select("spec_id"), "spec_id"), known).first()
    assert (score["precision"], score["recall"], score["f"]) == (1, 1, 1)


def test_seller_listings_reach_the_ideal(spark, resolved):
    specs = views.listings_by_seller(spark, SF)
    score = metrics.cluster_scores(resolver.resolve_clusters(specs, resolved[1]), specs).first()
    assert (score["tp"], score["fp"], score["tp"] + score["fn"]) == (7059, 6, 8797)


def test_pairs_equal_brute_force(spark, resolved):
    specs, lexicon, rows = resolved
    a, b = (rows.select(F.col("spec_id").alias(f"{s}_id"), F.col("identity_key").alias(f"{s}_key"), F.col("clean").alias(f"{s}_clean")) for s in ("left", "right"))
    same = F.col("left_key").eqNullSafe(F.col("right_key")) & (F.col("left_key").isNotNull() | ((F.col("left_clean") == F.col("right_clean")) & (F.col("left_clean") != "")))
    brute = a.crossJoin(b).filter("left_id < right_id").filter(same).select("left_id", "right_id")
    fast = pairs.emit(cluster.resolve_clusters(rows))
    assert fast.count() == fast.distinct().count() == brute.count()
    assert fast.exceptAll(brute).count() == 0


def test_order_does_not_matter(spark, resolved):
    specs, lexicon, _ = resolved
    shuffled = specs.repartition(5, "title").sortWithinPartitions(F.desc("title"))
    assert resolver.resolve_pairs(specs, lexicon).exceptAll(resolver.resolve_pairs(shuffled, lexicon)).count() == 0


def test_every_family_needs_its_stage(spark, resolved):
    specs, lexicon, _ = resolved
    rows = {r["stage_off"]: r for r in resolver.ablation(specs, specs, lexicon).collect()}
    for stage in ("use_phrase_alias", "use_affixes", "use_model_list", "use_exceptions", "use_measures", "use_rewrites", "use_equivalences"):
        assert rows[stage]["recall"] < rows["all"]["recall"], stage
    assert rows["use_editions"]["precision"] < rows["all"]["precision"]


def test_simple_variant_is_worse(spark, resolved):
    specs, lexicon, rows = resolved
    truth = pairs.emit(specs.select("spec_id", F.col("entity").alias("cluster_id")))
    simple = metrics.pair_scores(resolver.resolve_simple_pairs(specs, lexicon), truth).first()
    full = metrics.pair_scores(pairs.emit(cluster.resolve_clusters(rows)), truth).first()
    assert simple["f"] < full["f"]
    assert full["tp"] == metrics.cluster_scores(cluster.resolve_clusters(rows), specs).first()["tp"]


def test_equivalences_by_shuffle_or_broadcast(spark, resolved):
    specs, lexicon, rows = resolved
    other = extract.resolve(specs, lexicon, ResolverConfig(broadcast_limit=0, inline_limit=0))
    assert rows.select("spec_id", "identity_key").exceptAll(other.select("spec_id", "identity_key")).count() == 0


def test_global_equivalence(spark):
    rows = spark.createDataFrame([("canon", "x"), ("nikon", "x"), ("nikon", "y")], "brand string, model string")
    table = spark.createDataFrame([("*", "x", "z"), ("canon", "x", "w")], lx.EQUIVALENCES)
    assert sorted(tuple(r) for r in normalize.equivalences(rows, table).select("brand", "model").collect()) == [("canon", "w"), ("nikon", "y"), ("nikon", "z")]


def test_lexicon_roundtrip_and_conflicts(spark, cameras, tmp_path):
    lx.save(cameras, str(tmp_path))
    back = lx.load(spark, str(tmp_path))
    assert (back.aliases, back.units, back.brands) == (cameras.aliases, cameras.units, cameras.brands)
    assert back.brand_rules.exceptAll(cameras.brand_rules).count() == 0
    assert lx.validate(cameras).count() == 0
    bad = lx.Lexicon(["a"], spark.createDataFrame([("a", [], [], ["m"], ["m"], [], [], [])], lx.BRAND_RULES), spark.createDataFrame([("a", "v", "1"), ("a", "v", "2")], lx.EQUIVALENCES), {"x": "y", "y": "z"})
    assert {r["problem"] for r in lx.validate(bad).collect()} == {"model and exception", "variant with two standards", "alias of an alias"}
    assert bad.entries() == 2 + 2 + 1 + 2


def test_hot_path_has_no_python_and_one_exchange(spark, resolved):
    specs, lexicon, _ = resolved
    plan = cluster.resolve_clusters(extract.resolve(specs, lexicon))._jdf.queryExecution().executedPlan().toString()
    for word in ("Python", "Arrow", "Cartesian", "BroadcastNestedLoop"):
        assert word not in plan
    assert "BroadcastHashJoin" in plan
    scan = extract.coverage(extract.resolve(specs, lexicon))._jdf.queryExecution().executedPlan().toString()
    assert "p_retailprice" not in scan


def test_scores_by_group_read_the_listings_once(spark):
    specs = spark.createDataFrame([(1, "a", "x", "e"), (2, "a", "x", "e"), (3, "b", "y", "e"), (4, "b", "y", "f"), (5, None, None, None)], "spec_id long, source string, maker string, entity string")
    clusters = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3)], "spec_id long, cluster_id long")
    made = metrics.by_group(clusters, specs, ["source", "maker"])
    assert {path.rsplit("/", 1)[-1].split("-")[0] for path in reads(made)} == {"cells"}
    found = {(r["grouped_by"], r["value"]): (r["tp"], r["fp"], r["fn"]) for r in made.collect()}
    assert found[("all", "all")] == (1, 1, 2) and found[("source", "a")] == found[("maker", "x")] == (1, 0, 0) and found[("source", "b")] == (0, 1, 0)


def test_set_operations_of_pairs_make_no_pairs_of_the_other_side(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (9, 9), (10, 9)], "spec_id long, cluster_id long")
    b = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3), (5, 3), (7, 7), (8, 7)], "spec_id long, cluster_id long")
    one, other = ({tuple(r) for r in pairs.emit(x).collect()} for x in (a, b))
    both = pairs.memberships(a, b)
    listed = lambda df: sorted(tuple(r) for r in df.collect())
    assert listed(pairs.shared(both)) == sorted(one & other) and listed(pairs.only(both)) == sorted(one - other) and listed(pairs.only(both, "b", "a")) == sorted(other - one)
    assert listed(pairs.either(both)) == sorted(one | other)
    assert tuple(pairs.operation_counts(both).first()) == (len(one) + len(other), len(one & other), len(one - other))
    giant = spark.range(200_000).select(F.col("id").alias("spec_id"), F.lit(0).cast("long").alias("cluster_id"))  # 20 thousand million pairs
    both = pairs.memberships(giant.filter("spec_id < 4"), giant)
    assert tuple(pairs.operation_counts(both).first()) == (6 + 200_000 * 199_999 // 2, 6, 0)
    assert pairs.shared(both).count() == 6 and pairs.only(both).count() == 0


def test_simple_scores_make_no_pairs(spark):
    specs = spark.range(200_000).select(F.col("id").alias("spec_id"), F.lit("s").alias("source"), F.lit("Brand#7 usb3 zz").alias("title"), (F.col("id") % 2).cast("string").alias("entity"))
    row = metrics.cluster_scores(resolver.resolve_simple_clusters(specs, views.lexicon(spark, SF)), specs).first()
    every, true = 200_000 * 199_999 // 2, 2 * (100_000 * 99_999 // 2)
    assert (row["tp"], row["fp"], row["fn"]) == (true, every - true, 0)


def test_candidates_are_counted_without_pairs(spark):
    titles = ["a b c d", "a b", "b c", "x", "x y", "", None, "a a b", "d c b a", "q r s t u", "u"]
    specs = spark.createDataFrame(list(enumerate(titles)), "spec_id long, title string")
    for n in (1, 2, 4, 6):
        assert blocking.candidate_count(specs, n=n).first()[0] == blocking.candidates(specs, n=n).count()
    many = spark.range(300_000).select(F.col("id").alias("spec_id"), F.lit("same four words here").alias("title"))
    assert blocking.candidate_count(many).first()[0] == 300_000 * 299_999 // 2
