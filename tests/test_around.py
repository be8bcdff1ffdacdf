"""Sources, sinks, joins, SQL functions, streams, and every query against its SQL."""

from __future__ import annotations

import json

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from keyfuse.functions import explain, text
from keyfuse.operators import joins, pairs
from keyfuse.plans.config import ResolverConfig
from keyfuse.sources import folder_reader, sinks, specs
from keyfuse.streaming import listings as streams
from keyfuse.workloads import views
from keyfuse.workloads.oracles import ORACLES
from keyfuse.workloads.queries import QUERIES

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
LEARNED = [k for k in QUERIES if k.startswith("ml_") or k == "generalisation_gap"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def plain(value):
    if value is None or value is pd.NA or value != value:
        return ""
    return repr(round(float(value), 6)) if isinstance(value, (int, float)) or hasattr(value, "dtype") or type(value).__name__ == "Decimal" else str(value)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_its_sql(spark, duck, name):
    ours, theirs = QUERIES[name](spark, SF).toPandas(), duck.sql(ORACLES[name]).df()
    assert sorted(ours.columns) == sorted(theirs.columns)
    order = sorted(ours.columns)
    rows = [sorted(tuple(map(plain, r)) for r in t[order].itertuples(index=False)) for t in (ours, theirs)]
    assert rows[0] == rows[1]


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES) - set(LEARNED)))
def test_other_queries_give_rows(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_repeats_and_benchmark_items_that_are_there_are_found(spark, tmp_path):
    """The given tables hold none; these do."""
    turns = [(1, 0, "user", "hi"), (2, 0, "user", "hi"), (2, 1, "user", "Hi there"), (3, 0, "assistant", "hi")]
    spark.createDataFrame(turns, "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    spark.createDataFrame([(7, "A known  passage"), (8, "other")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([(1, " a known  passage"), (2, "a known passage"), (3, "x")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    assert {r["spec_id"] for r in QUERIES["conversation_repeat"](spark, str(tmp_path)).collect()} == {1000, 2000}
    assert [tuple(r) for r in QUERIES["benchmark_contained"](spark, str(tmp_path)).collect()] == [(7, 1)]


def test_rule_aid_finds_affixes_models_and_exceptions(spark):
    found = {(r["brand"], r["kind"], r["token"]) for r in QUERIES["lexicon_suggestions"](spark, SF).collect()}
    assert ("*", "exception", "usb3") in found and {k for _, k, _ in found} >= {"prefix", "suffix", "model", "exception"}


def test_entry_point(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["left_id", "right_id"]
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_json_folder(spark, tmp_path):
    for site, number, spec in (("a.com", 1, {"title": "Canon A1", "zoom": "3x"}), ("b.com", 2, {"title": "Nikon Z9"})):
        (tmp_path / site).mkdir()
        (tmp_path / site / f"{number}.json").write_text(json.dumps(spec))
    (tmp_path / "b.com" / "3.json").write_text("{broken")
    rows = {r["spec_id"]: r for r in specs.load_folder(spark, str(tmp_path)).collect()}
    assert rows["a.com//1"]["title"] == "Canon A1" and rows["a.com//1"]["attrs"]["zoom"] == "3x" and rows["b.com//3"]["title"] is None
    folder_reader.register(spark)
    same = spark.read.format("spec_folder").option("path", str(tmp_path)).load()
    assert {r["spec_id"]: r["title"] for r in same.collect()} == {"a.com//1": "Canon A1", "b.com//2": "Nikon Z9", "b.com//3": None}


def test_load_refuses_repeated_ids(spark, tmp_path):
    specs.from_rows(spark, [(1, "s", "x"), (1, "s", "y")]).write.parquet(str(tmp_path / "p"))
    assert specs.load(spark, str(tmp_path / "p")).count() == 2
    with pytest.raises(ValueError, match="repeated ids"):
        specs.load(spark, str(tmp_path / "p"), check=True)


def test_labels_csv_and_variant(spark, tmp_path):
    (tmp_path / "l.csv").write_text("left_spec_id,right_spec_id,label\nb,a,1\na,b,1\nc,a,0\n")
    assert sorted(tuple(r) for r in specs.load_labels(spark, str(tmp_path / "l.csv")).collect()) == [("a", "b", 1), ("a", "c", 0)]
    (tmp_path / "v.json").write_text('{"k": 1}\nnope\n')
    assert [r[0] for r in specs.load_variant(spark, str(tmp_path / "v.json")).select(F.try_variant_get("spec", "$.k", "int")).collect()] == [1, None]


def test_sinks(spark, tmp_path):
    rows = spark.createDataFrame([(1, "canon_a1"), (2, "canon_a1"), (3, "nikon_z9")], "spec_id long, identity_key string")
    sinks.write_resolved(rows, str(tmp_path / "r"), 4)
    assert spark.read.parquet(str(tmp_path / "r")).count() == 3
    sinks.save_bucketed(rows, "keyfuse_test_bucketed", 4)
    plan = spark.table("keyfuse_test_bucketed").groupBy("identity_key").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan
    spark.sql("DROP TABLE keyfuse_test_bucketed")
    put = sinks.write_batch(str(tmp_path / "b"))
    put(rows, 0)
    put(rows, 0)
    assert spark.read.parquet(str(tmp_path / "b")).count() == 3


def test_near_join_against_brute_force(spark):
    left = spark.range(60).select((F.col("id") % 3).alias("k"), F.col("id").alias("left_id"), (F.col("id") * 7 % 50 - 20).alias("l_x"))
    right = spark.range(60).select((F.col("id") % 3).alias("k"), F.col("id").alias("right_id"), (F.col("id") * 11 % 50 - 20).alias("r_x"))
    fast = joins.near_join(left, right, ["k"], "x", 4, F.lit(True)).select("left_id", "right_id")
    brute = left.join(right, "k").filter("abs(l_x - r_x) <= 4").select("left_id", "right_id")
    assert fast.count() == brute.count() and fast.exceptAll(brute).count() == 0


def test_as_of_not_strict(spark):
    left = spark.createDataFrame([(1, 10, 1), (1, 20, 2), (2, 5, 3)], "u long, t long, e long")
    right = spark.createDataFrame([(1, 10, 7, "a"), (1, 15, 8, "b")], "u long, t long, e long, what string")
    found = lambda strict: {r["e"]: r["latest_what"] for r in joins.as_of(left, right, ["u"], "t", "e", ["what"], strict).collect()}
    assert found(False) == {1: "a", 2: "b", 3: None} and found(True) == {1: None, 2: "b", 3: None}


def test_sql_functions_and_table_function(spark):
    text.register(spark)
    row = spark.sql("SELECT clean_title('EOS-450D, (New)!') a, size(title_tokens('a b')) b, is_mixed('a1') c, is_measure('50mm') d, f_ceil2(8, 2, 3) e, pair_count(306) f").first()
    assert (row["a"], row["b"], row["c"], row["d"], float(row["e"]), row["f"]) == ("eos450d new", 2, True, True, 0.77, 46665)
    explain.register(spark)
    told = spark.sql("SELECT * FROM explain_title(array('canon','50mm','eos','a1','usb3','xsi'), 'canon', array('eos'), array(), array('xsi'), array('usb3'), array('mm'))").collect()
    assert [(r["token"], r["reason"]) for r in told] == [("canon", "brand"), ("50mm", "measure"), ("eosa1", "model"), ("usb3", "exception"), ("xsi", "after the model")]


def test_contradicting_labels_are_refused(spark, tmp_path):
    (tmp_path / "l.csv").write_text("left_spec_id,right_spec_id,label\nb,a,1\na,b,0\n")
    with pytest.raises(Exception, match="two labels for a b"):
        specs.load_labels(spark, str(tmp_path / "l.csv")).collect()


def test_cosine_pairs_do_not_depend_on_labels(spark):
    import numpy as np

    from keyfuse.operators import features

    rows = views.table(spark, SF, "embeddings").select("vec_id", "embedding", "label").collect()
    v = np.array([r["embedding"] for r in rows], np.float64)
    v /= np.sqrt((v * v).sum(axis=1, keepdims=True))
    near = {(min(rows[i][0], rows[j][0]), max(rows[i][0], rows[j][0])) for i, j in zip(*np.nonzero(np.triu(np.round(v @ v.T, 6) >= 0.350001, 1)))}
    label = {r["vec_id"]: r["label"] for r in rows}
    for block_rows in (8192, 60):
        found = [tuple(r) for r in features.cosine_tiles(views.table(spark, SF, "embeddings"), 0.350001, block_rows=block_rows).collect()]
        assert len(found) == len(set(found)) and set(found) == near
    assert any(label[a] != label[b] for a, b in near) and {tuple(r) for r in QUERIES["vector_cosine_all"](spark, SF).collect()} == near


def test_stream_equals_batch(spark):
    lexicon, parts = views.lexicon(spark, SF), views.table(spark, SF, "part")
    make = lambda live: streams.resolved_events(streams.read_events(spark, SF, live), parts, lexicon)
    live = streams.run_to_end(make(True).select("spec_id", "identity_key"), "keyfuse_test_rows")
    assert live.exceptAll(make(False).select("spec_id", "identity_key")).count() == 0 and live.count() == make(False).count()


def test_two_streams_within_an_interval(spark):
    lexicon, parts = views.lexicon(spark, SF), views.table(spark, SF, "part")
    make = lambda live=True: streams.resolved_events(streams.read_events(spark, SF, live), parts, lexicon)
    live = streams.run_to_end(streams.interval_join(make(), make(), "6 hours").select("left_id", "right_id"), "keyfuse_test_interval")
    rows = make(False).filter("is_solved").select("identity_key", "spec_id", F.unix_micros("ts").alias("s"))
    a, b = rows.withColumnsRenamed({"spec_id": "left_id", "s": "a"}), rows.withColumnsRenamed({"spec_id": "right_id", "s": "b"})
    batch = a.join(b, "identity_key").filter(f"left_id < right_id and abs(a - b) <= {6 * 3600 * 10**6}").select("left_id", "right_id")
    assert live.count() == batch.count() and live.exceptAll(batch).count() == 0


def test_state_expires_only_if_asked(spark, tmp_path):
    """Listings of two keys by day; the first key rests for a fortnight."""
    days = [((1, "a", 1), (2, "b", 1)), ((3, "a", 2),), ((4, "b", 8),), ((5, "b", 14),), ((6, "a", 16), (7, "b", 16))]
    for k, rows in enumerate(days):
        made = spark.createDataFrame(list(rows), "spec_id long, identity_key string, day int")
        made.select("spec_id", "identity_key", F.expr("timestamp'2024-01-01' + make_dt_interval(day)").alias("ts"), F.lit(True).alias("is_solved")).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    read = lambda: spark.readStream.schema("spec_id long, identity_key string, ts timestamp, is_solved boolean").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    pairs = lambda **options: {tuple(r) for r in streams.run_to_end(streams.incremental_pairs(read(), **options), "keyfuse_test_expiry").collect()}
    whole = {(1, 3), (1, 6), (3, 6)} | {(a, b) for a in (2, 4, 5, 7) for b in (2, 4, 5, 7) if a < b}
    assert pairs() == whole and pairs(expire_hours=24 * 7.5) == whole - {(1, 6), (3, 6)}


def test_late_rows_are_dropped(spark, tmp_path):
    rows = lambda *days: spark.createDataFrame([(d, True) for d in days], "day int, is_solved boolean").select(F.expr("timestamp'2024-01-01' + make_dt_interval(day)").alias("ts"), "is_solved")
    for k, days in enumerate(((1, 1), (20,), (22,), (2,), (40,))):  # the fourth file is late; lateness goes by the batch before last
        rows(*days).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    files = spark.readStream.schema("ts timestamp, is_solved boolean").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    counts = streams.run_to_end(streams.tumbling(files, "1 day", None, "1 hour"), "keyfuse_test_late")
    assert sorted((str(r["start"])[:10], r["solved"]) for r in counts.collect()) == [("2024-01-02", 2), ("2024-01-21", 1), ("2024-01-23", 1)]


def test_batches_are_repeatable(spark, tmp_path):
    lexicon, parts = views.lexicon(spark, SF), views.table(spark, SF, "part")
    rows = streams.resolved_events(streams.read_events(spark, SF, True), parts, lexicon).select("spec_id", "identity_key")
    query = rows.writeStream.foreachBatch(sinks.write_batch(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == streams.resolved_events(streams.read_events(spark, SF, False), parts, lexicon).count()


def test_batches_of_a_stream_meet_long_lists_in_joins(spark):
    parts, lexicon, cfg = views.table(spark, SF, "part"), views.lexicon(spark, SF), ResolverConfig(inline_limit=0)
    live = streams.resolved_batches(streams.event_listings(streams.read_events(spark, SF, True), parts), lexicon, cfg)
    assert live.isStreaming
    columns = ["spec_id", "ts", "source", "identity_key", "is_solved"]
    found = streams.run_to_end(live.select(columns), "keyfuse_test_batches")
    batch = streams.resolved_events(streams.read_events(spark, SF, False), parts, lexicon).select(columns)
    assert found.count() == batch.count() and found.exceptAll(batch).count() == 0
    none = streams.resolved_batches(streams.event_listings(streams.read_events(spark, SF, True), parts.filter("false")), lexicon, cfg)
    assert streams.run_to_end(none, "keyfuse_test_no_batches").count() == 0


def events_of_all_parts(spark, folder):
    """The given parts, and events on each of them."""
    views.table(spark, SF, "part").write.parquet(f"{folder}/part.parquet")
    k = F.concat(F.lit('{"k": '), F.col("event_id") % views.table(spark, SF, "part").count(), F.lit("}"))
    views.table(spark, SF, "events").withColumn("props", k).write.parquet(f"{folder}/events.parquet")
    con = duckdb.connect()
    for t in ("part", "events"):
        con.sql(f"create view {t} as select * from '{folder}/{t}.parquet/*.parquet'")
    return con


def test_stream_catalogue_reads_all_parts(spark, tmp_path):
    con = events_of_all_parts(spark, tmp_path)
    found = {tuple(r) for r in QUERIES["stream_catalogue"](spark, str(tmp_path)).collect()}
    assert found == set(con.sql(ORACLES["stream_catalogue"]).fetchall())
    late = {r["event_id"] for r in views.table(spark, str(tmp_path), "events").filter("get_json_object(props, '$.k') >= 100").collect()}
    assert late & {r[0] for r in found}


def test_stream_tumbling_reads_all_parts(spark, tmp_path):
    con = events_of_all_parts(spark, tmp_path)
    found = {tuple(r) for r in QUERIES["stream_tumbling"](spark, str(tmp_path)).collect()}
    assert found == set(con.sql(ORACLES["stream_tumbling"]).fetchall())
    assert sum(r[2] + r[3] for r in found) == views.table(spark, str(tmp_path), "events").count()


def test_more_parts_than_are_broadcast_meet_events_in_a_shuffle_join(spark):
    events, parts = streams.read_events(spark, SF, False), views.table(spark, SF, "part")
    few, many = (streams.event_listings(events, parts, broadcast_limit=n) for n in (1000, 10))
    plans = [x._jdf.queryExecution().executedPlan().toString() for x in (few, many)]
    assert "BroadcastHashJoin" in plans[0] and "BroadcastHashJoin" not in plans[1] and few.exceptAll(many).count() == 0 and few.count() == many.count()


def test_stream_pairs_of_a_large_key(spark, tmp_path):
    n = 12_000
    spark.range(n).select(F.col("id").alias("spec_id"), F.when(F.col("id") < n - 2, "k").otherwise("j").alias("identity_key"), F.lit(True).alias("is_solved")).write.parquet(str(tmp_path / "rows"))
    rows = spark.readStream.schema("spec_id long, identity_key string, is_solved boolean").parquet(str(tmp_path / "rows"))
    assert streams.pairs_by_key(rows).count() == (n - 2) * (n - 3) // 2 + 1


def rows_shuffled(plan):
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return rows_shuffled(plan.executedPlan())
    if kind.endswith("QueryStageExec"):
        return rows_shuffled(plan.plan())
    children = plan.children()
    own = plan.metrics().apply("shuffleRecordsWritten").value() if kind == "ShuffleExchangeExec" else 0
    return own + sum(rows_shuffled(children.apply(k)) for k in range(children.size()))


@pytest.mark.parametrize("part", [1 << 14, 100, 7])
def test_pairs_of_a_group_move_arrays_not_rows(spark, tmp_path, monkeypatch, part):
    monkeypatch.setattr(pairs, "PART", part, raising=False)
    ids = spark.range(400).select(F.col("id").alias("spec_id"), F.when(F.col("id") < 390, "k").when(F.col("id") < 399, "j").alias("key"), (F.col("id") % 7).alias("o"))
    ids.coalesce(1).write.parquet(str(tmp_path / "rows"))
    found = pairs.within(spark.read.parquet(str(tmp_path / "rows")), "key", ("o",))
    rows = [(r["left_id"], r["right_id"], r["left_o"], r["right_o"]) for r in found.collect()]
    assert sorted(rows) == [(a, b, a % 7, b % 7) for a in range(399) for b in range(a + 1, 399) if (a < 390) == (b < 390)]
    if part >= 100:
        assert rows_shuffled(found._jdf.queryExecution().executedPlan()) < 100


def test_explained_rows_carry_no_whole_model_list(spark):
    specs, lexicon = views.listings_by_part(spark, SF), views.lexicon(spark, SF)
    explain.explained(specs, lexicon, "keyfuse_test_titles")
    rows = spark.table("keyfuse_test_titles").withColumn("n", F.coalesce(F.size("models"), F.lit(0)))
    assert rows.filter("n > size(tokens)").count() == 0 and rows.filter("n > 0").count() > 0 and rows.count() == specs.count()
