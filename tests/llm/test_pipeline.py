"""The pipeline as a whole: odd tables, what its stages keep, and its near-dedup stage against brute force on the given documents."""

from __future__ import annotations

import collections
import random

from pyspark.sql import functions as F

import corpus_pipeline
from keyfuse.llm import simhash
from keyfuse.plans import workspace

SF = "/root/testdata/sf0.01"


def prose(rng, n):
    return " ".join("".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randrange(3, 9))) + ("." if k % 9 == 8 else "") for k in range(n)).replace(". ", ".\n", 2)


def closed(pairs, ids):
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_near_dedup_equals_brute_force_on_the_given_documents(spark):
    """All pairs of five-word shingle sets at 0.8, by an inverted index; pairs of different texts are counted apart from exact copies."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    text = {r["doc_id"]: (r["text"] or "").lower().split() for r in docs.select("doc_id", F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz").alias("text")).collect()}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, w in text.items()}
    holders = collections.defaultdict(list)
    for i in sorted(sets):
        for s in sets[i]:
            holders[s].append(i)
    shared = collections.Counter((a, b) for found in holders.values() for k, a in enumerate(found) for b in found[k + 1 :])
    near = {(a, b) for (a, b), n in shared.items() if n >= 0.8 * (len(sets[a]) + len(sets[b]) - n) - 1e-9}
    assert any(text[a] != text[b] for a, b in near)
    groups = {r["id"]: r["group"] for r in simhash.similar_groups(docs, chunk=8).collect()}
    want = closed(near, text)
    assert {i: groups.get(i, i) for i in text} == want
    kept = {r["doc_id"] for r in simhash.keep_one(docs).select("doc_id").collect()}
    assert kept == {i for i, g in want.items() if i == g}


def test_odd_documents_go_through_all_stages(spark, tmp_path):
    """Nulls in every column, repeated rows and ids, copies, clashing names, no n_chars."""
    rng = random.Random(1)
    good = [prose(rng, 120) for _ in range(30)]
    rows = [(k, t, rng.choice(["en", "de", None]), rng.choice(["a", "b", None])) for k, t in enumerate(good)]
    rows += [(100, good[0], "en", "a"), (100, good[0], "en", "a"), (None, prose(rng, 80), "en", "a"), (101, None, None, None), (102, "", "en", "a"), (103, " \n", "en", "b"), (104, "### $$$ " * 40, "en", "a")]
    rows += [(105, " ".join(prose(rng, 9) for _ in range(1500)), "en", "b"), (5, good[5], "en", "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumns({c: F.lit(1) for c in ("id", "_q", "mix", "removed_spans", "topic", "weight", "component", "start")})
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    read, kept = spark.read.parquet(str(tmp_path / "documents.parquet")), []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, read, str(tmp_path))
        assert out.columns == docs.columns, name
        out.write.parquet(str(tmp_path / name))
        read = spark.read.parquet(str(tmp_path / name))
        kept.append(collections.Counter(r["doc_id"] for r in read.select("doc_id").collect()))
    rules, near, cut, mixed = kept
    assert not {101, 102, 103, 104} & set(rules) and rules[100] == 2 and rules[5] == 2 and rules[None] == 1
    assert near[100] == 0 and near[5] == 2 and near[None] == 1 and near == cut and set(mixed) <= set(cut)
    packed = corpus_pipeline.STAGES[-1][1](spark, read, str(tmp_path)).collect()
    assert {r["doc_id"] for r in packed} == set(mixed)
    for spans in collections.defaultdict(list, {s: [(r["offset"], r["length"]) for r in packed if r["sequence_id"] == s] for s in {r["sequence_id"] for r in packed}}).values():
        assert sum(n for _, n in spans) <= 2048 and sorted(o for o, _ in spans)[0] == 0


def test_empty_documents_and_tables_that_are_swept(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([], schema).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
    spent = corpus_pipeline._spent[spark.sparkContext.applicationId, str(tmp_path)]
    there = lambda p: (q := spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p)).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(q)
    assert spent and all(map(there, spent))  # what the last stage wrote is read by the result
    with workspace.recorded() as paths:
        first = workspace.materialize(spark.range(3), "first")
        second = workspace.materialize(first.filter("id > 0"), "second")
    assert len(paths) == 2 and workspace.reads(second)[0].endswith(paths[1].rsplit("/", 1)[-1])
    assert not workspace.drop_tables(spark, paths, second) and all(map(there, paths))
    assert workspace.drop_tables(spark, paths[:1], second) and not there(paths[0]) and second.count() == 2
