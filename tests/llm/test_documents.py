"""Quality rules, near-dedup, substring dedup, mixing, packing and selection against brute force, with edge cases."""

from __future__ import annotations

import collections
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from keyfuse.llm import importance, mixing, packing, quality_rules, queries, simhash, substring_dedup

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30_000 + "end"
ODD = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \t\n\x0b\r ", "en", "a", 6), (4, LONG, "en", None, 9), (5, "one", None, "b", 3),
    (5, "one", None, "b", 3), (None, "a b c d e f g h i j", "en", "b", 1), (7, "ünï €uro 👍 \x85nel 中文", "de", "c", 5), (-8, "A b\na b\na b\n", "en", "c", 11),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


@pytest.fixture
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture
def empty(spark):
    return spark.createDataFrame([], DOCS)


def clashing(df):
    """More columns, with the names that operators use inside."""
    return df.withColumns({c: F.lit(k) for k, c in enumerate(("_q", "id", "fp", "spans", "_key", "_topic", "_cell", "tokens", "weight", "_gone", "component", "n_words", "bucket"))})


# --- quality rules ------------------------------------------------------------------------------


def counted(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    grams = collections.Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    repeated = {k for i in range(len(words) - 4) if grams[tuple(words[i : i + 5])] > 1 for k in range(i, i + 5)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(repeated)


@pytest.mark.parametrize("which", ["docs", "odd"])
def test_quality_counts(request, which):
    df = request.getfixturevalue(which)
    want = collections.Counter((r["doc_id"], *counted(r["text"])) for r in df.collect())
    got = quality_rules.judge(df).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept").collect()
    assert collections.Counter(tuple(r)[:6] for r in got) == want
    for r in got:
        assert r["base_failed"] == (r["n_words"] < 10 or 100 * r["n_repeat_words"] > 20 * r["n_words"])
        assert not (r["base_failed"] and r["kept"])


def slow_estimate(votes, rounds=25):
    start = quality_rules.Model()
    good, a, b = start.good, np.array(start.on_good), np.array(start.on_bad)
    up, down, said = votes == 1, votes == -1, votes != 0
    chance = lambda: 1 / (1 + np.exp(-(np.log(good / (1 - good)) + up @ np.log(a / (1 - b)) + down @ np.log((1 - a) / b))))
    for _ in range(rounds):
        p = chance()
        good = (p.sum() + 1) / (len(p) + 2)
        a, b = (up.T @ p + 1) / (said.T @ p + 2), (down.T @ (1 - p) + 1) / (said.T @ (1 - p) + 2)
        b = np.maximum(b, 1 - a)
    return good, a, b, chance()


def fitted(spark, votes):
    counts = collections.Counter(map(tuple, votes.tolist()))
    return quality_rules.estimate(spark.createDataFrame([(list(v), n) for v, n in counts.items()], "v array<int>, n long"))


def test_quality_estimation_against_numpy(spark):
    rows = quality_rules.judge(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()
    votes = np.array([[r[f"vote_{k}"] for k in quality_rules.RULES] for r in rows])
    good, a, b, p = slow_estimate(votes)
    assert np.allclose(p, [r["posterior"] for r in rows], atol=1e-5)
    model = fitted(spark, votes)
    assert np.allclose([model.good, *model.on_good, *model.on_bad], [good, *a, *b], atol=1e-7)
    assert all(quality_rules.LEAST < x < 1 - quality_rules.LEAST for x in (*model.on_good, *model.on_bad)) and all(x + y > 1 - 1e-9 for x, y in zip(model.on_good, model.on_bad))
    assert fitted(spark, votes[:0].reshape(0, votes.shape[1])) == quality_rules.Model()


def test_a_noisy_rule_is_found_out_and_has_no_veto(spark):
    """Rules 0-7 see two kinds of bad documents, four a kind; rule 8 is wrong on a third of the good ones and sees nothing; rule 9 sees all bad ones."""
    rng = np.random.default_rng(4)
    kind = rng.choice([0, 1, 2], 20_000, p=[0.8, 0.1, 0.1])
    votes = np.ones((len(kind), 10), int)
    for k in range(8):
        sees = kind == 1 + k // 4
        votes[:, k] = np.where(rng.random(len(kind)) < np.where(sees, 0.85, 0.01), -1, 1)
    votes[:, 8] = np.where(rng.random(len(kind)) < 0.33, -1, 1)
    votes[:, 9] = np.where(rng.random(len(kind)) < np.where(kind > 0, 0.9, 0.02), -1, 1)
    model = fitted(spark, votes)
    assert model.on_good[8] < 0.7 and abs(model.good - 0.8) < 0.02 and min(model.on_good[:8]) > 0.98 and model.on_bad[9] > 0.85
    good, a, b, p = slow_estimate(votes)
    alone = (votes == -1).sum(axis=1) == 1
    assert (p[alone & (votes[:, 8] == -1)] > 0.9).all()
    assert (p > 0.5)[kind == 0].mean() > 0.99 and (p > 0.5)[kind > 0].mean() < 0.01


def test_quality_agrees_with_labels(spark):
    sf = "/root/testdata/sf0.01"
    judged = quality_rules.judge(spark.read.parquet(f"{sf}/documents.parquet")).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").filter("not base_failed")
    kept = {r["quality"]: r["share"] for r in judged.groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("share")).collect()}
    assert kept[1] > 0.99 and kept[0] < 0.02


def test_quality_native(docs):
    plan = quality_rules.counts(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_quality_empty_and_clashing(spark, docs, empty):
    assert quality_rules.judge(empty).count() == 0 and quality_rules.keep_good(empty).count() == 0
    more = clashing(docs)
    kept = quality_rules.keep_good(more)
    assert kept.columns == more.columns
    assert {r["doc_id"] for r in kept.select("doc_id").collect()} == {r["doc_id"] for r in quality_rules.judge(docs).filter("kept").collect()}


# --- fingerprints and near copies -----------------------------------------------------------------


def slow_print(text, size=4):
    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode())
    words = [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in words]
    grams = [b" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))] if words else []
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << k for k in range(64) if 2 * sum(h >> k & 1 for h in hashes) > len(hashes)) if hashes else 0


def components(prints, bits):
    root = list(range(len(prints)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= bits:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def test_simhash_against_brute_force(docs, texts):
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(docs).collect()}
    ids = sorted(texts)
    prints = [slow_print(texts[i]) for i in ids]
    want = {i: (f"{p:016x}", ids[c]) for i, p, c in zip(ids, prints, components(prints, 4))}
    assert got == want


def test_simhash_odd_rows(odd, empty):
    rows = simhash.near_duplicates(odd).collect()
    assert len(rows) == len(ODD)
    by = collections.defaultdict(set)
    for r in rows:
        by[r["doc_id"]].add((r["fingerprint"], r["component_id"]))
    assert by[1] == by[2] == by[3] == {("0" * 16, 1)}
    assert len(by[5]) == 1 and all(len(v) == 1 for v in by.values())
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize(("bits", "blocks", "tile"), [(4, None, 16384), (4, 6, 16384), (3, 5, 16384), (6, 7, 40), (4, None, 16)])
def test_trie_join_on_planted_groups(spark, bits, blocks, tile):
    rng = random.Random(bits)
    prints = [rng.getrandbits(64) for _ in range(150)]
    for base in prints[:40]:
        for _ in range(rng.randrange(6)):
            prints.append(base ^ sum(1 << k for k in rng.sample(range(64), rng.randrange(bits + 2))))
    hot = rng.getrandbits(64)
    prints += [hot ^ sum(1 << k for k in rng.sample(range(30), rng.randrange(9))) for _ in range(150)]
    prints = sorted(set(prints))
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    rows = spark.createDataFrame([(k, p) for k, p in enumerate(signed)], "id long, fp long")
    found = simhash.components(rows, bits, n_blocks=blocks, tile=tile, batch_rows=64).collect()
    assert {r["fp"]: r["component_id"] for r in found} == dict(zip(signed, components(prints, bits)))


def test_trie_prunes_and_finds_all():
    rng = np.random.default_rng(5)
    keys = np.sort(rng.integers(0, 1 << 20, 900, dtype=np.uint64) << np.uint64(44))
    keys = np.unique(keys)
    found = {tuple(p) for i, j in simhash.trie_pairs(keys, np.array([0]), np.array([len(keys)]), 0, 3) for p in zip(i.tolist(), j.tolist())}
    near = np.bitwise_count(keys[:, None] ^ keys[None]) <= 3
    assert found == {(i, j) for i, j in zip(*np.nonzero(near)) if i < j}


def jaccard(a, b):
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in ((a or "").lower().split(), (b or "").lower().split())]
    return len(sets[0] & sets[1]) / len(sets[0] | sets[1])


def test_near_copies_are_found(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    rows, base = [], [[word() for _ in range(rng.randrange(120, 300))] for _ in range(30)]
    for k, words in enumerate(base):
        rows.append((k, " ".join(words)))
        for c in range(k % 4):
            copy = list(words)
            for at in rng.sample(range(len(copy)), 1 + c):
                copy[at] = word()
            rows.append((100 + 10 * k + c, " ".join(copy).upper() if c == 2 else " ".join(copy)))
        rows.append((500 + k, "  ".join(words)))
    text = dict(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    groups = {r["id"]: r["group"] for r in simhash.similar_groups(df, chunk=16).collect()}
    for k in range(30):
        assert groups[500 + k] == k
        for c in range(k % 4):
            if jaccard(text[k], text[100 + 10 * k + c]) >= 0.8:
                assert groups.get(100 + 10 * k + c) == k
    kept = {r["doc_id"] for r in simhash.keep_one(df).collect()}
    assert set(range(30)) <= kept and not any(500 + k in kept for k in range(30))
    for a in kept:
        for b in kept:
            assert a >= b or jaccard(text[a], text[b]) < 0.8


def test_copies_with_an_added_or_missing_block(spark):
    """Blocks move the word set far more than the shingle score; and one passage that all share must link nothing."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    rows, passage = [], [word() for _ in range(30)]
    for k in range(40):
        words = [word() for _ in range(rng.randrange(100, 400))]
        words[20:20] = passage
        n, at = len(words), rng.randrange(10, 90)
        block = [word() for _ in range(n * rng.choice([10, 15, 19]) // 100)]
        rows.append((k, words))
        rows.append((100 + k, [words + block, words[:at] + block + words[at:], words[: n - n * 19 // 100], words[n * 15 // 100 :]][k % 4]))
        if k % 5 == 0:
            rows.append((200 + k, rows[-1][1] + [word() for _ in range(12)]))
    text = {k: " ".join(w) for k, w in rows}
    label = {k: k for k in text}
    near = [(a, b) for a in text for b in text if a < b and jaccard(text[a], text[b]) >= 0.8]
    for _ in text:
        for a, b in near:
            label[a] = label[b] = min(label[a], label[b])
    assert len(near) >= 35
    df = spark.createDataFrame(list(text.items()), "doc_id long, text string")
    groups = {r["id"]: r["group"] for r in simhash.similar_groups(df).collect()}
    assert {k: groups.get(k, k) for k in text} == label


def test_keep_one_odd_rows(odd, empty):
    kept = simhash.keep_one(clashing(odd))
    ids = [r["doc_id"] for r in kept.select("doc_id").collect()]
    assert collections.Counter(ids) == {1: 1, 4: 1, 5: 2, None: 1, 7: 1, -8: 1}
    assert kept.columns == clashing(odd).columns and simhash.keep_one(empty).count() == 0


# --- substring dedup ------------------------------------------------------------------------------


def slow_dedup(texts):
    """First places of all unit digests, then every later one cut."""
    found, out = {}, {}
    for key in sorted(texts):
        for start, stop, plain in substring_dedup.units(texts[key] or ""):
            found[plain] = min(found.get(plain, (key, start)), (key, start))
    for key in texts:
        spans = [(a, b) for a, b, plain in substring_dedup.units(texts[key] or "") if found[plain] != (key, a)]
        out[key] = substring_dedup.cut(texts[key], spans) if texts[key] and spans else (texts[key], [])
    return out


def test_substring_against_brute_force(docs, texts):
    got = {r["doc_id"]: (r["text"], [tuple(s) for s in r["removed_spans"]]) for r in substring_dedup.deduplicate(docs).collect()}
    assert got == slow_dedup(texts)


def test_offsets_rebuild_the_original(docs, texts):
    for r in substring_dedup.deduplicate(docs).filter("size(removed_spans) > 0").collect():
        original, rest, at = texts[r["doc_id"]], "", 0
        for start, stop in r["removed_spans"]:
            rest, at = rest + original[at:start], stop
        assert rest + original[at:] == r["text"]


def test_passages_are_cut_wherever_they_stand(spark):
    sentence = lambda k: f"The quick {k} fox number {k} jumps over some {k} lazy dog today. "
    passage = "".join(sentence(k) for k in "abcdefg")
    rows = [(1, f"Alpha beta gamma. {passage}Own end."), (2, f"Something else here {passage}and more words"), (3, passage.upper().replace(". ", ".\n")), (4, "A clean document of its own words and thoughts, nothing shared with others at all.")]
    out = {r["doc_id"]: r["text"] for r in substring_dedup.deduplicate(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[1] == rows[0][1] and out[4] == rows[3][1]
    assert "jumps over" not in out[2] and out[2].startswith("Something else here") and out[2].endswith("and more words")
    assert out[3] == ""


@pytest.mark.parametrize("shape", ["short sentences", "no stops", "cut anywhere"])
def test_any_repeat_of_fifty_words_is_caught(spark, shape):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    rows, kept = [], {}
    for k in range(60):
        passage = [word() for _ in range(60)]
        if shape == "short sentences":
            passage = [w.capitalize() if i % 4 == 0 else w + "." if i % 4 == 3 else w for i, w in enumerate(passage)]
        elif shape == "cut anywhere":
            passage = [w + "," if i % 11 == 5 else w + "." if i % 17 == 9 else w for i, w in enumerate(passage)][5:58]
        for key in (k, 100 + k):
            own = [word() for _ in range(rng.randrange(30, 90))]
            at = rng.randrange(len(own))
            rows.append((key, " ".join(own[:at] + passage + own[at:])))
            kept[key] = (own, passage)
    out = {r["doc_id"]: r["text"].split() for r in substring_dedup.deduplicate(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for key, (own, passage) in kept.items():
        left = [w for w in passage if w in set(out[key])]
        assert set(own) <= set(out[key])
        assert left == passage if key < 100 else len(left) <= len(passage) - substring_dedup.WINDOW


def test_sentences_cover_the_text():
    rng = random.Random(8)
    for _ in range(300):
        text = "".join(rng.choice(["a", "B", " ", ".", "!", "\n", "?", '"', "\t", "é"]) for _ in range(rng.randrange(40)))
        pieces = substring_dedup.sentences(text)
        assert "".join(text[a:b] for a, b in pieces).split() == "".join(text.split(" ")).split() or "".join("".join(text[a:b].split()) for a, b in pieces) == "".join(text.split())
        assert all(a < b <= c for (a, b), (c, _) in zip(pieces, pieces[1:]))


def test_substring_odd_rows(odd, empty):
    out = substring_dedup.deduplicate(clashing(odd)).collect()
    assert collections.Counter((r["doc_id"], r["text"]) for r in out) == collections.Counter((o[0], o[1]) for o in ODD)
    assert substring_dedup.deduplicate(empty).count() == 0


# --- mixing ---------------------------------------------------------------------------------------


def test_raking_against_numpy(spark):
    rng = np.random.default_rng(2)
    tokens = rng.integers(1, 500, (4, 3, 2))
    cells = [(f"s{i}", f"l{j}", f"t{k}", int(tokens[i, j, k])) for i in range(4) for j in range(3) for k in range(2)]
    df = spark.createDataFrame(cells, "source string, lang string, topic string, tokens long")
    shares = [np.array([0.4, 0.3, 0.2, 0.1]), np.array([0.5, 0.3, 0.2]), np.array([0.6, 0.4])]
    targets = {n: spark.createDataFrame([(f"{n[0]}{i}", float(x)) for i, x in enumerate(s)], f"{n} string, target double") for n, s in zip(mixing.KEYS, shares)}
    w = tokens / tokens.sum()
    for _ in range(60):
        w = w * (shares[0] / w.sum((1, 2)))[:, None, None]
        w = w * (shares[1] / w.sum((0, 2)))[None, :, None]
        w = w * (shares[2] / w.sum((0, 1)))[None, None, :]
    got = {(r["source"], r["lang"], r["topic"]): r["weight"] for r in mixing.rake(df, targets, 1e-9, 60).collect()}
    assert all(abs(got[c[:3]] - w[int(c[0][1]), int(c[1][1]), int(c[2][1])]) < 1e-6 for c in cells)
    for budget in (0.1, 0.5, 0.9, 1.0):
        rated = mixing.calibrate(mixing.rake(df, targets), budget)
        expected = sum(r["tokens"] * r["probability"] for r in rated.collect())
        assert abs(expected / tokens.sum() - budget) < 1e-6


def test_targets_that_cannot_be_met(spark):
    """A category without tokens is left out; margins that contradict each other end in a warning and a gap, not in silence."""
    df = spark.createDataFrame([("a", "x", "t", 10), ("b", "y", "t", 10), (None, "x", "t", 0)], "source string, lang string, topic string, tokens long")
    share = lambda n, rows: spark.createDataFrame(rows, f"{n} string, target double")
    same = {"source": share("source", [("a", 0.3), ("b", 0.3), ("c", 0.4)]), "lang": share("lang", [("x", 0.5), ("y", 0.5)]), "topic": share("topic", [("t", 1.0)])}
    got = {r["source"]: (r["weight"], r["gap"]) for r in mixing.rake(df, same).collect()}
    assert got["a"][0] == pytest.approx(0.5) and got["b"][0] == pytest.approx(0.5) and got[None][0] == 0 and got["a"][1] <= 1e-5
    with pytest.warns(RuntimeWarning, match="cannot all be met"):
        apart = mixing.rake(df, same | {"lang": share("lang", [("x", 0.9), ("y", 0.1)])}, max_rounds=6)
    assert apart.first()["gap"] > 0.3


def test_few_cells_are_raked_in_one_job(spark, monkeypatch):
    """As by a table a round, null labels and cells without tokens too; and the number of jobs does not grow with the rounds."""
    rng = np.random.default_rng(3)
    names = {"source": ["a", "b", None, "c"], "lang": ["x", None, "y"], "topic": ["t", "u"]}
    cells = [(s, x, t, int(rng.integers(0, 4) * rng.integers(1, 300))) for s in names["source"] for x in names["lang"] for t in names["topic"]]
    df = spark.createDataFrame(cells, "source string, lang string, topic string, tokens long")
    targets = {n: spark.createDataFrame([(v, 1.0 / (k + 2)) for k, v in enumerate(names[n])], f"{n} string, target double") for n in mixing.KEYS}
    spark.sparkContext.setJobGroup("raking", "")
    one = mixing.rake(df, targets, 1e-12, 40)
    spark.sparkContext.setJobGroup("others", "")
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup("raking")) < 20
    monkeypatch.setattr(mixing, "AT_ONCE_CELLS", 0)
    many = mixing.rake(df, targets, 1e-12, 40)
    assert one.columns == many.columns
    key = lambda r: (r["source"], r["lang"], r["topic"])
    want = {key(r): r for r in many.collect()}
    got = {key(r): r for r in one.collect()}
    assert set(got) == set(want) and len(got) == len(cells)
    assert all(got[k]["weight"] == pytest.approx(want[k]["weight"], abs=1e-9) and got[k]["gap"] == pytest.approx(want[k]["gap"], abs=1e-9) and got[k]["tokens"] == want[k]["tokens"] for k in got)


def test_mixing_meets_the_budget(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").withColumn("extra", F.lit(1))
    out = mixing.mix(df, budget=0.5)
    total = df.agg(F.sum(mixing.token_count(F.col("text")))).first()[0]
    assert abs(out.agg(F.sum("mix.tokens")).first()[0] / total - 0.5) < 0.03
    assert out.count() == mixing.mix(df, budget=0.5).count() and "extra" in out.columns
    assert "Python" not in out._jdf.queryExecution().executedPlan().toString()


def test_mixing_odd_rows(odd, empty):
    kept = mixing.mix(clashing(odd), budget=1.0)
    assert kept.filter("doc_id = 5").count() in (0, 2) and kept.filter("doc_id = 4").count() == 1
    assert kept.columns == [*clashing(odd).columns, "mix"] and mixing.mix(empty).count() == 0


# --- packing --------------------------------------------------------------------------------------


def slow_windows(lengths, window):
    caps, n = [], 0
    for x in sorted(lengths, reverse=True):
        fit = [c for c in caps if c >= x]
        if fit:
            caps.remove(min(fit))
            caps.append(min(fit) - x)
        else:
            n += 1
            caps.append(window - x)
    return n


@pytest.mark.parametrize("seed", range(6))
def test_layout_is_best_fit_decreasing(seed):
    rng = random.Random(seed)
    window = rng.choice([10, 64, 100])
    lengths = [rng.randrange(1, window + 1) if rng.random() < 0.6 else rng.choice([1, 3, window // 2, window]) for _ in range(rng.randrange(1, 300))]
    rows = packing.layout(collections.Counter(lengths), window)
    used = collections.defaultdict(list)
    for x in set(lengths):
        mine = sorted(r for r in rows if r[0] == x)
        for rank in range(lengths.count(x)):
            _, first, copies, sequence, offset = [r for r in mine if r[1] <= rank][-1]
            step = rank - first
            used[sequence + step // copies].append((offset + step % copies * x, x))
    for spans in used.values():
        at = 0
        for offset, x in sorted(spans):
            assert offset == at
            at += x
        assert at <= window
    assert len(used) == max(used) + 1 == slow_windows(lengths, window)


def test_capacity_tree():
    rng, tree, have = random.Random(1), packing.CapacityTree(77), set()
    for _ in range(2000):
        c = rng.randrange(78)
        if rng.random() < 0.5:
            have.add(c)
        else:
            have.discard(c)
        tree.set(c, c in have)
        x = rng.randrange(78)
        assert tree.tightest(x) == min((h for h in have if h >= x), default=None)


@pytest.fixture(scope="module")
def vocabulary():
    return queries.tokenizer("word_bpe_49k.json")


def test_word_encoder_is_exact(vocabulary, texts):
    from tokenizers import Tokenizer

    direct, ours, rng = Tokenizer.from_file(vocabulary), packing.WordEncoder(vocabulary, limit=500), random.Random(1)
    alphabet = ["a", "B", "é", "E\u0301", "\u03a3", "ς", "İ", "ﬁ", "\u0301", " ", "\n", "\t", "\xa0", "\x1c", "'s", "don't", "1", "½", "!", "...", "<|endoftext|>", "<|startoftext|>", "中", "ᄒ", "ᅡ", "👍🏽", "</w>", "\x00", "\x0b"]
    samples = ["".join(rng.choice(alphabet) for _ in range(rng.randrange(14))) for _ in range(4000)] + list(texts.values()) + [None, ""]
    for text, ids in zip(samples, ours.encode(samples)):
        assert np.frombuffer(ids, "<u4").tolist() == direct.encode(text or "", add_special_tokens=False).ids


@pytest.mark.parametrize("window", [2048, 64])
def test_packing_covers_every_token(docs, texts, vocabulary, window):
    from tokenizers import Tokenizer

    direct = Tokenizer.from_file(vocabulary)
    rows = packing.pack(docs, vocabulary, window, with_ids=True).collect()
    at = collections.defaultdict(list)
    for r in rows:
        at[r["doc_id"]].append(r)
    for key, text in texts.items():
        whole = b"".join(bytes(r["ids"]) for r in sorted(at[key], key=lambda r: r["start"]))
        assert np.frombuffer(whole, "<u4").tolist() == [*direct.encode(text or "", add_special_tokens=False).ids, 1]
        assert all(zlib.crc32(bytes(r["ids"])) == r["ids_crc32"] and r["doc_tokens"] * 4 == len(whole) for r in at[key])
    for _, mine in (by := collections.defaultdict(list), [by[r["sequence_id"]].append((r["offset"], r["length"])) for r in rows], by)[2].items():
        place = 0
        for offset, length in sorted(mine):
            assert offset == place
            place += length
        assert place <= window
    assert len(by) == slow_windows([r["length"] for r in rows], window)


def test_packing_odd_rows(odd, empty, vocabulary):
    rows = packing.pack(clashing(odd), vocabulary).collect()
    assert sum(r["length"] for r in rows if r["start"] == 0 and r["doc_id"] in (1, 2, 3)) == 3
    assert sum(r["doc_id"] == 5 for r in rows) == 2 and packing.pack(empty, vocabulary).count() == 0
    assert sum(r["length"] for r in rows if r["doc_id"] == 4) == [r["doc_tokens"] for r in rows if r["doc_id"] == 4][0]


# --- importance resampling ------------------------------------------------------------------------


def test_scores_against_direct_counts(docs, texts):
    buckets, good = 512, {k for k in texts if k % 3 == 0}
    flagged = docs.select("text", (F.col("doc_id") % 3 == 0).alias("is_target"))
    raw, target = np.zeros(buckets), np.zeros(buckets)
    for k, t in texts.items():
        hits = np.bincount(importance.ngrams(t, buckets), minlength=buckets)
        raw += hits
        target += hits * (k in good)
    p = raw / raw.sum()
    w = np.log((target + 5 * buckets * p) / (target.sum() + 5 * buckets) / np.where(p > 0, p, 1), where=p > 0, out=np.zeros(buckets))
    assert np.allclose(importance.log_ratios(importance.bucket_counts(flagged, buckets), buckets), w)
    got = {r["id"]: r["log_importance"] for r in importance.score(docs.select(F.col("doc_id").alias("id"), "text"), w).collect()}
    assert all(abs(got[k] - w[importance.ngrams(t, buckets)].sum()) < 1e-6 for k, t in texts.items())


@pytest.mark.parametrize("k", [0, 1, 7, 50, 99, 100, 500])
def test_keep_highest(spark, k):
    rng = random.Random(k)
    rows = [(i, rng.choice([0.0, 1.5, rng.random(), 1e9])) for i in range(100)]
    df = spark.createDataFrame(rows, "id long, key double")
    want = sorted(rows, key=lambda r: (-r[1], r[0]))[:k]
    for few in (0, 5000):
        assert sorted(tuple(r) for r in importance.keep_highest(df, "key", "id", k, bins=4, few=few).collect()) == sorted(want)


def test_selection_prefers_targets(spark):
    sf = "/root/testdata/sf0.1"
    drawn = queries.op9_importance_resampling(spark, sf)
    rows = spark.read.parquet(f"{sf}/labels.parquet").join(drawn, "doc_id", "left").groupBy("quality").agg(F.avg(F.col("kept").isNotNull().cast("int")).alias("share")).collect()
    share = {r["quality"]: r["share"] for r in rows}
    assert share[1] > 0.95 and share[0] < 0.15


def test_selection_odd_rows(spark, odd, empty):
    none = spark.createDataFrame([], "doc_id long")
    assert importance.select(odd, none, 1.0, buckets=64).count() == len(ODD)
    assert importance.select(clashing(odd), spark.createDataFrame([(4,), (None,), (99,)], "doc_id long"), 0.5, buckets=64).count() >= 4
    assert importance.select(empty, none, 0.5, buckets=64).count() == 0


# --- the pipeline ---------------------------------------------------------------------------------


def test_pipeline_stage_by_stage(spark, docs):
    import corpus_pipeline as pipeline
    from keyfuse.plans.workspace import materialize

    assert [n for n, _ in pipeline.STAGES] == ["quality_rules", "simhash_near_dedup", "substring_dedup", "source_mixing", "packing"]
    at, before = docs, None
    for name, stage in pipeline.STAGES:
        before, at = at, materialize(stage(spark, at, SF), name)
        if name != "packing":
            assert at.schema.names == docs.schema.names and [f.dataType for f in at.schema] == [f.dataType for f in docs.schema]
            assert at.join(before, "doc_id", "left_anti").count() == 0
        if name == "quality_rules":
            judged = {r["doc_id"] for r in quality_rules.judge(docs).filter("kept").collect()}
            assert {r["doc_id"] for r in at.collect()} == judged
        if name == "substring_dedup":
            cut = slow_dedup({r["doc_id"]: r["text"] for r in before.collect()})
            assert {r["doc_id"]: r["text"] for r in at.collect()} == {k: v[0] for k, v in cut.items()}
            assert at.filter("n_chars <> length(text)").count() == 0
        if name == "packing":
            assert {r["doc_id"] for r in at.collect()} == {r["doc_id"] for r in before.collect()}
    final = pipeline.run(spark, SF)
    assert final.select("doc_id", "start", "ids_crc32").exceptAll(at.select("doc_id", "start", "ids_crc32")).count() == 0


def test_parts_of_sentences_by_whole_words():
    """The patterns of parts and clauses go word by word; they find what going character by character finds."""
    import random

    import regex

    from keyfuse.llm import substring_dedup as sd

    slow = {sd._CAPITALISED: r"\S(?:\S|\s++(?!\p{Lu}))*", sd._CLAUSE: r"[^\s,;:](?:[^\s,;:]|\s++(?!\p{Lu}))*+[,;:]?"}
    rnd = random.Random(7)
    for fast, plain in slow.items():
        assert "|" not in fast.pattern
        for _ in range(3000):
            text = "".join(rnd.choice("abÉZ ,;:.\t\n\x1c ") for _ in range(rnd.randrange(40)))
            assert [m.span() for m in fast.finditer(text)] == [m.span() for m in regex.finditer(plain, text)]


@pytest.mark.parametrize("keep", [False, True])
def test_workers_keep_no_word_caches(spark, vocabulary, keep, monkeypatch):
    """As shipped to a worker, the functions of both stages empty what they have cached; packing by itself may keep it."""
    import pyarrow as pa
    from pyspark import cloudpickle

    shipped = []
    frame = spark.createDataFrame([(1, "x")], "doc_id long, text string")
    monkeypatch.setattr(type(frame), "mapInArrow", lambda self, f, *a, **b: shipped.append(cloudpickle.dumps(f)))
    packing.cut_pieces(frame, vocabulary, keep_words=keep)
    shipped.append(cloudpickle.dumps(substring_dedup._unit_rows(8, 48)))
    words = " ".join(f"word{k}" for k in range(100))
    batch = pa.RecordBatch.from_arrays([pa.array([1], pa.int64()), pa.array([words])], ["id", "text"])
    assert [sum(b.num_rows for b in cloudpickle.loads(f)(iter([batch]))) > 0 for f in shipped] == [True, True]
    assert bool(packing.encoder(vocabulary).known) is keep and not substring_dedup._HASHES
