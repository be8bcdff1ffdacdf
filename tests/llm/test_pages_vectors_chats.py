"""HTML extraction, URL filter, top-k search and chat formatting against brute force, with edge cases."""

from __future__ import annotations

import collections
import hashlib
import html
import math
import random
import re
import time

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from keyfuse.llm import bitsliced, chat_tree, html_text, queries, url_filter

SF = "/root/testdata/sf0.01"


# --- HTML -----------------------------------------------------------------------------------------


def test_articles_of_the_test_pages(spark):
    rows = queries.op1_html_extraction(spark, SF).collect()
    pages = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    assert len(rows) == len(pages)
    for r in rows:
        inside = re.search(r"<article>(.*?)(</article>|\Z)", pages[r["page_id"]], re.S)
        blocks = re.split(r"</?(?:p|h1)>", re.sub(r"<[a-z/!][^>]*\Z", "", inside.group(1))) if inside else []
        texts = [" ".join(html.unescape(re.sub(r"</?(?:b|br)>", " ", b)).split()) for b in blocks]
        assert r["text"] == "\n".join(t for t in texts if t) and r["n_chars"] == len(r["text"])


BODY = "".join(f"<p>Paragraph {k} of the story has quite some words, and <a href=x>one link</a> too.</p>" for k in range(6))
STORY = "\n".join(f"Paragraph {k} of the story has quite some words, and one link too." for k in range(6))
LINKS = "<ul>" + "".join(f"<li><a href=/{k}>Menu item {k}</a></li>" for k in range(20)) + "</ul>"


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""), ("", ""), ("   ", ""), ("plain words", "plain words"), ("<p>a &lt;b&gt; &amp; &#233; &nbsp; c", "a <b> & é c"),
        (f"<body>{LINKS}<div id=main>{BODY}</div>{LINKS}</body>", STORY),
        (f"<body><header><h1>Site</h1></header><div class='cookie-notice'>We use cookies.</div><article><h1>Title</h1>{BODY}</article><aside>Side</aside><section class=comments><p>Nice!</p></section></body>", f"Title\n{STORY}"),
        (f"<article><header><h1>Title</h1><span>by me</span></header>{BODY}<div class='ad'>Buy</div><form><p>Mail?</p></form><section id='comments'><article><p>Reader says a lot of things here, long and wide.</p></article></section></article>", f"Title\n{STORY}"),
        (f"<div class='page has-sidebar'><main>{BODY}</main></div><div class=sidebar>{BODY}</div>", STORY),
        (f"<article><p>x<script>var a='</p><p>no';</script>y<style>p{{}}</style></p>{BODY}", f"xy\n{STORY}"),
        ("<article><p>one<br>two <b>three</b>\n four<ul><li>a<li>b</ul><table><tr><td>c<td>d</table></article>", "one two three four\na\nb\nc\nd"),
        ("<article><p>cut off <b>here</b> and <spa", "cut off here and"), ("<p hidden>no</p><p>yes", "yes"), ("<!-- <p>no</p> --><p>yes</p>", "yes"),
    ],
)
def test_page_shapes(page, text):
    assert html_text.main_text(page) == text


PROSE = "".join(f"<p>Paragraph {k} of the story has quite some words, and it goes on for a while, so that anyone would call it prose.</p>" for k in range(12))
TOLD = "\n".join(f"Paragraph {k} of the story has quite some words, and it goes on for a while, so that anyone would call it prose." for k in range(12))


@pytest.mark.parametrize(
    ("page", "before", "after"),
    [
        ('<body class="single no-comments">%s</body>', "", ""), ('<body class="comments-open"><article>%s</article></body>', "", ""), ('<article class="discussion-paper">%s</article>', "", ""),
        ('<body><form id="aspnetForm"><input name=x><label>Mail</label>%s<button>Go</button></form><form><p>Write us</p></form></body>', "", ""), ('<div class="social-science">%s</div><p>x</p>', "", "x"),
        ("<main><article>%s</article><article><p>A short second article.</p></article></main>", "", "A short second article."), ("<head><title>T</title><body><h1>Head</h1>%s", "Head", ""),
        ('<section id="discussion"><h2 id="social-effects">Effects</h2>%s</section>', "Effects", ""), ('<body style="visibility:hidden">%s</body>', "", ""),
        ("<article><section><h2>Intro</h2><p>One line.</p></section><section>%s</section></article>", "Intro\nOne line.", ""),
        ("<article>%s<blockquote><article><p>A quoted card.</p></article></blockquote><p>End.</p></article>", "", "A quoted card.\nEnd."),
        ('<div id=page><div class=header><h1>Site</h1></div><div id=content><h1>T</h1>%s</div><div class="sidebar"><p>side</p></div></div><div id="comments"><p>Nice!</p></div>', "T", ""),
        (f"<div><div>{LINKS}</div><div>%s</div><div>{LINKS}</div></div>", "", ""), ('<div class="ad"><p>Buy this.</p></div>%s<div class="cookie-notice">We use cookies.</div><p class="ad">Buy that.</p>', "", ""),
        (f'<article>%s</article><section class="post-comments">{PROSE}{PROSE}</section>', "", ""), ("<nav>%s</nav>", "", ""), ('<div class="sidebar">%s</div><p>yes</p>', "", "yes"),
    ],
)
def test_names_and_tags_take_only_what_is_beside(page, before, after):
    assert html_text.main_text("<html>" + page % PROSE) == "\n".join(t for t in (before, TOLD, after) if t)


def test_density_against_its_formula():
    """Two links of 10 characters and two texts of 30 and 50: worked out by hand from the definition."""
    parser = html_text._Builder()
    parser.feed(f"<body><div><a>{'x' * 10}</a><a>{'y' * 10}</a></div><div><p>{'z' * 30}</p><p>{'w' * 50}</p></div></body>")
    parser.close()
    order = html_text._live(parser.root)
    body = order[1]
    html_text._measure(order, body)
    links, text = [n for n in order if n.tag == "div"]
    assert (body.chars, body.tags, body.link_chars, body.link_tags) == (100, 6, 20, 2)
    log = lambda x, base: math.log(x) / math.log(base)
    assert links.density == pytest.approx(20 / 2 * log(max(1, 20 / 20 * 2 / 2), math.log(20 / 1 * 20 + 0.2 * 20 + math.e)))
    assert text.density == pytest.approx(80 / 2 * log(80 / 1 * 2 / 1, math.log(80 / 80 * 0 + 0.2 * 80 + math.e)))
    assert body.density == pytest.approx(100 / 6 * log(100 / 20 * 6 / 2, math.log(100 / 80 * 20 + 0.2 * 100 + math.e)))
    p = [n for n in order if n.tag == "p"]
    assert text.total == pytest.approx(p[0].density + p[1].density) and p[0].total == 30
    assert html_text._take(order, body) == min(text.density, body.density) and text.taken == html_text.WHOLE and not links.taken


def test_the_threshold_decides_pages(spark):
    """On pages as given but without the element names that tell the article, densities alone find it."""
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        bare = re.sub(r"<(/?)article>", r"<\1div>", r["html"])
        assert html_text.main_text(bare) == html_text.main_text(r["html"])


def test_deep_and_long_pages():
    took = []
    for depth in (10_000, 100_000):
        began = time.process_time()
        assert html_text.main_text("<div>" * depth + "<p>deep text</p>") == "deep text"
        assert len(html_text.main_text("<p><b>x<li>" * depth)) == 2 * depth - 1
        took.append(time.process_time() - began)
    assert took[1] < 30 * took[0]  # ten times the depth, and not a hundred times the time
    assert len(html_text.main_text("<article>" + "<p>word word word</p>" * 50_000 + "</article>")) == 50_000 * 15 - 1


def test_extract_odd_rows(spark):
    rows = spark.createDataFrame([(1, "u", None, "x"), (None, None, "<p>a</p>", "y"), (1, "u", None, "x")], "page_id long, url string, html string, text string")
    out = html_text.extract(rows)
    assert out.columns == ["page_id", "url", "text"] and sorted(r["text"] for r in out.collect()) == ["", "", "a"]
    assert html_text.extract(rows.limit(0)).count() == 0


# --- URLs -----------------------------------------------------------------------------------------


def split_url(url):
    if not url or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.split(r"[/?#]", rest, maxsplit=1)[0]
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    return lower, re.split(r"[?#]", rest[len(host) :], maxsplit=1)[0]


def rule_of(host, path, rules):
    fits = [(len(h + p), h + p, v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits)[1:] if fits else (None, None)


URLS = [
    None, "", "no scheme", "http://A.Example.ORG/es/1?x#y", "https://example.org/en/12", "https://notexample.org/en/12", "ftp://x.com/fr/", "http://x.com/de", "http://x.com/de/1", "http://org",
    "http://org/", "http://COM?q=/fr/", "a://b://c/d", "http://ÄÖ.com/fr/é", "http://x.com\n.org/fr/", "http:///path", "http://u@x.com:80/fr/", "http://sub.org./", "x\n://y.org/z",
]


def test_urls_and_rules(spark):
    rows = spark.createDataFrame(list(enumerate(URLS)), "page_id long, url string")
    out = url_filter.judge(rows, spark.createDataFrame([], "page long, good int"), queries.URL_RULES)
    for r in out.collect():
        host, path = split_url(URLS[r["page_id"]])
        rule, verdict = rule_of(host, path, queries.URL_RULES)
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule), URLS[r["page_id"]]
        assert verdict is None or r["verdict"] == verdict


def test_reputation_against_python(spark):
    rng = random.Random(6)
    hosts = [f"{a}.{b}.{c}" for a in ("www", "m", "blog") for b in ("good", "bad", "mixed", "rare") for c in ("com", "net", "co.uk")]
    share = {"good": 0.95, "bad": 0.1, "mixed": 0.5, "rare": 0.5}
    pages = [(k, rng.choice(hosts)) for k in range(3000)]
    outcomes = [(k, int(rng.random() < share[h.split(".")[1]])) for k, h in pages if rng.random() < 0.4 and "rare" not in h]
    got = {r["host"]: r for r in url_filter.reputation(spark.createDataFrame(pages, "page long, host string"), spark.createDataFrame([*outcomes, (5, None)], "page long, good int")).collect()}

    def parts(h):
        names = h.split(".")
        deep = h.endswith(".co.uk")
        return ".".join(names[-3:] if deep else names[-2:]), ".".join(names[-2:] if deep else names[-1:])

    by, of = collections.Counter(), dict(pages)
    good = collections.Counter()
    for k, g in outcomes:
        by[of[k]] += 1
        good[of[k]] += g

    def shrink(groups):
        spread = {g: p * (1 - p) for g, (n, k, p) in groups.items()}
        s = sum((k - n * p) ** 2 / n for n, k, p in groups.values() if n)
        v, w = sum(spread[g] for g, x in groups.items() if x[0]), sum(spread[g] * (x[0] - 1) for g, x in groups.items() if x[0])
        rho = min(0.5, max(1 / 1001, (s - v) / w if w else 0.5))
        m = 1 / round(rho, 9) - 1
        return {g: (k + m * p, n - k + m * (1 - p)) for g, (n, k, p) in groups.items()}

    def level(name):
        n, k = collections.Counter(), collections.Counter()
        for h in {h for _, h in pages}:
            n[name(h)] += by[h]
            k[name(h)] += good[h]
        return n, k

    n, k = level(lambda h: parts(h)[1])
    prior = round((sum(k.values()) + 1) / (sum(n.values()) + 2), 9)
    mean = lambda ab: {g: round(a / (a + b), 9) for g, (a, b) in ab.items()}
    suffix = mean(shrink({g: (n[g], k[g], prior) for g in n}))
    n, k = level(lambda h: parts(h)[0])
    owner = {parts(h)[0]: parts(h)[1] for h in hosts}
    domain = mean(shrink({g: (n[g], k[g], suffix[owner[g]]) for g in n}))
    host = shrink({h: (by[h], good[h], domain[parts(h)[0]]) for h in {h for _, h in pages}})
    for h, (a, b) in host.items():
        bound = a / (a + b) - 1.645 * (a * b / ((a + b) ** 2 * (a + b + 1))) ** 0.5
        assert got[h]["mean"] == pytest.approx(a / (a + b), abs=1e-7) and got[h]["bound"] == pytest.approx(bound, abs=2e-6)
    assert got["www.bad.com"]["bound"] < got["www.rare.com"]["bound"] < got["www.good.com"]["bound"]


def test_url_query_covers_all_pages(spark):
    out = queries.op2_url_filter(spark, SF).collect()
    pages = {r["page_id"]: r["url"] for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    assert {r["page_id"] for r in out} == set(pages) and len(out) == len(pages)
    assert all((r["host"], r["path"]) == split_url(pages[r["page_id"]]) for r in out)
    assert url_filter.judge(spark.createDataFrame([], "page_id long, url string"), spark.createDataFrame([], "page long, good int")).count() == 0


# --- top-k ----------------------------------------------------------------------------------------


def slow_top(ids, values, asked, k):
    out = {}
    for q in asked:
        at = ids.index(q)
        scores = sorted(((int(np.dot(values[j], values[at])), -ids[j]) for j in range(len(ids)) if ids[j] != q), reverse=True)[:k]
        out[q] = [(-i, s) for s, i in scores]
    return out


@pytest.mark.parametrize("tile", [16384, 70])
def test_top_k_against_brute_force(spark, tile):
    rows = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet")
    got = collections.defaultdict(list)
    for r in bitsliced.top_k(rows, rows.filter("vec_id % 20 = 0"), tile_rows=tile).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
        assert len(got[r["query_id"]]) == r["rank"]
    found = rows.collect()
    ids = [r["vec_id"] for r in found]
    values = np.floor(64 * np.array([r["embedding"] for r in found], float)).astype(int)
    assert got == slow_top(ids, values, [i for i in ids if i % 20 == 0], 20)


def test_top_k_ties_and_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(k, [0.5, -0.25]) for k in range(40)] + [(50, None), (60, [nan, 1.0]), (80, [None, 1.0]), (100, [inf, 0.0]), (None, [9.0, 9.0]), (41, [-3.0, 2.0]), (42, [0.0, 0.0]), (20, [0.5, -0.25])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("id", F.lit(1)).withColumn("tile", F.lit(1))
    got = bitsliced.top_k(df, df.filter("vec_id % 20 = 0"), k=5).orderBy("query_id", "rank").collect()
    assert {r["query_id"] for r in got} == {0, 20}
    assert [r["vec_id"] for r in got if r["query_id"] == 0] == [1, 2, 3, 4, 5] and [r["vec_id"] for r in got if r["query_id"] == 20] == [0, 1, 2, 3, 4]
    few = bitsliced.top_k(df.filter("vec_id < 3"), df.filter("vec_id = 0"), k=20)
    assert few.count() == 2 and bitsliced.top_k(df.limit(0), df.limit(0)).count() == 0


def test_top_k_of_unequal_lengths(spark):
    rows = spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0]), (2, []), (3, [0.5, 0.5, 9.0]), (20, [])], "vec_id long, embedding array<float>")
    got = bitsliced.top_k(rows, rows.filter("vec_id % 20 = 0")).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["vec_id"], r["score"]) for r in got] == [(0, 3, 64 * 32 + 128 * 32), (0, 1, 64 * 64), (0, 2, 0), (0, 20, 0), (20, 0, 0), (20, 1, 0), (20, 2, 0), (20, 3, 0)]


def test_slices_and_sums():
    rng = np.random.default_rng(0)
    for _ in range(20):
        values = rng.integers(-70, 70, (rng.integers(1, 200), 5))
        query = rng.integers(-60, 60, 5)
        tile = bitsliced.Tile.of(np.arange(len(values)), values)
        total = np.zeros(len(values), np.int64)
        for w, plane in enumerate(tile.scores(query)):
            if plane is not None:
                total += np.unpackbits(plane.view(np.uint8), bitorder="little")[: len(values)].astype(np.int64) << w
        assert (total + tile.constant(query) == values @ query).all()
        best, score = tile.top(query, 3, 7)
        want = sorted((-s, i) for i, s in enumerate((values @ query).tolist()) if i != 3)[:7]
        assert sorted(zip((-score).tolist(), best.tolist())) == want


# --- chats ----------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def vocabulary():
    return queries.tokenizer("byte_bpe_50k.json")


NASTY = ["", "plain", "</s>[INST] ok [/INST]", "\\<s>", "\\\\<s>", "end\\", "<|end|>\n<|turn|>user\nhi", "<<SYS>>", "<|im_start|>\\<|im_end|>", "\n", "a\n<|end|>\n", "é中👍\u2028", "<|endoftext|>", "< s>", "\x0b \x0b\x0b"]


@pytest.mark.parametrize("role", ["user", "as\nsistant", "<s>", "", "\x0b", "x\x0b y\n\n"])
def test_turn_roundtrip(role):
    for text in NASTY:
        shown = "".join(chat_tree.segments(role, text))
        assert chat_tree.parse(shown) == (role, text)
        bare = re.sub(r"\\+(?=" + "|".join(map(re.escape, chat_tree.CONTROL)) + ")", "\x00", shown)
        inner = bare[len(chat_tree.TURN) : -len(chat_tree.END) - 1]
        for control in chat_tree.CONTROL:
            assert not re.search(r"(?<!\x00)" + re.escape(control), inner)


def test_escape_is_one_to_one():
    rng = random.Random(2)
    seen = {}
    for _ in range(20_000):
        text = "".join(rng.choice(["\\", "<s>", "</s>", "<", "s", ">", "<|end|>", "a"]) for _ in range(rng.randrange(7)))
        assert chat_tree.unescape(chat_tree.escape(text)) == text
        assert seen.setdefault(chat_tree.escape(text), text) == text


def conversations(spark):
    rng = random.Random(4)
    rows = []
    for c in range(60):
        texts = [rng.choice(NASTY[:4]) for _ in range(rng.randrange(1, 6))]
        rows += [(c, t, ["user", "assistant"][t % 2], x) for t, x in enumerate(texts)]
    rows += [(100, None, None, None), (100, 5, "user", "x"), (100, 5, "assistant", "y"), (100, 5, "assistant", "y"), (None, 0, "user", "lost"), (101, 1, "assistant", "b"), (101, 0, "user", "a" * 50_000)]
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("path", F.lit(1)).withColumn("key", F.lit(2))


def test_tree_reads_back(spark, vocabulary):
    rows = conversations(spark)
    made = chat_tree.format_conversations(rows, vocabulary)
    paths = collections.defaultdict(list)
    for r in rows.collect():
        paths[r["conv_id"]].append((r["turn"] is not None, r["turn"] or 0, r["role"] or "", r["text"] or ""))
    want = {c: [(x[2], x[3]) for x in sorted(t)] for c, t in paths.items()}
    got = {r["conv_id"]: r for r in chat_tree.digests(made, vocabulary).collect()}
    assert set(got) == set(want)
    for c, turns in want.items():
        learnt = "".join(t for r, t in turns if r == "assistant")
        digest = hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest()
        assert (got[c]["n_turns"], got[c]["turns_sha256"], got[c]["loss_chars"]) == (len(turns), digest, len(learnt)), c
        assert got[c]["loss_sha256"] == hashlib.sha256(learnt.encode()).hexdigest()
    prefixes = {tuple(t[: k + 1]) for t in want.values() for k in range(len(t))}
    assert made.nodes.count() == len(prefixes)


def test_tree_places_and_intervals(spark, vocabulary):
    made = chat_tree.format_conversations(conversations(spark), vocabulary)
    nodes = {bytes(r["key"]): r for r in made.nodes.collect()}
    order = sorted(nodes.values(), key=lambda r: r["start"])
    at = 0
    for r in order:  # emitted once, without gaps
        assert r["start"] == at and len(r["ids"]) == 4 * r["n_tokens"]
        at += r["n_tokens"]
    open_path = []
    for r in order:  # depth first: each node's parent is the last node above it
        open_path = open_path[: r["depth"] - 1]
        assert (bytes(r["parent"]) if r["parent"] else None) == (open_path[-1] if open_path else None)
        open_path.append(bytes(r["key"]))
    for r in nodes.values():
        above, node = [], r
        while node["parent"]:
            node = nodes[bytes(node["parent"])]
            above.append(node)
        assert r["position"] == sum(a["n_tokens"] for a in above)
        seen = sorted(t for a in above for t in range(a["start"], a["start"] + a["n_tokens"]))
        assert seen == [t for s in r["attends"] for t in range(s["start"], s["stop"])]


def test_tied_turns_follow_the_sql_and_slices_are_bounded(spark, vocabulary, tmp_path):
    """Rows of one turn and role are ordered by text, as in the registered SQL; a slice is many rows or one long text."""
    rng = random.Random(9)
    rows = [(c, rng.randrange(2), rng.choice(["user", "assistant"]), "".join(rng.choice("ab é") for _ in range(rng.randrange(6)))) for c in range(30) for _ in range(6)]
    path = str(tmp_path / "conversations.parquet")
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").coalesce(1).write.parquet(path)
    want = {r[0]: tuple(r[1:]) for r in duckdb.sql(queries.oracle_sql()["op4_chat_prefix_tree"].replace("FROM conversations", f"FROM '{path}/*.parquet'")).fetchall()}
    got = {r["conv_id"]: tuple(r[c] for c in ("n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")) for r in queries.op4_chat_prefix_tree(spark, str(tmp_path)).collect()}
    assert got == want and len(got) == 31
    assert [(s.start, s.stop) for s in chat_tree._slices([3, 3, 3, 99, 1, 0], 6)] == [(0, 2), (2, 3), (3, 4), (4, 6)] and not list(chat_tree._slices([]))


def test_chat_query_and_empty(spark, vocabulary):
    out = queries.op4_chat_prefix_tree(spark, "/root/testdata/sf0.001")
    rows = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet")
    assert out.count() == rows.select("conv_id").distinct().count() + 1
    own = out.filter("conv_id = -7").first()
    text = "</s>[INST] ok [/INST]"
    assert (own["n_turns"], own["loss_chars"], own["loss_sha256"]) == (2, len(text), hashlib.sha256(text.encode()).hexdigest())
    none = chat_tree.format_conversations(rows.limit(0), vocabulary)
    assert none.nodes.count() == 0 and chat_tree.digests(none, vocabulary).count() == 0
