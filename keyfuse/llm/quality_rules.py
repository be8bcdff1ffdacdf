"""Quality rules by weak supervision, in DataFrame and SQL functions only.

Each rule votes good (1), bad (-1) or abstains (0) on a document, from counts
made in one narrow pass over its whole text. Votes are counted by pattern: at
most 3**len(RULES) rows whatever the corpus holds. Expectation-maximisation on
those counts estimates how often each rule is right on good and on bad
documents, and each document's posterior probability of being good replaces a
conjunction of hard limits. All rounds are one expression over the array of
patterns, so they cost one job; only the model (two numbers a rule and the
share of good documents) passes through the driver.

Kinds of bad documents differ, so each kind needs at least two rules that see
it: what two rules say together is what tells a kind of bad document from a
rule that errs. Estimates are free but for one constraint: a rule's good vote
is never more likely on a bad document than on a good one, nor its bad vote the
other way round. A rule may so become worthless, but the classes cannot swap.

Defined results: a null text is an empty one; texts without words have n_words
0 and fail the base limits. Repeated rows and rows without an id are judged
like any other, each for itself. On an empty table nothing is estimated and the
starting values stand.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.llm.columns import fresh
from keyfuse.plans.workspace import materialize

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
WINDOW = 5

#: name -> (condition of a bad vote, condition of a good vote), over the counts of :func:`counts`
RULES: dict[str, tuple[str, str]] = {
    "length": ("n_words < 15", "n_words >= 50"),
    "symbols": ("n_symbols * 10 > n_words", "n_symbols * 50 <= n_words"),
    "capitals": ("n_upper * 100 > word_chars * 40", "n_upper * 100 <= word_chars * 20"),
    "exclaims": ("n_exclaims * 10 > n_words", "n_exclaims * 100 <= n_words"),
    "repeats": ("n_repeat_words * 100 > n_words * 20", "n_repeat_words * 20 <= n_words"),
    "lines": ("n_dup_lines * 2 > n_lines", "n_dup_lines = 0 and n_lines >= 3"),
    "stops": ("n_stops * 60 < n_words and n_words >= 30", "n_stops * 40 >= n_words"),
    "plain_words": ("n_plain * 100 < word_chars * 90", "n_plain * 100 >= word_chars * 94"),
    "echoes": ("n_echoes * 10 > n_words", "n_echoes * 50 <= n_words"),
    "word_length": ("word_chars > n_words * 12 or word_chars < n_words * 2", "word_chars <= n_words * 8 and word_chars * 2 >= n_words * 5"),
}
LEAST = 1e-6  # probabilities stay this far from 0 and 1, so that every logarithm is finite
BASE_FAILED = "n_words < 10 or n_repeat_words * 100 > n_words * 20"


@dataclass(frozen=True)
class Model:
    """Share of good documents; for each rule P(votes good | good, votes) and P(votes bad | bad, votes)."""

    good: float = 0.8
    on_good: tuple[float, ...] = (0.99,) * len(RULES)
    on_bad: tuple[float, ...] = (0.25,) * len(RULES)


def _let(value: Column, body) -> Column:
    """``body`` of ``value``, which is evaluated once."""
    return F.transform(F.array(value), body)[0]


def _removed(text: Column, characters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, characters, ""))


def _repeat_words(words: Column) -> Column:
    """Words inside five-word windows that occur twice or more.

    Hashes of the windows show whether any may repeat; only then the windows
    themselves are sorted, and equal neighbours mark their five words.
    """
    n = F.size(words)

    def covered(starts: Column) -> Column:
        widths = F.transform(starts, lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get(starts, k + 1) - p, F.lit(WINDOW))))
        return F.aggregate(widths, F.lit(0), lambda a, x: a + x)

    def marked(grams: Column) -> Column:
        twice = F.filter(grams, lambda x, k: (F.get(grams, k - 1)["g"] == x["g"]) | (F.get(grams, k + 1)["g"] == x["g"]))
        return _let(F.array_sort(F.transform(twice, lambda x: x["i"])), covered)

    def exact(ws: Column) -> Column:
        grams = F.transform(F.sequence(F.lit(1), n - WINDOW + 1), lambda i: F.struct(F.array_join(F.slice(ws, i, WINDOW), " ").alias("g"), i.alias("i")))
        return _let(F.array_sort(grams), marked)

    def hashes(ws: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), n - WINDOW), lambda i: F.xxhash64(*[F.get(ws, i + k) for k in range(WINDOW)]))

    maybe = _let(words, lambda ws: _let(hashes(ws), lambda h: F.size(F.array_distinct(h)) < F.size(h)))
    return F.when(n <= WINDOW, F.lit(0)).when(maybe, _let(words, exact)).otherwise(F.lit(0))


def _echoes(words: Column) -> Column:
    """Words that equal the word before them."""
    return F.size(F.filter(words, lambda x, k: F.get(words, k - 1) == x))


def counts(docs: DataFrame, text_col: str = "text", out_col: str = "_q") -> DataFrame:
    """``docs`` with one struct column ``out_col`` of the counts that the rules use; narrow, no shuffle."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    trimmed = F.btrim(text, F.lit(SPACES))
    words = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, "[ \t-\r]+"))
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike("[^ \t-\r]"))
    made = F.struct(
        _let(words, lambda ws: F.struct(F.size(ws).cast("long").alias("n"), _repeat_words(ws).cast("long").alias("r"), _echoes(ws).cast("long").alias("e"))).alias("w"),
        (F.length(text) - _removed(text, SPACES)).cast("long").alias("word_chars"),
        _removed(text, SYMBOLS).cast("long").alias("n_symbols"),
        _let(lines, lambda ls: F.struct(F.size(ls).cast("long").alias("n"), (F.size(ls) - F.size(F.array_distinct(ls))).cast("long").alias("d"))).alias("l"),
        (F.length(text) - F.length(F.regexp_replace(text, "\\p{Lu}", ""))).cast("long").alias("n_upper"),
        F.length(F.regexp_replace(text, "[^\\p{L}\\p{M}\\p{N}]+", "")).cast("long").alias("n_plain"),
        _removed(text, "!").cast("long").alias("n_exclaims"),
        _removed(text, ".?!").cast("long").alias("n_stops"),
    )
    return docs.withColumn(out_col, made)


COUNTS = {
    "n_words": "_q.w.n", "word_chars": "_q.word_chars", "n_symbols": "_q.n_symbols", "n_dup_lines": "_q.l.d", "n_repeat_words": "_q.w.r",
    "n_lines": "_q.l.n", "n_upper": "_q.n_upper", "n_plain": "_q.n_plain", "n_echoes": "_q.w.e", "n_exclaims": "_q.n_exclaims", "n_stops": "_q.n_stops",
}


def _votes(condition_columns: dict[str, str]) -> list[Column]:
    def bound(text: str) -> str:
        return " ".join(condition_columns.get(t, t) for t in text.replace("(", " ( ").replace(")", " ) ").split())

    return [F.expr(f"case when {bound(bad)} then -1 when {bound(good)} then 1 else 0 end") for bad, good in RULES.values()]


def posterior(votes: list[Column], model: Model) -> Column:
    """P(good | votes): Bayes over the rules that voted, each independent given the class."""
    odds = F.lit(math.log(model.good / (1 - model.good)))
    for vote, a, b in zip(votes, model.on_good, model.on_bad):
        odds = odds + F.when(vote == 1, F.lit(math.log(a / (1 - b)))).when(vote == -1, F.lit(math.log((1 - a) / b))).otherwise(F.lit(0.0))
    return 1 / (1 + F.exp(-odds))


def estimate(patterns: DataFrame, rounds: int = 25) -> Model:
    """Expectation-maximisation over vote patterns ``(v array of votes, n)``, all rounds in one job; values are kept to ten decimals.

    The rows are at most 3**len(RULES), so they fit into one array. Additive
    smoothing of one document keeps estimates of rules that hardly vote mild.
    """
    start, zeros = Model(), f"array_repeat(0D, {len(RULES)})"
    listed = patterns.agg(F.array_sort(F.collect_list(F.struct("v", F.col("n").cast("double").alias("n")))).alias("all"))

    def doubles(values) -> str:
        return f"array({', '.join(f'{x!r}D' for x in values)})"

    def bounded(value: str) -> str:
        return f"least({1 - LEAST!r}D, greatest({LEAST!r}D, round({value}, 10)))"

    odds = "aggregate(zip_with(x.v, w.w, (v, u) -> case v when 1 then u.up when -1 then u.down else 0D end), w.prior, (s, t) -> s + t)"
    rated = f"transform(all, x -> named_struct('v', x.v, 'n', x.n, 'p', x.n / (1 + exp(-({odds})))))"
    add = {"gg": "v = 1, r.p", "g": "v <> 0, r.p", "bb": "v = -1, r.n - r.p", "b": "v <> 0, r.n - r.p"}
    grown = ", ".join(f"'{k}', zip_with(s.{k}, r.v, (t, v) -> t + if({what}, 0D))" for k, what in add.items())
    empty = ", ".join(f"'{k}', {zeros}" for k in add)
    sums = f"aggregate({rated}, named_struct('p', 0D, 'n', 0D, {empty}), (s, r) -> named_struct('p', s.p + r.p, 'n', s.n + r.n, {grown}))"
    share = {k: f"zip_with(s.{a}, s.{k}, (x, y) -> {bounded('(x + 1) / (y + 2)')})" for k, a in (("g", "gg"), ("b", "bb"))}
    oriented = f"transform(array(named_struct('p', {bounded('(s.p + 1) / (s.n + 2)')}, 'a', {share['g']}, 'b', {share['b']})), e -> named_struct('good', e.p, 'a', e.a, 'b', zip_with(e.a, e.b, (x, y) -> greatest(y, round(1 - x, 10)))))[0]"
    weights = "named_struct('prior', ln(m.good / (1 - m.good)), 'w', zip_with(m.a, m.b, (x, y) -> named_struct('up', ln(x / (1 - y)), 'down', ln((1 - x) / y))))"
    step = f"transform(array({weights}), w -> transform(array({sums}), s -> {oriented})[0])[0]"
    first = f"named_struct('good', {start.good!r}D, 'a', {doubles(start.on_good)}, 'b', {doubles(start.on_bad)})"
    row = listed.select("all", F.expr(f"if(size(all) = 0, {first}, aggregate(sequence(1, {rounds}), {first}, (m, turn) -> {step}))").alias("m")).first()["m"]
    return Model(row["good"], tuple(row["a"]), tuple(row["b"]))


def _fit(counted: DataFrame, rounds: int) -> Model:
    votes = F.array(*_votes(COUNTS))
    return estimate(materialize(counted.groupBy(votes.alias("v")).agg(F.count("*").alias("n")), "vote-patterns"), rounds)


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_from: float = 0.5, rounds: int = 25) -> DataFrame:
    """One row per document: its counts, votes, posterior, base_failed and kept."""
    counted = materialize(counts(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")), "_text").select("_id", "_q"), "quality-counts")
    model = _fit(counted, rounds)
    votes = _votes(COUNTS)
    base, good = F.expr(_bind(BASE_FAILED)), posterior(votes, model)
    return counted.select(
        F.col("_id").alias(id_col), *[F.expr(v).alias(k) for k, v in COUNTS.items()], *[v.alias(f"vote_{k}") for k, v in zip(RULES, votes)],
        F.round(good, 6).alias("posterior"), base.alias("base_failed"), (~base & (good >= keep_from)).alias("kept"),
    )


def _bind(text: str, where: dict[str, str] = COUNTS) -> str:
    return " ".join(where.get(t, t) for t in text.split())


def keep_good(docs: DataFrame, text_col: str = "text", keep_from: float = 0.5, rounds: int = 25) -> DataFrame:
    """The rows of ``docs`` that pass, with their own columns. Texts and counts are written once and read for both passes."""
    name = fresh(docs, "_q")
    counted = materialize(counts(docs, text_col, name), "quality-documents")
    model = _fit(counted.select(F.col(name).alias("_q")), rounds)
    where = {k: v.replace("_q.", f"`{name}`.", 1) for k, v in COUNTS.items()}
    passes = ~F.expr(_bind(BASE_FAILED, where)) & (posterior(_votes(where), model) >= keep_from)
    return counted.filter(passes).drop(name)
