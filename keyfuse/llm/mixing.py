"""Mixing sources to target weights by iterative proportional fitting, in DataFrame and SQL functions only.

Documents fall into cells of (source, language, topic). One aggregation makes
the cell table of token counts; everything iterative happens there, and its
rows are combinations of labels, not documents. Each round rakes the weights
to the source, language and topic marginals in turn. Few cells are raked in one
expression over an array of them, all rounds in one job; many take one written
table a round, joins whose strategy the measured size of the marginals decides,
and one number read back, by how much a marginal was off. A document's probability
is its cell's raked share over its share of the corpus, scaled so that the
expected number of tokens meets the budget and no probability exceeds one; a
hash of the id decides, so a rerun samples the same documents.

Defined results: null labels are a category of their own. A null or empty text
has no tokens, weighs nothing in the raking and takes its cell's probability.
Rows sharing an id are kept or left together; rows with a null id hash as one
id. A cell without tokens, or whose targets are zero, has probability zero. An
empty table gives no rows. Targets that cells without tokens make impossible
to meet together do not stop the operator: after ``max_rounds`` it warns and
tells the largest gap left, which ``mix.gap`` holds in any case.
"""

from __future__ import annotations

import warnings

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.llm.columns import fresh
from keyfuse.plans.workspace import materialize

SPACES = " \t\n\x0b\x0c\r"
KEYS = ("source", "lang", "topic")
AT_ONCE_CELLS, AT_ONCE_STEPS = 4096, 1 << 18  # cells that one array holds, and steps of a round (cells by categories), up to which all rounds are one expression


def token_count(text: Column) -> Column:
    """Words of the whole text, as a stand-in for tokens that needs no tokenizer."""
    return F.coalesce(F.regexp_count(text, F.lit("[^ \t-\r]+")), F.lit(0)).cast("long")


def topic_of(text: Column) -> Column:
    """A coarse topic from the text's form, for corpora without topic labels: its digits, its line structure and its length."""
    size = F.length(text)
    digits = size - F.length(F.translate(text, "0123456789", ""))
    breaks = size - F.length(F.translate(text, "\n", ""))
    return (
        F.when(text.isNull() | (size == 0), "empty")
        .when(digits * 50 > size, "records")
        .when(breaks * 100 > size, "listing")
        .when(size < 1000, "note")
        .when(size < 6000, "article")
        .otherwise("longform")
    )


def tempered(cells: DataFrame, key: str, exponent: float) -> DataFrame:
    """Target shares of ``key`` in proportion to tokens**exponent: 1 keeps the corpus, 0 makes categories equal."""
    sums = cells.groupBy(key).agg(F.sum("tokens").alias("t"))
    raw = sums.select(key, F.when(F.col("t") > 0, F.pow(F.col("t").cast("double"), F.lit(exponent))).otherwise(F.lit(0.0)).alias("raw"))
    return raw.crossJoin(raw.agg(F.sum("raw").alias("all"))).select(key, F.when(F.col("all") > 0, F.col("raw") / F.col("all")).otherwise(F.lit(0.0)).alias("target"))


def _warn(gap: float, rounds: int) -> None:
    warnings.warn(f"marginals still change by {gap:.3g} after {rounds} rounds: these targets cannot all be met", RuntimeWarning, stacklevel=3)


def _raked_at_once(state: DataFrame, keys: list[str], tolerance: float, max_rounds: int) -> DataFrame:
    """What the rounds of :func:`rake` make of cells with targets and first weights: one row holds all cells, and one expression goes through the rounds."""

    def let(name: str, value: str, body: str) -> str:
        return f"transform(array({value}), {name} -> {body})[0]"

    def sums(j: int, weights: str) -> str:
        """By category of the j-th key."""
        return f"aggregate(zip_with(b.at{j}, {weights}, (k, v) -> named_struct('k', k, 'v', v)), array_repeat(0D, size(b.t{j})), (s, c) -> transform(s, (t, i) -> if(i = c.k, t + c.v, t)))"

    def shared(j: int) -> str:
        """Targets of the categories that have tokens, scaled up to one."""
        held = f"aggregate(zip_with({sums(j, 'b.w')}, b.t{j}, (s, t) -> if(s > 0, t, 0D)), 0D, (a, t) -> a + t)"
        return let("a", held, f"transform(b.t{j}, t -> t / nullif(a, 0D))")

    def turn(j: int, then: str) -> str:
        """Weights and gap ``m`` after raking to the j-th key, for what comes after."""
        factors = f"zip_with(s, g.t{j}, (x, t) -> if(x > 0, t / x, 0D))"
        off = f"array_max(zip_with(s, g.t{j}, (x, t) -> if(x > 0, abs(x - t), 0D)))"
        made = f"named_struct('w', {let('f', factors, f'zip_with(b.at{j}, m.w, (k, v) -> v * f[k])')}, 'gap', greatest(m.gap, {off}))"
        return let("m", let("s", sums(j, "m.w"), made), then)

    # labels of a key, each once, as structs: a null is one of them
    labels = [f"array_sort(array_distinct(transform(cells, x -> named_struct('k', x.`{key}`))))" for key in keys]
    at = [let("l", labels[j], f"transform(cells, x -> cast(array_position(l, named_struct('k', x.`{key}`)) - 1 as int))") for j, key in enumerate(keys)]
    wanted = [f"transform({labels[j]}, l -> filter(cells, x -> x.`{key}` <=> l.k)[0].`t_{key}`)" for j, key in enumerate(keys)]
    base = "named_struct('w', transform(cells, x -> x.weight), " + ", ".join(f"'at{j}', {at[j]}, 't{j}', {wanted[j]}" for j in range(len(keys))) + ")"
    goals = "named_struct(" + ", ".join(f"'t{j}', {shared(j)}" for j in range(len(keys))) + ")"
    turns = "m"
    for j in reversed(range(len(keys))):
        turns = turn(j, turns)
    one = let("m", "named_struct('w', m.w, 'gap', 0D)", turns)
    rounds = f"aggregate(sequence(1, {max_rounds}), named_struct('w', b.w, 'gap', double('Infinity')), (m, r) -> if(m.gap <= {tolerance!r}D, m, {one}))"
    raked = let("b", base, let("g", goals, rounds))
    kept = [c for c in state.columns if c != "weight" and c not in {f"t_{key}" for key in keys}]
    listed = state.agg(F.array_sort(F.collect_list(F.struct(*keys, *[c for c in state.columns if c not in keys]))).alias("cells"))
    rows = listed.select("cells", F.expr(f"if(size(cells) = 0, null, {raked})").alias("m")).select(F.expr("inline(arrays_zip(cells, m.w))"), F.col("m.gap").alias("gap"))
    return rows.select(*[F.col("cells")[c].alias(c) for c in kept], F.col("w").alias("weight"), "gap")


def rake(cells: DataFrame, targets: dict[str, DataFrame], tolerance: float = 1e-4, max_rounds: int = 50) -> DataFrame:
    """Cells ``(*keys, tokens)`` -> the same with ``weight``: shares that sum to one and meet every marginal in ``targets``; and ``gap``.

    A target for a category without tokens cannot be met and is left out; the
    others are scaled up to fill. Rounds end when no marginal was off by more
    than ``tolerance`` as it came to be raked; ``gap`` is what it was off by then.
    """
    state = cells
    for key, target in targets.items():
        state = state.join(target.select(F.col(key).alias("_k"), F.col("target").alias(f"t_{key}")), state[key].eqNullSafe(F.col("_k")), "left").drop("_k").fillna(0.0, [f"t_{key}"])
    met = F.lit(True)
    for key in targets:
        met = met & (F.col(f"t_{key}") > 0)
    state = state.withColumn("weight", F.when(met & (F.col("tokens") > 0), F.col("tokens").cast("double")).otherwise(F.lit(0.0)))
    size = cells.agg(F.count("*"), *[F.approx_count_distinct(F.struct(key)) for key in targets]).first()
    if targets and size[0] <= AT_ONCE_CELLS and size[0] * sum(size[1:]) <= AT_ONCE_STEPS:
        state = materialize(_raked_at_once(state, list(targets), tolerance, max_rounds), "raked")
        gap = (state.select("gap").first() or [0.0])[0]
        if gap > tolerance:
            _warn(gap, max_rounds)
        return state
    state = materialize(state, "cells")
    for key in targets:  # what the categories that have tokens are to share out among them
        held = state.filter("weight > 0").groupBy(key).agg(F.first(f"t_{key}").alias("t")).agg(F.sum("t").alias("_all"))
        state = state.crossJoin(F.broadcast(held)).withColumn(f"t_{key}", F.col(f"t_{key}") / F.col("_all")).drop("_all")
    state, gap = materialize(state, "targets-met"), 0.0
    for _ in range(max_rounds):
        state = state.withColumn("gap", F.lit(0.0))
        for key in targets:
            held = state.groupBy(F.col(key).alias("_k")).agg(F.sum("weight").alias("_s"))
            off = F.when(F.col("_s") > 0, F.abs(F.col("_s") - F.col(f"t_{key}"))).otherwise(F.lit(0.0))
            factor = F.when(F.col("_s") > 0, F.col(f"t_{key}") / F.col("_s")).otherwise(F.lit(0.0))
            joined = state.join(held, state[key].eqNullSafe(F.col("_k")))
            state = joined.withColumn("gap", F.greatest("gap", off)).withColumn("weight", F.col("weight") * factor).drop("_k", "_s")
        state = materialize(state, "raked")
        gap = state.agg(F.max("gap")).first()[0] or 0.0
        if gap <= tolerance:
            break
    else:
        _warn(gap, max_rounds)
    return state.drop(*[f"t_{k}" for k in targets]).withColumn("gap", F.lit(gap))


def calibrate(cells: DataFrame, budget: float) -> DataFrame:
    """Cells with ``tokens`` and ``weight`` -> plus ``probability`` = min(1, scale * weight / share), expected tokens = budget * all tokens.

    The scale follows from which cells are taken whole; with it more cells may
    be, so it is found again until none is added. Each step is one aggregation.
    """
    total = cells.agg(F.sum("tokens").alias("all")).first()["all"] or 0
    if not total:
        return cells.withColumn("probability", F.lit(0.0))
    ratio = F.when(F.col("tokens") > 0, F.col("weight") * F.lit(float(total)) / F.col("tokens")).otherwise(F.lit(0.0))
    rated = materialize(cells.withColumn("ratio", ratio), "ratios")
    scale, whole = 0.0, -1
    while True:
        full = F.col("ratio") * F.lit(scale) >= 1
        row = rated.agg(F.count_if(full).alias("n"), F.sum(F.when(full, F.col("tokens"))).alias("held"), F.sum(F.when(~full, F.col("weight"))).alias("open"), F.max(F.when(F.col("ratio") > 0, 1 / F.col("ratio"))).alias("most")).first()
        if row["n"] <= whole:
            break
        whole = row["n"]
        if not row["open"]:  # nothing is left to scale
            scale = max(scale, row["most"] or 0.0)
            break
        scale = max(scale, (budget * total - (row["held"] or 0)) / (total * row["open"]))
    return rated.withColumn("probability", F.least(F.lit(1.0), F.col("ratio") * F.lit(scale))).drop("ratio")


def chance(key: Column, seed: int = 7) -> Column:
    """A number in [0, 1) from the id: 52 bits of an MD5 digest."""
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(key.cast("string"), F.lit(""))).cast("binary"))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def mix(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: float = 0.5, exponents: tuple[float, float, float] = (0.5, 0.7, 0.5),
    targets: dict[str, DataFrame] | None = None, topic: Column | None = None, seed: int = 7,
) -> DataFrame:
    """The sampled rows of ``docs`` plus one struct column ``mix`` (topic, tokens, weight of the cell, probability, gap; replaced if there).

    ``targets`` maps source, lang and topic to frames (category, target share);
    without it they follow the corpus, flattened by ``exponents``.
    """
    docs = docs.drop("mix")
    named, taken = fresh(docs, "_topic"), fresh(docs, "_cell")
    marked = docs.withColumn(named, topic if topic is not None else topic_of(F.col(text_col)))
    cells = marked.groupBy("source", "lang", F.col(named).alias("topic")).agg(F.sum(token_count(F.col(text_col))).alias("tokens"), F.count("*").alias("documents"))
    cells = materialize(cells, "mix-cells")
    targets = targets or {k: materialize(tempered(cells, k, e), f"target-{k}") for k, e in zip(KEYS, exponents)}
    rated = calibrate(rake(cells, targets), budget)
    lookup = rated.select(F.struct("source", "lang", "topic", "weight", "probability", "gap").alias(taken))
    match = marked["source"].eqNullSafe(F.col(f"{taken}.source")) & marked["lang"].eqNullSafe(F.col(f"{taken}.lang")) & marked[named].eqNullSafe(F.col(f"{taken}.topic"))
    drawn = marked.join(lookup, match).filter(chance(F.col(id_col), seed) < F.col(f"{taken}.probability"))
    about = F.struct(F.col(named).alias("topic"), token_count(F.col(text_col)).alias("tokens"), F.col(f"{taken}.weight").alias("weight"), F.col(f"{taken}.probability").alias("probability"), F.col(f"{taken}.gap").alias("gap"))
    return drawn.withColumn("mix", about).select(*docs.columns, "mix")
