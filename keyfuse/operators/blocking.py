"""Token blocking and candidate pairs (K-01..K-10)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.functions import text
from keyfuse.operators import lexicon as lx
from keyfuse.plans.workspace import materialize


def cartesian_size(df: DataFrame) -> DataFrame:
    """n, n squared and the distinct pairs; counted, never built."""
    n = F.count("*")
    return df.agg(n.alias("n"), (n * n).alias("ordered"), F.expr("count(*) * (count(*) - 1) div 2").alias("pairs"))


def all_pairs(df: DataFrame, most: int = 20_000) -> DataFrame:
    """Every pair, for brute-force checks of small inputs only; one of more than ``most`` rows is refused."""
    if df.limit(most + 1).count() > most:
        raise ValueError(f"all pairs of more than {most} rows")
    ids = df.select("spec_id")
    return ids.withColumnRenamed("spec_id", "left_id").crossJoin(ids.withColumnRenamed("spec_id", "right_id")).filter("left_id < right_id")


def words(title: Column, n: int | None = 4, useless: list[str] = (), aliases: dict[str, str] | None = None, cleaned: bool = False) -> Column:
    """The first n words of a lower-cased title, without useless words, aliases replaced."""
    found = text.tokens(text.clean_title(title)) if cleaned else text.raw_words(title)
    return text.first_n(lx.apply_aliases(text.drop_useless(found, list(useless)), aliases or {}), n)


def with_words(df: DataFrame, **options) -> DataFrame:
    """``(spec_id, words)``: distinct, sorted, which makes the least common word cheap."""
    return df.select("spec_id", F.array_sort(F.array_distinct(words(F.col("title"), **options))).alias("words"))


def token_blocks(df: DataFrame, **options) -> DataFrame:
    """``(token, spec_id)``: one row for each distinct word kept."""
    return with_words(df, **options).select(F.explode("words").alias("token"), "spec_id")


def block_stats(blocks: DataFrame) -> DataFrame:
    return blocks.groupBy("token").agg(F.count("*").alias("size")).withColumn("comparisons", F.expr("size * (size - 1) div 2"))


def summary(stats: DataFrame) -> DataFrame:
    """Blocks, blocks of two or more, candidates counted in each block they share (K-06a), largest block."""
    return stats.agg(
        F.count("*").alias("blocks"), F.count_if(F.col("size") > 1).alias("shared_blocks"), F.coalesce(F.sum("comparisons"), F.lit(0)).alias("comparisons"), F.coalesce(F.max("size"), F.lit(0)).alias("largest"),
    )


def purge(blocks: DataFrame, max_size: int) -> DataFrame:
    """Without blocks of more than ``max_size`` specs: fewer comparisons at the price of recall (off unless asked for)."""
    large = blocks.groupBy("token").count().filter(F.col("count") > max_size).select("token")
    return blocks.join(large, "token", "left_anti")


def candidate_count(df: DataFrame, n: int = 4, **options) -> DataFrame:
    """How many pairs :func:`candidates` gives, as one row ``candidates``, without a pair.

    Pairs that share a word are counted by inclusion and exclusion: those that
    hold a set of words count for it, with a plus for an odd number of words and
    a minus for an even one. Each spec has at most 2^n - 1 such sets, so n is
    bounded; equal word lists are counted first.
    """
    if not 0 < n <= 10:
        raise ValueError("counting needs 1 to 10 words a title")
    alike = with_words(df, n=n, **options).filter("size(words) > 0").groupBy("words").agg(F.count("*").alias("n"))
    masks = "transform(sequence(1, shiftleft(1, size(words)) - 1), m -> filter(words, (w, i) -> (shiftright(m, i) & 1) = 1))"
    held = alike.select(F.explode(F.expr(masks)).alias("held"), "n").groupBy("held").agg(F.sum("n").alias("n"))
    signed = F.when(F.size("held") % 2 == 1, F.expr("n * (n - 1) div 2")).otherwise(-F.expr("n * (n - 1) div 2"))
    return held.agg(F.coalesce(F.sum(signed), F.lit(0)).cast("long").alias("candidates"))


BLOCK_PART = 2048  # a block of more specs is dealt into parts, and each two parts meet in a tile of their own


def _tiled(each: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows ``(token, spec_id, ...)`` as the left and the right sides of tiles ``(token, x, y)``: each two rows of a block lie in one tile, as left and right if x < y, both ways round if x = y."""
    sizes = materialize(each.groupBy("token").count().filter(F.col("count") > BLOCK_PART), "large-blocks")
    dealt = each.join(sizes, "token", "left").withColumn("parts", F.ceil(F.coalesce("count", F.lit(1)) / F.lit(float(BLOCK_PART))).cast("int")).drop("count")
    dealt = dealt.withColumn("part", F.pmod(F.xxhash64("spec_id"), "parts").cast("int"))
    left = dealt.withColumn("x", F.col("part")).withColumn("y", F.explode(F.sequence("part", F.col("parts") - 1)))
    right = dealt.withColumn("y", F.col("part")).withColumn("x", F.explode(F.sequence(F.lit(0), "part")))
    parts = max(int(each.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * each.sparkSession.sparkContext.defaultParallelism)  # a short input makes a long output
    return tuple(side.drop("parts", "part").repartition(parts, "token", "x", "y") for side in (left, right))


def candidates(df: DataFrame, max_size: int | None = None, **options) -> DataFrame:
    """Pairs that share a word, each once.

    A pair meets in every block it shares; it is kept only in that of the two
    specs' least common word, so no shuffle is spent on removing repeats: words
    before the block's own must not meet. Large blocks are dealt into tiles. With
    purged blocks the least common word may be gone, and a distinct follows.
    """
    each = with_words(df.filter("spec_id is not null"), **options).select(F.posexplode("words").alias("at", "token"), "spec_id", "words")
    if max_size is not None:
        each = purge(each.select("token", "spec_id"), max_size)
        left, right = each.withColumnRenamed("spec_id", "left_id"), each.withColumnRenamed("spec_id", "right_id")
        return left.join(right, "token").filter("left_id < right_id").select("left_id", "right_id").distinct()
    n = options.get("n", 4)
    before = F.slice("words", 1, F.col("at"))
    if n is not None and n <= 8:  # a column for each word before
        held = [F.get(before, F.lit(k)).alias(f"w{k}") for k in range(n - 1)]
        least = [F.coalesce(F.col(f"left_w{i}") != F.col(f"right_w{j}"), F.lit(True)) for i in range(n - 1) for j in range(n - 1)]
    else:
        held = [before.alias("w")]
        least = [~F.arrays_overlap("left_w", "right_w")]
    left, right = _tiled(each.select("token", "spec_id", *held))
    left, right = (t.withColumnsRenamed({c: f"{side}_{c}" for c in t.columns if c not in ("token", "x", "y")}) for t, side in ((left, "left"), (right, "right")))
    met = left.join(right, ["token", "x", "y"]).filter((F.col("x") < F.col("y")) | (F.col("left_spec_id") < F.col("right_spec_id")))
    for apart in least:
        met = met.filter(apart)
    return met.select(F.least("left_spec_id", "right_spec_id").alias("left_id"), F.greatest("left_spec_id", "right_spec_id").alias("right_id"))
