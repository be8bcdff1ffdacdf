"""Similarity of two titles as numbers (B-01, B-02, B-17)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from keyfuse.functions import text
from keyfuse.operators import blocking

NAMES = (
    "jaccard", "overlap", "dice", "cosine", "grams", "edit", "exact", "first_same", "same_1", "same_2", "same_3", "same_4", "mixed_same", "length_gap",
)


def _grams(title: Column) -> Column:
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(title) - 2, F.lit(1))), lambda i: F.substring(title, i, 3)))


def _share(a: Column, b: Column) -> Column:
    return F.when(b > 0, a / b).otherwise(F.lit(0.0))


def pair_features(pairs: DataFrame, n: int | None = 4, **options) -> DataFrame:
    """Pairs with both titles -> the columns of ``NAMES``, each in [0, 1]."""
    rows = pairs.withColumn("_a", blocking.words(F.col("left_title"), n, **options)).withColumn("_b", blocking.words(F.col("right_title"), n, **options))
    rows = rows.withColumn("_ta", F.array_join("_a", " ")).withColumn("_tb", F.array_join("_b", " "))
    rows = rows.withColumn("_sa", F.array_distinct("_a")).withColumn("_sb", F.array_distinct("_b")).withColumn("_ga", _grams(F.col("_ta"))).withColumn("_gb", _grams(F.col("_tb")))
    both, x, y = F.size(F.array_intersect("_sa", "_sb")), F.size("_sa"), F.size("_sb")
    gboth = F.size(F.array_intersect("_ga", "_gb"))
    longest = F.greatest(F.length("_ta"), F.length("_tb"))
    mixed = lambda c: F.get(F.filter(c, text.is_mixed), F.lit(0))
    same = lambda c: F.coalesce(c, F.lit(False)).cast("double")
    made = {
        "jaccard": _share(both, x + y - both), "overlap": _share(both, F.least(x, y)), "dice": _share(2 * both, x + y), "cosine": _share(both, F.sqrt(x * y)),
        "grams": _share(gboth, F.size("_ga") + F.size("_gb") - gboth), "edit": F.when(longest > 0, 1 - F.levenshtein("_ta", "_tb") / longest).otherwise(F.lit(1.0)),
        "exact": same(F.col("_ta") == F.col("_tb")), "first_same": same(F.get("_a", F.lit(0)) == F.get("_b", F.lit(0))),
        **{f"same_{k + 1}": same(F.get("_a", F.lit(k)) == F.get("_b", F.lit(k))) for k in range(4)},
        "mixed_same": same(mixed(F.col("_a")) == mixed(F.col("_b"))), "length_gap": _share(F.abs(F.size("_a") - F.size("_b")), F.greatest(F.size("_a"), F.size("_b"))),
    }
    return rows.withColumns(made).drop("_a", "_b", "_ta", "_tb", "_sa", "_sb", "_ga", "_gb")


def jaro_winkler(a: str, b: str) -> float:
    """Similarity of two short strings by matching characters within a window, with credit for a common start."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach, used, hits = max(max(len(a), len(b)) // 2 - 1, 0), set(), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if j not in used and b[j] == c:
                used.add(j)
                hits.append(c)
                break
    if not hits:
        return 0.0
    other = [b[j] for j in sorted(used)]
    m, swaps = len(hits), sum(x != y for x, y in zip(hits, other)) / 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    start = next((k for k in range(min(4, len(a), len(b))) if a[k] != b[k]), min(4, len(a), len(b)))
    return jaro + start * 0.1 * (1 - jaro)


@F.pandas_udf(DoubleType())
def jaro_winkler_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([jaro_winkler(x or "", y or "") for x, y in zip(a, b)])


@F.pandas_udf(DoubleType())
def monge_elkan_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Mean over the words of a of the best match among the words of b."""

    def one(x: str, y: str) -> float:
        left, right = (x or "").split(), (y or "").split()
        return sum(max(jaro_winkler(p, q) for q in right) for p in left) / len(left) if left and right else 0.0

    return pd.Series([one(x, y) for x, y in zip(a, b)])


def extra_features(pairs: DataFrame) -> DataFrame:
    """Two measures that need Python; Arrow batches, and only when asked for (B-02)."""
    return pairs.withColumn("jaro_winkler", jaro_winkler_udf("left_title", "right_title")).withColumn("monge_elkan", monge_elkan_udf("left_title", "right_title"))


def cosine_pairs(vectors: DataFrame, at_least: float, id_col: str = "vec_id", vector_col: str = "embedding", group: str | None = None) -> DataFrame:
    """Pairs of a small table (or within ``group``) whose cosine reaches ``at_least`` (B-17)."""
    double = F.transform(vector_col, lambda x: x.cast("double"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    rows = vectors.select(F.col(id_col).alias("id"), *([F.col(group).alias("g")] if group else [F.lit(0).alias("g")]), double.alias("v"))
    rows = rows.withColumn("norm", F.sqrt(dot(F.col("v"), F.col("v"))))
    left, right = (rows.select(F.col("id").alias(f"{s}_id"), "g", F.col("v").alias(f"{s}_v"), F.col("norm").alias(f"{s}_n")) for s in ("left", "right"))
    cosine = dot(F.col("left_v"), F.col("right_v")) / F.nullif(F.col("left_n") * F.col("right_n"), F.lit(0.0))
    return left.join(right, "g").filter("left_id < right_id").select("left_id", "right_id", F.round(cosine, 6).alias("cosine")).filter(F.col("cosine") >= at_least)


def _tile_pairs(vectors: DataFrame, met, id_col: str, vector_col: str, block_rows: int) -> DataFrame:
    """Pairs ``(left_id, right_id, cosine)`` that ``met`` yields: vectors are dealt into blocks, each pair of blocks is one tile and each pair of vectors lies in one tile.

    ``met(unit, a, b)`` gets the unit vectors of a tile and the rows of either block; it yields ``(rows, rows, cosines)``.
    Vectors without an id or a length take no part, nor do those with a component that is null or not finite.
    """
    import numpy as np
    import pyarrow as pa

    def solve(table: pa.Table) -> pa.Table:
        key, ids = table["block"].to_numpy(), table["id"].to_numpy()
        v = table["v"].combine_chunks().flatten().to_numpy().astype(np.float64).reshape(len(ids), -1)
        v /= np.abs(v).max(axis=1, keepdims=True)  # a square of a large or small number has no double
        unit = v / np.sqrt((v * v).sum(axis=1, keepdims=True))
        x, y = table["x"][0].as_py(), table["y"][0].as_py()
        found = [(ids[:0], ids[:0], unit[:0, 0])]
        for i, j, cosine in met(unit, np.flatnonzero(key == x), np.flatnonzero(key == y)):
            left, right = ids[i], ids[j]
            near = left < right if x == y else left != right
            found.append((np.minimum(left, right)[near], np.maximum(left, right)[near], cosine[near]))
        left, right, cosine = (np.concatenate(c) for c in zip(*found))
        return pa.table({"left_id": left, "right_id": right, "cosine": np.round(cosine, 6)})

    double = F.transform(vector_col, lambda x: x.cast("double"))
    finite = F.forall("v", lambda x: F.coalesce(F.abs(x) < float("inf"), F.lit(False)))  # NaN is above all others
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), double.alias("v")).filter(F.col("id").isNotNull() & finite & F.exists("v", lambda x: x != 0))
    blocks = max(1, -(-vectors.count() // block_rows))
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    others = F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda k: F.struct(F.least("block", k).alias("x"), F.greatest("block", k).alias("y")))
    tiles = rows.select("id", "v", "block", F.explode(others).alias("t")).select("t.x", "t.y", "id", "v", "block")
    return tiles.groupBy("x", "y").applyInArrow(solve, "left_id long, right_id long, cosine double")


def _products(unit, a, b, above: float):
    """``(rows of a, rows of b, cosines)`` of the pairs whose cosine is above."""
    import numpy as np

    for at in range(0, len(a), 512):
        part = a[at : at + 512]
        cosine = unit[part] @ unit[b].T
        i, j = np.nonzero(cosine > above)
        yield part[i], b[j], cosine[i, j]


def cosine_tiles(vectors: DataFrame, at_least: float, id_col: str = "vec_id", vector_col: str = "embedding", block_rows: int = 8192) -> DataFrame:
    """All pairs whose cosine reaches ``at_least``, exactly, in tiles of two blocks. Vectors without an id or a length take no part."""
    import numpy as np

    def met(unit, a, b):
        for i, j, cosine in _products(unit, a, b, at_least - 1e-6):
            reached = np.round(cosine, 6) >= at_least
            yield i[reached], j[reached], cosine[reached]

    return _tile_pairs(vectors, met, id_col, vector_col, block_rows).select("left_id", "right_id")


def projections(size: int, tables: int, seed: int = 1):
    """One random unit vector of ``size`` components for each hash table, as columns."""
    import numpy as np

    made = np.random.default_rng(seed).standard_normal((size, tables))
    return made / np.sqrt((made * made).sum(axis=0))


def cosine_lsh(vectors: DataFrame, within: float, id_col: str = "vec_id", vector_col: str = "embedding", tables: int = 6, width: float = 1.0, block_rows: int = 8192) -> DataFrame:
    """Approximate pairs: unit vectors closer than a Euclidean distance that share a bucket of a random projection in at least one table.

    The buckets of all tables are a vector's cell. Inside a tile each cell meets
    only cells that agree with it in some table, in one product; so a pair that
    shares several buckets is compared once, and no candidate becomes a row.
    """
    import numpy as np

    def met(unit, a, b):
        bucket = np.floor(unit @ projections(unit.shape[1], tables) / width).astype(np.int64)
        cells, mine = np.unique(bucket[a], axis=0, return_inverse=True)
        others, theirs = np.unique(bucket[b], axis=0, return_inverse=True)
        order = np.argsort(mine.ravel(), kind="stable")
        for cell, rows in zip(cells, np.split(order, np.cumsum(np.bincount(mine.ravel()))[:-1])):
            agree = (others == cell).any(axis=1)
            yield from _products(unit, a[rows], b[agree[theirs.ravel()]], 1 - within * within / 2)

    return _tile_pairs(vectors, met, id_col, vector_col, block_rows)
