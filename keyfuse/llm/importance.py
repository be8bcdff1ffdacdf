"""Quality selection by importance resampling over hashed n-grams.

Two multinomial models over hashed word and word-pair buckets: one of target
documents, one of the raw corpus. A document's log importance is the sum of
log(target / raw) over its n-grams; adding Gumbel noise and taking the k
highest draws k documents without replacement in proportion to importance.

The raw model counts every document. The target model counts labelled ones, at
most ``max_labelled`` of them (a documented bound, taken in hash order), whose
ids are broadcast so that no text is shuffled. Either model is one number a
bucket. The k-th highest key is found by counting keys in ever finer bins, so
nothing is sorted globally and ties fall to the smaller id.

Defined results: a text without n-grams (null, empty, blanks) has log
importance 0. Rows that share an id share their noise; where they tie at the
boundary they stay together, so more than k rows may stay. Rows without an id
take part under one noise value. An empty table gives no rows; without target
documents the models agree and noise alone decides.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyfuse.plans.workspace import materialize

_words = re.compile(r"\w+|[^\w\s]+").findall
_hashes: dict[str, int] = {}


def ngrams(text: str | None, buckets: int) -> np.ndarray:
    """Bucket of each word (runs of letters and digits, or of other signs) and of each pair of neighbours."""
    global _hashes
    if not text:
        return np.zeros(0, np.int64)
    words = _words(text.lower())
    if len(_hashes) > 500_000:
        _hashes = {}
    for w in set(words).difference(_hashes):
        _hashes[w] = xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass"))
    single = np.fromiter(map(_hashes.__getitem__, words), np.uint64, len(words))
    pair = single[:-1] * np.uint64(0x9E3779B97F4A7C15) ^ (single[1:] >> np.uint64(7)) * np.uint64(0xC2B2AE3D27D4EB4F)
    mixed = np.concatenate((single, pair ^ pair >> np.uint64(29)))
    return (mixed % np.uint64(buckets)).astype(np.int64)


def bucket_counts(docs: DataFrame, buckets: int) -> DataFrame:
    """Rows ``(text, target flag)`` -> ``(bucket, raw, target)`` over all of them; one row a bucket and task before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(buckets, np.int64), np.zeros(buckets, np.int64)
        for batch in batches:
            flags = batch.column(1).to_pylist()
            for text, flag in zip(batch.column(0), flags):
                found = ngrams(text.as_py(), buckets)
                np.add.at(raw, found, 1)
                if flag:
                    np.add.at(target, found, 1)
        hit = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(hit.astype(np.int32)), pa.array(raw[hit]), pa.array(target[hit])], ["bucket", "raw", "target"])

    each = docs.mapInArrow(run, "bucket int, raw long, target long")
    return each.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))


def log_ratios(counts: DataFrame, buckets: int, smoothing: float = 5.0) -> np.ndarray:
    """log(target / raw) of each bucket. The target model is smoothed by the raw one, worth ``smoothing`` n-grams a bucket."""
    raw, target = np.zeros(buckets), np.zeros(buckets)
    for row in counts.collect():  # one number a bucket: bounded by `buckets`
        raw[row["bucket"]], target[row["bucket"]] = row["raw"], row["target"]
    if not raw.sum():
        return np.zeros(buckets)
    p = raw / raw.sum()
    q = (target + smoothing * buckets * p) / (target.sum() + smoothing * buckets)
    out = np.zeros(buckets)
    np.log(q / np.where(p > 0, p, 1), out=out, where=p > 0)
    return out


def score(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """Rows ``(id, text)`` -> ``(id, log_importance)``."""
    held = docs.sparkSession.sparkContext.broadcast(weights)  # `buckets` numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = held.value
        for batch in batches:
            sums = [float(w[ngrams(t.as_py(), len(w))].sum()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sums, pa.float64())], ["id", "log_importance"])

    return docs.mapInArrow(run, "id long, log_importance double")


def gumbel(key: Column, seed: int) -> Column:
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(key.cast("string"), F.lit(""))).cast("binary"))
    uniform = (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + 0.5) / float(1 << 52)
    return -F.log(-F.log(uniform))


def keep_highest(rows: DataFrame, key: str, id_col: str, k: int, bins: int = 4096, few: int = 5000) -> DataFrame:
    """The k rows with the highest ``key`` (a double), ties to the smaller id; rows alike in both stay together.

    Each round counts the rows of the open interval in equal bins and opens the
    bin that holds the k-th; the last ``few`` keys at most are looked at one by one.
    """
    if k <= 0:
        return rows.limit(0)
    edges = rows.agg(F.min(key).alias("a"), F.max(key).alias("b"), F.count("*").alias("n")).first()
    if edges["n"] <= k:
        return rows
    low, high, need = edges["a"], edges["b"], k
    while low < high:
        inside = rows.filter(F.col(key).between(low, high))
        width = (high - low) / bins
        if width == 0 or low + width == low:
            break
        at = F.least(F.lit(bins - 1), F.floor((F.col(key) - F.lit(low)) / F.lit(width)).cast("int")).alias("bin")
        counted = inside.groupBy(at).agg(F.count("*").alias("n"), F.min(key).alias("a"), F.max(key).alias("b"))
        for row in sorted(counted.collect(), key=lambda r: -r["bin"]):  # at most `bins` rows
            if row["n"] >= need:
                low, high, left = row["a"], row["b"], row["n"]
                break
            need -= row["n"]
        if left <= few:
            keys = sorted((r[0] for r in rows.filter(F.col(key).between(low, high)).select(key).collect()), reverse=True)  # at most `few`
            cut = keys[need - 1]
            need -= sum(x > cut for x in keys)
            low = high = cut
    tied = rows.filter(F.col(key) == low)
    limit = _smallest(tied, id_col, need)
    among = (F.col(key) == low) & (F.lit(True) if limit is None else F.coalesce(F.col(id_col) <= limit, F.lit(True)))
    return rows.filter((F.col(key) > low) | among)


def _smallest(tied: DataFrame, id_col: str, need: int) -> int | None:
    """The need-th smallest id, by halving the range of ids; null ids come first. None: all may stay."""
    edges = tied.agg(F.min(id_col).alias("a"), F.max(id_col).alias("b"), F.count("*").alias("n")).first()
    if edges["n"] <= need or edges["a"] is None:
        return None
    low, high = edges["a"], edges["b"]
    while low < high:
        middle = (low + high) // 2
        if tied.filter(F.coalesce(F.col(id_col) <= middle, F.lit(True))).count() >= need:
            high = middle
        else:
            low = middle + 1
    return low


def select(
    docs: DataFrame, target_ids: DataFrame, share: float, buckets: int = 1 << 17, max_labelled: int = 20_000, seed: int = 11, id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """Documents drawn: ``(id_col, log_importance, key)`` of round(share * rows) of them. ``target_ids`` has one column, the ids of target documents."""
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    ids = target_ids.select(F.col(target_ids.columns[0]).cast("long").alias("target")).dropna().distinct()
    ids = materialize(ids.orderBy(F.md5(F.col("target").cast("string").cast("binary")), "target").limit(max_labelled), "targets")
    flagged = narrow.join(F.broadcast(ids), narrow["id"] == ids["target"], "left").select("text", F.col("target").isNotNull().alias("is_target"))
    weights = log_ratios(bucket_counts(flagged, buckets), buckets)
    scored = materialize(score(narrow, weights).withColumn("key", F.col("log_importance") + gumbel(F.col("id"), seed)), "importance")
    return keep_highest(scored, "key", "id", round(share * scored.count())).withColumnRenamed("id", id_col)
