"""Where results go: pair lists, bucketed tables, partitioned Parquet, repeatable stream batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_pairs_csv(pairs: DataFrame, path: str) -> None:
    """The submission form: two id columns with a header."""
    pairs.select(F.col("left_id").alias("left_spec_id"), F.col("right_id").alias("right_spec_id")).write.mode("overwrite").csv(path, header=True)


def write_resolved(resolved: DataFrame, path: str, buckets: int = 64) -> None:
    """Parquet in folders by a hash of the identity key, so that a later run reads only the keys it touches."""
    bucket = F.pmod(F.xxhash64("identity_key"), F.lit(buckets)).cast("int")
    resolved.withColumn("bucket", bucket).repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(path)


def save_bucketed(resolved: DataFrame, table: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by identity key: joins and groups on the key need no exchange."""
    resolved.write.mode("overwrite").bucketBy(buckets, "identity_key").sortBy("identity_key").saveAsTable(table)


def write_batch(path: str):
    """For ``foreachBatch``: each batch in a folder of its own, overwritten if the batch is run again."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return put
