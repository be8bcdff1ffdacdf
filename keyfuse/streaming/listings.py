"""Listings that arrive as a stream (S-01..S-09). What the batch resolver does to a row is narrow, so it runs on a stream unchanged."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout
from pyspark.sql.types import StructType

from keyfuse.operators import extract, pairs
from keyfuse.operators.lexicon import Lexicon
from keyfuse.plans.config import ResolverConfig
from keyfuse.plans.workspace import materialize, own_root
from keyfuse.workloads import views

RESOLVED = "spec_id long, ts timestamp, source string, identity_key string, is_solved boolean"


def read_events(spark: SparkSession, sf_dir: str, as_stream: bool = True) -> DataFrame:
    """Events with ``ts`` as TIMESTAMP; a watermark is refused on the zone-less type that the files have."""
    batch = spark.read.parquet(f"{sf_dir}/events.parquet")
    raw = spark.readStream.schema(batch.schema).parquet(f"{sf_dir}/events.parquet*") if as_stream else batch
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def event_listings(events: DataFrame, parts: DataFrame, below: int | None = None, broadcast_limit: int = ResolverConfig.broadcast_limit) -> DataFrame:
    """Events -> listings ``(spec_id, ts, source, title, entity, v)``, not yet resolved; ``below`` keeps parts under that number. More parts than ``broadcast_limit`` meet the events in a shuffle join."""
    k = F.get_json_object("props", "$.k").cast("long")
    timed = events.select(F.col("event_id"), "user_id", "ts", k.alias("k"))
    parts = parts.select(*views.PART_COLUMNS)
    if below is not None:
        parts = parts.filter(F.col("p_partkey") < below)
    parts = parts.hint("broadcast" if parts.count() <= broadcast_limit else "merge")
    rows = timed.join(parts, F.col("k") == F.col("p_partkey")).withColumn("slot", F.col("user_id") % 4)
    made = views.rendered(rows, F.struct(F.col("event_id").alias("id"), F.col("ts").alias("ts")), F.concat(F.lit("user_"), F.col("user_id").cast("string")))
    return made.select(F.col("spec_id.id").alias("spec_id"), F.col("spec_id.ts").alias("ts"), "source", "title", "entity", "v")


def resolved_events(events: DataFrame, parts: DataFrame, lexicon: Lexicon, cfg: ResolverConfig = ResolverConfig(), below: int | None = None) -> DataFrame:
    """Events -> listings with brand, model, identity key and ``ts`` (S-01). The lexicon side is static."""
    return extract.resolve(event_listings(events, parts, below, cfg.broadcast_limit), lexicon, cfg)


def resolved_batches(listings: DataFrame, lexicon: Lexicon, cfg: ResolverConfig = ResolverConfig()) -> DataFrame:
    """A stream of listings ``(spec_id, ts, source, title)`` -> a stream of ``(spec_id, ts, source, identity_key, is_solved)`` over written tables.

    For lists too long to be a set in the plan, which would ride on each row of
    a stream. Each batch that has arrived is resolved as a table: its different
    titles meet the lists in joins, once each. Runs to the end of what is
    there before it returns.
    """
    spark = listings.sparkSession

    def resolve(batch: DataFrame) -> DataFrame:
        rows = batch.select("spec_id", "ts", "source", "title")
        titles = rows.select("title").filter("title is not null").distinct().select(F.col("title").alias("spec_id"), F.lit(None).cast("string").alias("source"), "title")
        keys = extract.resolve(materialize(titles, "titles"), lexicon, cfg).select("title", "identity_key")
        joined = rows.join(materialize(keys, "title-keys"), "title", "left")
        return joined.select("spec_id", "ts", "source", "identity_key", F.col("identity_key").isNotNull().alias("is_solved"))

    written, _ = _written(listings, "resolved", "append", resolve)
    if not written:
        written[0] = f"{own_root(spark)}/resolved-{uuid.uuid4().hex}/0"
        spark.createDataFrame([], RESOLVED).write.parquet(written[0])
    return spark.readStream.schema(RESOLVED).parquet(min(written.values()).rsplit("/", 1)[0] + "/*")


def tumbling(resolved: DataFrame, width: str = "1 day", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Solved and unsolved counts per window (S-03); late rows beyond the watermark are dropped (S-02)."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    rows = resolved.withWatermark("ts", watermark).groupBy(window.alias("w"))
    return rows.agg(F.count_if("is_solved").alias("solved"), F.count_if(~F.col("is_solved")).alias("unsolved")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "solved", "unsolved")


def sessions(resolved: DataFrame, gap: str = "2 hours", watermark: str = "1 hour") -> DataFrame:
    """Counts per source and session."""
    rows = resolved.withWatermark("ts", watermark).groupBy("source", F.session_window("ts", gap).alias("w"))
    return rows.agg(F.count("*").alias("listings")).select("source", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "listings")


def first_per_key(resolved: DataFrame, within: str = "30 days") -> DataFrame:
    """Repeats of an identity key from one source suppressed (S-04)."""
    rows = resolved.filter("is_solved").withWatermark("ts", within)
    return rows.dropDuplicatesWithinWatermark(["identity_key", "source"])


def incremental_pairs(resolved: DataFrame, keep: int = 10_000, watermark: str = "1 hour", expire_hours: float | None = None) -> DataFrame:
    """Pairs of each arriving solved listing with those of its key seen before (S-05).

    State per key is the list of ids seen, at most ``keep`` of them: a key that
    outgrows it is an error, never a silent loss. With ``expire_hours`` a key's
    list goes once the watermark is so far beyond its last listing; one that
    comes later meets none of those. Without it nothing is forgotten.
    """
    timeout = GroupStateTimeout.NoTimeout if expire_hours is None else GroupStateTimeout.EventTimeTimeout

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen, last = (list(state.get[0]), state.get[1]) if state.exists else ([], 0)
        if expire_hours is not None and state.getCurrentWatermarkMs() >= last + int(expire_hours * 3_600_000):
            seen = []  # due already, though its listing came before its timeout
        for rows in batches:
            out, last = [], max([last, *(int(t.timestamp() * 1000) for t in rows["ts"])])
            for new in sorted(rows["spec_id"].tolist()):
                out += [(min(old, new), max(old, new)) for old in seen if old != new]
                if new not in seen:
                    seen.append(new)
            if len(seen) > keep:
                raise ValueError(f"{key}: more than {keep} listings; raise `keep` or use batch clusters")
            yield pd.DataFrame(out, columns=["left_id", "right_id"], dtype="int64")
        state.update((seen, last))
        if expire_hours is not None:
            state.setTimeoutTimestamp(max(last + int(expire_hours * 3_600_000), state.getCurrentWatermarkMs() + 1))

    rows = resolved.filter("is_solved").select("identity_key", "spec_id", "ts").withWatermark("ts", watermark)
    return rows.groupBy("identity_key").applyInPandasWithState(step, "left_id long, right_id long", "seen array<long>, last long", "append", timeout)


def pairs_by_key(resolved: DataFrame) -> DataFrame:
    """Pairs of each arriving solved listing with those of its key seen before (S-05), with no bound on a key.

    Ids lie by key in written tables instead of state, one a batch. A pair is
    made where its later end is met, so all batches together are one join of
    what has come with itself, which is left to whoever reads the pairs.
    """
    return pairs.within(run_to_end(resolved.filter("is_solved").select("identity_key", "spec_id"), "keyfuse_ids"), "identity_key")


def match_catalogue(resolved: DataFrame, catalogue: DataFrame) -> DataFrame:
    """Arriving listings with the cluster that the catalogue has for their key (S-06); the catalogue is static."""
    return resolved.filter("is_solved").join(catalogue.select("identity_key", "cluster_id"), "identity_key", "left")


def interval_join(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of listings of one key from two streams that arrive within an interval (S-07)."""
    a = left.filter("is_solved").select(F.col("identity_key").alias("l_key"), F.col("spec_id").alias("left_id"), F.col("ts").alias("l_ts")).withWatermark("l_ts", within)
    b = right.filter("is_solved").select(F.col("identity_key").alias("r_key"), F.col("spec_id").alias("right_id"), F.col("ts").alias("r_ts")).withWatermark("r_ts", within)
    return a.join(b, F.expr(f"l_key = r_key and r_ts between l_ts - interval {within} and l_ts + interval {within} and left_id < right_id"))


def run_to_end(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run an available-now query into written tables, one a batch, and return them; in complete mode the last one. State and tables lie in the shared folder."""
    spark = stream.sparkSession
    written, schema = _written(stream, name, mode)
    paths = [written[n] for n in sorted(written)][-1 if mode == "complete" else 0 :]
    return spark.read.schema(schema).parquet(*paths) if paths else spark.createDataFrame([], schema)


def _written(stream: DataFrame, name: str, mode: str, change: Callable[[DataFrame], DataFrame] | None = None) -> tuple[dict[int, str], StructType]:
    """Run an available-now query; the tables written by number of batch, ``change`` done to each, and their schema."""
    folder, written = f"{own_root(stream.sparkSession)}/{name}-{uuid.uuid4().hex}", {}
    schema = [stream.schema]

    def put(batch: DataFrame, number: int) -> None:
        made = change(batch) if change else batch
        schema[0] = made.schema
        written[number] = f"{folder}/batches/{number}"
        made.write.mode("overwrite").parquet(written[number])

    query = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{folder}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return written, schema[0]
