"""Where iterative plans write what they have finished.

Everything goes below the folder that the session names in
``spark.checkpoint.dir``: executors come and go, so a stage that others build
on is a written table in storage that all of them reach, never a block kept on
one executor.
"""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession

_recorded: ContextVar[list[str] | None] = ContextVar("recorded", default=None)


def shared_root(spark: SparkSession) -> str:
    """The session's shared folder; a temporary one only where none is set (tests, one machine)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        known = spark.sparkContext.getCheckpointDir()
        if known:
            return known
        if not re.match(r"local(\[|$)", spark.sparkContext.master):  # executors that are other processes, local-cluster's too, need a folder they share
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="keyfuse-")
        spark.sparkContext.setCheckpointDir(root)
        return spark.sparkContext.getCheckpointDir()
    return root.rstrip("/")


def own_root(spark: SparkSession) -> str:
    """This application's part of the shared folder."""
    return f"{shared_root(spark)}/keyfuse/{spark.sparkContext.applicationId}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once and read it back: cuts the lineage and lets several consumers share one run.

    The read side starts from a file scan, so a join on top of it gets its own
    exchange, which adaptive execution can split when one key is heavy.
    """
    spark = df.sparkSession
    path = f"{own_root(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if (held := _recorded.get()) is not None:
        held.append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def recorded() -> Iterator[list[str]]:
    """The paths of all tables that :func:`materialize` writes inside the block, those of blocks inside it too."""
    outer, mine = _recorded.get(), []
    token = _recorded.set(mine)
    try:
        yield mine
    finally:
        _recorded.reset(token)
        if outer is not None:
            outer += mine


def _delete(spark: SparkSession, path: str) -> None:
    there = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(there, True)


def reads(df: DataFrame) -> list[str]:
    """The folders and files that the plan of ``df`` scans, as they were named."""
    leaves, out = df._jdf.queryExecution().analyzed().collectLeaves(), []
    for k in range(leaves.size()):
        leaf = leaves.apply(k)
        if leaf.getClass().getSimpleName() == "LogicalRelation" and leaf.relation().getClass().getSimpleName() == "HadoopFsRelation":
            out += leaf.relation().location().rootPaths().mkString("\n").split("\n")
    return out


def drop_tables(spark: SparkSession, paths: Iterable[str], still_read_by: DataFrame) -> bool:
    """Delete tables written before, unless the plan of ``still_read_by`` scans one of them. Says whether they are gone."""
    names = {p.rstrip("/").rsplit("/", 1)[-1] for p in paths}
    if any(names & set(r.split("/")) for r in reads(still_read_by)):
        return False
    for path in paths:
        _delete(spark, path)
    return True


def discard(spark: SparkSession) -> None:
    """Delete every table that this application's :func:`materialize` has written; others that share the folder keep theirs."""
    _delete(spark, own_root(spark))
