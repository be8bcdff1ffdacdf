"""Specs from files (R-01): only what is needed is read, schemas are declared, never inferred over sparse names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def load(
    spark: SparkSession, path: str, fmt: str = "parquet", id_col: str = "spec_id", title: Column | str = "title", source: Column | str = "source", check: bool = False, schema: str | None = None, **options,
) -> DataFrame:
    """``(spec_id, source, title)``. ``check`` spends one aggregation on refusing repeated ids."""
    reader = spark.read.format(fmt).options(**options)
    raw = (reader.schema(schema) if schema else reader).load(path)
    column = lambda c: F.col(c) if isinstance(c, str) else c
    out = raw.select(F.col(id_col).alias("spec_id"), column(source).alias("source"), column(title).alias("title"))
    if check and (twice := out.groupBy("spec_id").count().filter("count > 1").take(3)):
        raise ValueError(f"repeated ids, such as {[r['spec_id'] for r in twice]}")
    return out


def load_folder(spark: SparkSession, path: str, title_name: str = "title") -> DataFrame:
    """A folder ``source/number.json`` of one spec each -> spec_id (``source//number``), source, title, attrs.

    The JSON is read as a map of strings; files that are no JSON object have
    null attrs and their text in ``_corrupt``.
    """
    files = spark.read.text(path, wholetext=True, recursiveFileLookup=True).select("value", F.col("_metadata.file_path").alias("file"))
    name = F.regexp_extract("file", "([^/]+)/([^/]+)\\.json$", 1)
    attrs = F.from_json("value", "map<string,string>")
    rows = files.select(F.concat_ws("//", name, F.regexp_extract("file", "([^/]+)\\.json$", 1)).alias("spec_id"), name.alias("source"), attrs.alias("attrs"), "value")
    return rows.select("spec_id", "source", F.try_element_at("attrs", F.lit(title_name)).alias("title"), "attrs", F.when(F.col("attrs").isNull(), F.col("value")).alias("_corrupt"))


def load_variant(spark: SparkSession, path: str) -> DataFrame:
    """JSON lines whose shape is not known, one VARIANT value a line."""
    return spark.read.text(path).select(F.try_parse_json("value").alias("spec"))


def load_labels(spark: SparkSession, path: str) -> DataFrame:
    """A CSV file ``left_spec_id,right_spec_id,label`` with a header, in canonical order, each pair once. A pair with two labels is an error as it is read."""
    raw = spark.read.schema("left_spec_id STRING, right_spec_id STRING, label INT").csv(path, header=True)
    pairs = raw.groupBy(F.least("left_spec_id", "right_spec_id").alias("left_id"), F.greatest("left_spec_id", "right_spec_id").alias("right_id")).agg(F.min("label").alias("label"), F.max("label").alias("most"))
    twofold = F.raise_error(F.concat_ws(" ", F.lit("two labels for"), "left_id", "right_id"))
    return pairs.select("left_id", "right_id", F.when(F.col("label") == F.col("most"), F.col("label")).when(F.col("label").isNotNull(), twofold).alias("label"))


def from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "spec_id long, source string, title string")
