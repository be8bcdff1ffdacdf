"""Views that make the given tables carry dirty product listings with a known truth. Integer arithmetic only, never written back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keyfuse.operators.lexicon import Lexicon

SERIES = {"standard": "st", "small": "sm", "economy": "ec", "large": "la", "medium": "me", "promo": "pr"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def rendered(base: DataFrame, spec_id: Column, source: Column) -> DataFrame:
    """Rows with part columns and ``slot`` -> spec_id, source, title, entity, v."""
    pk, s = F.col("p_partkey"), F.lit(" ")
    g = F.floor(pk / 25)
    t2 = F.lower(F.substring("p_type", 1, 2))
    code = F.concat(t2, g.cast("string"))
    mark = F.element_at(F.array(*[F.lit(x) for x in (" mark ii", " mark iii", " mark iv")]), (F.col("p_size") % 3 + 1).cast("int"))
    ed = F.when(g % 7 == 0, mark).otherwise("")
    v = (7 * pk + 13 * F.col("slot")) % 20
    b, name = F.col("p_brand"), F.col("p_name")
    misspelt = F.replace(b, F.lit("Brand"), F.lit("Brnd"))
    shapes = [
        (3, [b, s, code, ed, s, name]), (5, [F.lit("NEW! "), name, s, t2, F.lit("-"), g.cast("string"), ed, s, b]),
        (7, [b, s, F.col("p_size").cast("string"), F.lit("mm "), t2, s, g.cast("string"), ed]), (9, [misspelt, s, code, ed]), (10, [b, s, code, F.lit("bk"), ed, s, name]),
        (11, [b, s, code, F.lit(" bk"), ed]), (13, [b, s, F.lower("p_type"), F.lit(" x"), g.cast("string"), ed]), (14, [b, s, code, ed, F.lit(" with 16gb card")]),
        (16, [b, F.lit(" usb3 "), code, ed]), (17, [b, s, (100000 + pk).cast("string"), ed]), (18, [b, s, name]), (19, [code, ed, s, name]),
    ]
    title = None
    for most, parts in shapes:
        title = F.when(v <= most, F.concat(*parts)) if title is None else title.when(v <= most, F.concat(*parts))
    entity = F.concat(F.lower(F.replace(b, F.lit("#"), F.lit(""))), F.lit("|"), code, F.lit("|"), F.trim(ed))
    return base.select(spec_id.alias("spec_id"), source.alias("source"), title.alias("title"), entity.alias("entity"), v.cast("int").alias("v"))


def _dealt(df: DataFrame) -> DataFrame:
    """Rows of a file too small to be split, dealt out to all threads before they are multiplied; a larger scan stays as it is."""
    threads = df.sparkSession.sparkContext.defaultParallelism
    return df if df._jdf.queryExecution().toRdd().getNumPartitions() >= threads else df.repartition(threads)


PART_COLUMNS = ("p_partkey", "p_name", "p_brand", "p_type", "p_size")


def listings_by_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four listings of each part; two of 24 sources hold three quarters of them."""
    base = _dealt(table(spark, sf_dir, "part").select(*PART_COLUMNS)).withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(3))))
    pk, slot = F.col("p_partkey"), F.col("slot")
    r = (31 * pk + 17 * slot) % 100
    source = F.when(r < 48, "src_00").when(r < 75, "src_01").otherwise(F.format_string("src_%02d", 2 + r % 22))
    return rendered(base, 24 * pk + slot, source)


def listings_by_seller(spark: SparkSession, sf_dir: str, below: int | None = None) -> DataFrame:
    """One listing of each part and seller; ``below`` keeps parts under that number, pushed to both scans."""
    lines, parts = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey"), table(spark, sf_dir, "part").select(*PART_COLUMNS)
    if below is not None:
        lines, parts = lines.filter(F.col("l_partkey") < below), parts.filter(F.col("p_partkey") < below)
    base = lines.distinct().join(parts, F.col("l_partkey") == F.col("p_partkey")).withColumn("slot", F.col("l_suppkey"))
    return rendered(base, 100000 * F.col("p_partkey") + F.col("slot"), F.concat(F.lit("seller_"), F.col("slot").cast("string")))


def document_specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("spec_id"), "source", F.col("text").alias("title"))


def page_specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by the text of their ``<title>``; ampersands decoded."""
    title = F.replace(F.regexp_extract("html", "<title>([^<]*)</title>", 1), F.lit("&amp;"), F.lit("&"))
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("spec_id"), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("source"), title.alias("title"))


def part_specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts with an open attribute map whose names depend on the part, for profiling."""
    odd = F.col("p_partkey") % 2 == 1
    attrs = F.map_from_entries(
        F.filter(
            F.array(
                F.when(odd, F.struct(F.lit("size").alias("k"), F.col("p_size").cast("string").alias("v"))), F.when(~odd, F.struct(F.lit("dimension").alias("k"), F.col("p_size").cast("string").alias("v"))),
                F.struct(F.lit("type").alias("k"), F.when(odd, F.col("p_type")).otherwise(F.col("p_brand")).alias("v")),
                F.when(F.col("p_partkey") % 5 == 0, F.struct(F.lit("price").alias("k"), F.col("p_retailprice").cast("int").cast("string").alias("v"))),
            ), lambda x: x.isNotNull(),
        )
    )
    title = F.concat_ws(" ", "p_name", "p_brand", "p_type")
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("spec_id"), F.format_string("src_%02d", F.col("p_partkey") % 4).alias("source"), title.alias("title"), attrs.alias("attrs"))


def lexicon(spark: SparkSession, sf_dir: str) -> Lexicon:
    """The lists for these views. Brand rules and equivalences come from ``part``, the rest is written down."""
    part = table(spark, sf_dir, "part")
    brand = F.lower(F.replace("p_brand", F.lit("#"), F.lit("")))
    texts = lambda values: F.array(*[F.lit(x) for x in values])
    code = F.concat(F.lower(F.substring("p_type", 1, 2)), F.floor(F.col("p_partkey") / 25).cast("string"))
    sensitive = F.when(F.floor(F.col("p_partkey") / 25) % 7 == 0, code)
    rewrites = F.array(*[F.struct(F.lit(f"^{k}x([0-9]+)").alias("pattern"), F.lit(f"{v}$1").alias("replacement")) for k, v in SERIES.items()], F.struct(F.lit("([0-9])bk$").alias("pattern"), F.lit("$1").alias("replacement")))
    rules = part.groupBy(brand.alias("brand")).agg(
        texts([*SERIES.values(), *SERIES]).alias("prefixes"), texts(["bk"]).alias("suffixes"), F.collect_set((100000 + F.col("p_partkey")).cast("string")).alias("models"),
        texts(["usb3"]).alias("exceptions"), rewrites.alias("rewrites"), F.collect_set(sensitive).alias("edition_models"), texts(["mark"]).alias("edition_markers"),
    )
    same = part.select(brand.alias("brand"), (100000 + F.col("p_partkey")).cast("string").alias("variant"), code.alias("standard"))
    spelt = {(a, str(n)): f"brand{n}" for a in ("brand", "brnd") for n in range(1, 26)}
    return Lexicon(
        brands=[f"brand{n}" for n in range(1, 26)], brand_rules=rules, equivalences=same, phrase_aliases=spelt, units=["mm", "gb"], useless=["new"],
        edition_values={"ii": "2", "iii": "3", "iv": "4", "2": "2", "3": "3", "4": "4"},
    )


def truth(specs: DataFrame) -> DataFrame:
    return specs.select("spec_id", "entity")
