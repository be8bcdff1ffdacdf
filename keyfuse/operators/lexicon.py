"""The human-made lists (D6), their use on tokens (R-04, R-04b), checks and aids for making them (X-01..X-06)."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keyfuse.functions import text

BRAND_RULES = (
    "brand STRING, prefixes ARRAY<STRING>, suffixes ARRAY<STRING>, models ARRAY<STRING>, exceptions ARRAY<STRING>, "
    "rewrites ARRAY<STRUCT<pattern: STRING, replacement: STRING>>, edition_models ARRAY<STRING>, edition_markers ARRAY<STRING>"
)
EQUIVALENCES = "brand STRING, variant STRING, standard STRING"


@dataclass
class Lexicon:
    """Dictionaries and global lists as Python values; per-brand lists and equivalences as DataFrames, since they may be large."""

    brands: list[str]
    brand_rules: DataFrame
    equivalences: DataFrame | None = None
    aliases: dict[str, str] = field(default_factory=dict)
    phrase_aliases: dict[tuple[str, str], str] = field(default_factory=dict)
    units: list[str] = field(default_factory=list)
    useless: list[str] = field(default_factory=list)
    edition_values: dict[str, str] = field(default_factory=dict)

    def sets(self, limit: int) -> tuple[list[str], list[str]] | None:
        """Listed and edition-sensitive models as ``brand|model``, if there are at most ``limit`` of them; counted before they are fetched, and only once."""
        if not hasattr(self, "_counted"):
            self._counted = self.brand_rules.agg(F.coalesce(F.sum(F.size("models") + F.size("edition_models")), F.lit(0)).alias("n")).first()["n"]
        if self._counted > limit:
            return None
        if not hasattr(self, "_sets"):
            rows = self.brand_rules.select("brand", "models", "edition_models").collect()
            self._sets = tuple(sorted({f"{r['brand']}|{m}" for r in rows for m in r[c] or ()}) for c in ("models", "edition_models"))
        return self._sets

    def listed(self, column: str, name: str) -> DataFrame:
        """A list of the brand rules as rows ``(brand, name)``."""
        return self.brand_rules.select("brand", F.explode(column).alias(name)).distinct()

    def entries(self) -> int:
        """How many entries people had to make (M-11); large relations are counted by Spark."""
        lists = F.size("prefixes") + F.size("suffixes") + F.size("models") + F.size("exceptions") + F.size("rewrites") + F.size("edition_models") + F.size("edition_markers")
        rules = self.brand_rules.agg(F.sum(lists).alias("n")).first()["n"] or 0
        other = self.equivalences.count() if self.equivalences is not None else 0
        return rules + other + sum(map(len, (self.brands, self.aliases, self.phrase_aliases, self.units, self.useless, self.edition_values)))


def literal_map(pairs: dict[str, str]) -> Column:
    return F.create_map(*[F.lit(x) for kv in sorted(pairs.items()) for x in kv]) if pairs else F.lit(None).cast("map<string,string>")


def in_set(key: str, values: list[str]) -> str:
    """SQL text that tests ``key``, itself SQL text, against literals; Catalyst makes a hash set of them."""
    quoted = ", ".join("'" + v.replace("\\", "\\\\").replace("'", "\\'") + "'" for v in values)
    return f"({key} IN ({quoted}))" if values else "false"


def apply_aliases(tokens: Column, aliases: dict[str, str]) -> Column:
    """Each token with an entry becomes its base form."""
    if not aliases:
        return tokens
    table = literal_map(aliases)
    return F.transform(tokens, lambda t: F.coalesce(F.try_element_at(table, t), t))


def apply_phrase_aliases(tokens: Column, phrases: dict[tuple[str, str], str]) -> Column:
    """Two neighbouring tokens with an entry become one; a token is used once, left to right.

    Entries are looked up only behind words that begin one, and only titles in
    which two entries overlap are folded token by token. The tokens are bound
    to a variable first: inside a lambda their expression would be worked out
    again for each token.
    """
    return F.transform(F.array(tokens), lambda held: _with_phrases(held, phrases))[0] if phrases else tokens


def _with_phrases(tokens: Column, phrases: dict[tuple[str, str], str]) -> Column:
    table, firsts = literal_map({f"{a} {b}": c for (a, b), c in phrases.items()}), sorted({a for a, _ in phrases})
    start = F.struct(F.array().cast("array<string>").alias("out"), F.lit(None).cast("string").alias("last"))

    def entry(first, second):
        return F.when(first.isin(firsts), F.try_element_at(table, F.concat_ws(" ", first, second)))

    def step(acc, t):
        joined = entry(acc["last"], t)
        kept = F.slice(acc["out"], F.lit(1), F.size(acc["out"]) - 1)
        fused = F.struct(F.concat(kept, F.array(joined)).alias("out"), F.lit(None).cast("string").alias("last"))
        plain = F.struct(F.concat(acc["out"], F.array(t)).alias("out"), t.alias("last"))
        return F.when(acc["last"].isNotNull() & joined.isNotNull(), fused).otherwise(plain)

    def put(found):
        """Tokens with the entries ``found`` in place of their first words."""
        overlap = F.exists(F.zip_with(found, F.slice(found, F.lit(2), F.greatest(F.size(found) - 1, F.lit(0))), lambda x, y: x.isNotNull() & y.isNotNull()), lambda x: x)
        replaced = F.transform(tokens, lambda t, k: F.when(F.get(found, k).isNotNull(), F.get(found, k)).when(F.get(found, k - 1).isNull(), t))
        straight = F.filter(replaced, lambda x: x.isNotNull())
        return F.when(overlap, F.aggregate(tokens, start, step, lambda acc: acc["out"])).otherwise(straight)

    at = F.transform(tokens, lambda t, k: entry(t, F.get(tokens, k + 1)))
    return F.when(F.exists(tokens, lambda t: t.isin(firsts)), F.transform(F.array(at), put)[0]).otherwise(tokens)


def rank_tokens(df: DataFrame, top_k: int | None = None, tokens: Column | None = None) -> DataFrame:
    """Most shared words first (X-01): ``token, doc_freq, share, rank``; ties by token."""
    words = tokens if tokens is not None else text.raw_words(F.col("title"))
    counts = df.select(F.explode(F.array_distinct(words)).alias("token")).groupBy("token").agg(F.count("*").alias("doc_freq"))
    ranked = counts.orderBy(F.desc("doc_freq"), "token")
    ranked = ranked.limit(top_k) if top_k else ranked
    total = df.agg(F.count("*").alias("n"))
    out = ranked.crossJoin(F.broadcast(total)).withColumn("share", F.round(F.col("doc_freq") / F.col("n"), 6))
    return out.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("doc_freq"), "token"))).drop("n") if top_k else out.drop("n")


def suggest_aliases(df: DataFrame, brands: list[str], max_dist: int = 2, max_share: float = 0.02) -> DataFrame:
    """Rare tokens within an edit distance of a brand (X-03). Works on the vocabulary, not on rows."""
    spark = df.sparkSession
    vocabulary = rank_tokens(df, tokens=text.tokens(text.clean_title(F.col("title")))).filter((F.col("share") <= max_share) & (F.length("token") > max_dist + 1))
    names = spark.createDataFrame([(b,) for b in brands], "brand string")
    near = vocabulary.filter(~F.col("token").isin(brands)).join(F.broadcast(names), F.levenshtein("token", "brand", max_dist).between(1, max_dist))
    return near.select("token", "brand", F.levenshtein("token", "brand").alias("distance"), "doc_freq")


def suggest_rules(df: DataFrame, lexicon: Lexicon, min_count: int = 3) -> DataFrame:
    """Per brand: frequent neighbours of mixed tokens (affixes), frequent pure tokens (models), mixed tokens of many brands (exceptions) (X-04)."""
    from keyfuse.operators import extract

    found = extract.tokenised(df, lexicon).withColumn("brand", extract.find_brand(F.col("tokens"), lexicon)).filter("brand is not null")
    each = found.select("spec_id", "brand", F.posexplode("tokens").alias("pos", "token"))
    along = Window.partitionBy("spec_id").orderBy("pos")
    marked = each.withColumn("before", F.lag("token").over(along)).withColumn("after", F.lead("token").over(along)).filter(F.col("token") != F.col("brand"))
    mixed = text.is_mixed(F.col("token"))
    kinds = [
        marked.filter(mixed & F.col("before").isNotNull()).select("brand", F.lit("prefix").alias("kind"), F.col("before").alias("token")),
        marked.filter(mixed & F.col("after").isNotNull()).select("brand", F.lit("suffix").alias("kind"), F.col("after").alias("token")),
        marked.filter(~mixed).select("brand", F.lit("model").alias("kind"), "token"),
    ]
    counted = kinds[0].unionByName(kinds[1]).unionByName(kinds[2]).groupBy("brand", "kind", "token").agg(F.count("*").alias("n"))
    shared = marked.filter(mixed).groupBy("token").agg(F.countDistinct("brand").alias("n")).filter("n > 1")
    return counted.filter(F.col("n") >= min_count).unionByName(shared.select(F.lit("*").alias("brand"), F.lit("exception").alias("kind"), "token", "n"))


def validate(lexicon: Lexicon) -> DataFrame:
    """Conflicts (X-05): a variant with two standards, an alias that leads to another alias, a token both model and exception."""
    spark, rules = lexicon.brand_rules.sparkSession, lexicon.brand_rules
    both = rules.select("brand", F.explode(F.array_intersect("models", "exceptions")).alias("token")).select(F.lit("model and exception").alias("problem"), "brand", "token")
    chained = [("alias of an alias", "*", a) for a, b in lexicon.aliases.items() if b in lexicon.aliases]
    out = both.unionByName(spark.createDataFrame(chained, "problem string, brand string, token string"))
    twice = rules.groupBy("brand").count().filter("count > 1").select(F.lit("brand listed twice").alias("problem"), "brand", F.lit(None).cast("string").alias("token"))
    out = out.unionByName(twice)
    if lexicon.equivalences is not None:
        many = lexicon.equivalences.groupBy("brand", "variant").agg(F.countDistinct("standard").alias("n")).filter("n > 1")
        out = out.unionByName(many.select(F.lit("variant with two standards").alias("problem"), "brand", F.col("variant").alias("token")))
    return out


def save(lexicon: Lexicon, path: str) -> None:
    """Write as Parquet relations and one JSON text of the small lists (X-06)."""
    spark = lexicon.brand_rules.sparkSession
    lexicon.brand_rules.write.mode("overwrite").parquet(f"{path}/brand_rules")
    if lexicon.equivalences is not None:
        lexicon.equivalences.write.mode("overwrite").parquet(f"{path}/equivalences")
    small = {
        "brands": lexicon.brands, "aliases": lexicon.aliases, "phrase_aliases": [[a, b, c] for (a, b), c in lexicon.phrase_aliases.items()],
        "units": lexicon.units, "useless": lexicon.useless, "edition_values": lexicon.edition_values, "equivalences": lexicon.equivalences is not None,
    }
    spark.createDataFrame([(json.dumps(small),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/lists")


def load(spark: SparkSession, path: str) -> Lexicon:
    small = json.loads(spark.read.text(f"{path}/lists").first()["value"])
    equivalences = spark.read.schema(EQUIVALENCES).parquet(f"{path}/equivalences") if small.pop("equivalences") else None
    small["phrase_aliases"] = {(a, b): c for a, b, c in small["phrase_aliases"]}
    return Lexicon(brand_rules=spark.read.parquet(f"{path}/brand_rules"), equivalences=equivalences, **small)


def from_csv(spark: SparkSession, path: str) -> DataFrame:
    """An equivalences relation from a CSV file with a header."""
    return spark.read.schema(EQUIVALENCES).csv(path, header=True)
