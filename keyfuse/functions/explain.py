"""A table function that tells, token by token, why a title got its model (U-03); for debugging, not for the hot path.

It takes a title's tokens (aliases applied), its brand and that brand's lists,
and goes the resolver's way: affixes are glued first, then the first token that
is mixed and no exception or measure, or pure and listed, is the model.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from keyfuse.operators import extract
from keyfuse.operators.lexicon import Lexicon


def glued(tokens: list[str], prefixes: list[str], suffixes: list[str]) -> list[str]:
    out, last = [], None
    for token in tokens:
        if last is not None and (last in prefixes or token in suffixes):
            out[-1] += token
        else:
            out.append(token)
        last = token
    return out


@udtf(returnType="position int, token string, reason string")
class ExplainTitle:
    def eval(self, tokens: list, brand: str, prefixes: list = None, suffixes: list = None, models: list = None, exceptions: list = None, units: list = None):
        taken, measure = False, re.compile(rf"[0-9]+({'|'.join(sorted(units or ['mm', 'gb']))})")
        for k, token in enumerate(glued(tokens or [], prefixes or [], suffixes or []) if brand is not None else tokens or []):
            mixed = any(c.isalpha() for c in token) and any(c.isnumeric() for c in token)
            if token == brand:
                reason = "brand"
            elif mixed and measure.fullmatch(token):
                reason = "measure"
            elif mixed and token in (exceptions or []):
                reason = "exception"
            elif not mixed and token not in (models or []):
                reason = "pure"
            elif brand is None:
                reason = "no brand"
            else:
                reason, taken = ("model" if not taken else "after the model"), True
            yield k, token, reason


def register(spark) -> None:
    spark.udtf.register("explain_title", ExplainTitle)


def explained(specs: DataFrame, lexicon: Lexicon, view: str = "keyfuse_titles") -> DataFrame:
    """``spec_id, position, token, reason`` of every token of every title. Of a brand's model list a row carries only what its own tokens are."""
    spark = specs.sparkSession
    register(spark)
    rows = extract.tokenised(specs, lexicon)
    rows = extract.with_rules(rows.withColumn("brand", extract.find_brand(F.col("tokens"), lexicon)), lexicon, without=("models", "edition_models"))
    own = extract.glue_affixes(F.col("tokens"), *[F.coalesce(c, F.array().cast("array<string>")) for c in ("prefixes", "suffixes")])
    listed = rows.select("spec_id", "brand", F.explode(own).alias("token")).join(lexicon.listed("models", "token"), ["brand", "token"], "left_semi")
    rows = rows.join(listed.groupBy("spec_id", "brand").agg(F.collect_set("token").alias("models")), ["spec_id", "brand"], "left")
    units = F.array(*[F.lit(u) for u in lexicon.units])
    rows.select("spec_id", "tokens", "brand", "prefixes", "suffixes", "models", "exceptions", units.alias("units")).createOrReplaceTempView(view)
    return spark.sql(f"SELECT spec_id, e.* FROM {view}, LATERAL explain_title(tokens, brand, prefixes, suffixes, models, exceptions, units) e")
