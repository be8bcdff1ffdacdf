"""Titles as expressions: cleaning, tokens, truncation (R-02, R-03, K-03, X-02). All narrow, no Python in the plan."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SEPARATORS = "[^\\p{L}\\p{N}]+"


def clean_title(title: Column) -> Column:
    """Lower case; hyphens vanish, every other run of signs becomes one blank."""
    return F.trim(F.regexp_replace(F.replace(F.lower(title), F.lit("-"), F.lit("")), SEPARATORS, " "))


def tokens(cleaned: Column, max_tokens: int | None = None) -> Column:
    """Ordered tokens of a cleaned title; null stays null."""
    found = F.filter(F.split(cleaned, " "), lambda t: t != "")
    return found if max_tokens is None else F.slice(found, 1, max_tokens)


def raw_words(title: Column) -> Column:
    """Lower-cased words as they stand, cut at white space."""
    return F.filter(F.split(F.lower(title), "\\s+"), lambda t: t != "")


def first_n(words: Column, n: int | None = 4) -> Column:
    return words if n is None else F.slice(words, 1, n)


def drop_useless(words: Column, useless: list[str]) -> Column:
    """Without the listed words; repeats of others stay."""
    if not useless:
        return words
    listed = F.array(*[F.lit(w) for w in useless])
    return F.filter(words, lambda t: ~F.array_contains(listed, t))


def is_mixed(token: Column) -> Column:
    """At least one letter and one digit."""
    return token.rlike("\\p{L}") & token.rlike("\\p{N}")


def is_measure(token: Column, units: list[str]) -> Column:
    """Digits and a unit."""
    return token.rlike(f"^[0-9]+({'|'.join(sorted(units))})$") if units else F.lit(False)


#: SQL-callable versions (U-01): Catalyst puts their bodies in place, so they stay inside code generation.
SQL_FUNCTIONS = {
    "clean_title": "(title STRING) RETURNS STRING RETURN trim(regexp_replace(replace(lower(title), '-', ''), '[^\\\\p{L}\\\\p{N}]+', ' '))",
    "title_tokens": "(title STRING) RETURNS ARRAY<STRING> RETURN filter(split(trim(regexp_replace(replace(lower(title), '-', ''), '[^\\\\p{L}\\\\p{N}]+', ' ')), ' '), t -> t <> '')",
    "is_mixed": "(token STRING) RETURNS BOOLEAN RETURN token RLIKE '\\\\p{L}' AND token RLIKE '\\\\p{N}'",
    "is_measure": "(token STRING) RETURNS BOOLEAN RETURN token RLIKE '^[0-9]+(gb|mm)$'",
    "f_ceil2": "(tp BIGINT, fp BIGINT, fn BIGINT) RETURNS DECIMAL(3,2) RETURN CAST(((200 * tp + (2 * tp + fp + fn) - 1) DIV nullif(2 * tp + fp + fn, 0)) / 100 AS DECIMAL(3,2))",
    "pair_count": "(n BIGINT) RETURNS BIGINT RETURN n * (n - 1) DIV 2",
}


def register(spark) -> None:
    """Make the SQL functions known to the session."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
