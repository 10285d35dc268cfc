"""Patterns that drop unlikely rules. Each is a predicate over (abbr, full) in column expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def vowel_pattern(abbr: Column) -> Column:
    """A regular expression for full forms: some alignment in which no matched vowel stands behind an unmatched consonant."""
    consonants = F.regexp_replace(abbr, "([^aeiou])", ".*$1")
    return F.concat(F.lit("^"), F.regexp_replace(consonants, "([aeiou])", "(?:|.*[^b-df-hj-np-tv-z])$1"))


def _initial_pattern(full: Column) -> Column:
    return F.concat(F.array_join(F.transform(F.split(full, " "), lambda w: F.substring(w, 1, 1)), "%"), F.lit("%"))


PATTERNS: dict[str, Callable[[Column, Column], Column]] = {
    "vowel_consonant": lambda abbr, full: F.rlike(full, vowel_pattern(abbr)),
    "no_self_token": lambda abbr, full: ~F.array_contains(F.split(full, " "), abbr),
    "first_letter": lambda abbr, full: F.substring(abbr, 1, 1) == F.substring(full, 1, 1),
    "min_chars": lambda abbr, full: F.length(abbr) >= 2,
    "initials": lambda abbr, full: F.like(abbr, _initial_pattern(full)),
    "max_tokens_ratio": lambda abbr, full: F.size(F.split(full, " ")) <= F.length(abbr),
}
DEFAULT = ("vowel_consonant", "no_self_token")


def apply(rules: DataFrame, patterns: tuple[str, ...] = DEFAULT, variant: str = "abbr") -> DataFrame:
    """Rules that pass all patterns. variant: the column the vowel pattern reads, the matched part of the token where the learner allows misses."""
    for p in patterns:
        rules = rules.filter(PATTERNS[p](F.col(variant if p == "vowel_consonant" and variant in rules.columns else "abbr"), F.col("full")))
    return rules
