"""Names: normal form, tokens, grams, code-like names, canonical URLs, adjective synonyms."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# The partial synonym corpus, adjective by adjective.
ADJECTIVES = {"small": "little", "hot": "warm", "old": "aged", "red": "crimson", "cold": "chilly", "blue": "azure", "large": "big", "new": "fresh"}

CODE_NAME = r"^([A-Za-z]+[#_/-]?)?[0-9][0-9A-Za-z#_-]*$"


def normalise(name: Column) -> Column:
    """Camel case split, other characters than letters and digits to one space, lower case, trimmed."""
    split = F.regexp_replace(name, "([a-z0-9])([A-Z])", "$1 $2")
    return F.lower(F.trim(F.regexp_replace(split, "[^A-Za-z0-9]+", " ")))


def tokens(name: Column) -> Column:
    """Distinct tokens of the normal form; none for an empty name."""
    return F.filter(F.array_distinct(F.split(normalise(name), " ")), lambda x: x != "")


def grams(name: Column, n: int = 3) -> Column:
    """Distinct character n-grams; a shorter name is its own only gram."""
    starts = F.sequence(F.lit(1), F.greatest(F.length(name) - (n - 1), F.lit(1)))
    return F.array_distinct(F.transform(starts, lambda i: F.substring(name, i, F.lit(n))))


def is_code(name: Column) -> Column:
    return name.rlike(CODE_NAME)


def swap_adjective(name: Column) -> Column:
    """The name with its first word replaced from the corpus; null where the corpus has none."""
    first = F.substring_index(name, " ", 1)
    known = F.create_map(*[F.lit(x) for pair in ADJECTIVES.items() for x in pair])
    other = F.try_element_at(known, first)
    return F.concat(other, F.substring(name, F.length(first) + 1, F.length(name)))


def canonical_url(url: Column) -> Column:
    """Host and path only: scheme, leading www. or m., query and fragment are dropped."""
    return F.regexp_replace(F.regexp_replace(url, "^[a-z]+://(www\\.|m\\.)?", ""), "[?#][^\n]*\\z", "")


def draw(seed: Column | str, e: Column, modulus: int) -> Column:
    """A repeatable draw in [0, modulus) from a salted md5; the same on every attempt of a task."""
    salt = F.lit(seed) if isinstance(seed, str) else seed
    return F.conv(F.substring(F.md5(F.concat(salt, F.lit("|"), e)), 1, 8), 16, 10).cast("long") % modulus
