"""Text functions as column expressions: addresses, tokens, n-grams, numbers, md5 draws."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The same text in Java's and RE2's syntax, so that both engines cut the same tokens.
TOKEN = r"[\p{L}\p{M}]+|[0-9]+|[^\s\p{L}\p{M}0-9]"
EMAIL = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z][A-Za-z]+"
WEB = r"(https?://|www\.)[^\s<>]+"
STRIPPED = r"<addr>|[0-9]|\p{P}|\p{S}"


def tokenize(c: Column | str, lower: bool = True) -> Column:
    """Letter runs, digit runs and single other characters."""
    c = F.col(c) if isinstance(c, str) else c
    return F.regexp_extract_all(F.lower(c) if lower else c, F.lit(f"({TOKEN})"), F.lit(1))


def mask_addresses(c: Column | str) -> Column:
    """E-mail and web addresses replaced by a placeholder."""
    return F.regexp_replace(F.regexp_replace(c, EMAIL, "<addr>"), WEB, "<addr>")


def strip_numbers(c: Column | str) -> Column:
    """Masked text without placeholders, digits, punctuation and symbols; blanks collapsed."""
    return F.trim(F.regexp_replace(F.regexp_replace(c, STRIPPED, " "), r"\s+", " "))


def numbers(c: Column | str) -> Column:
    return F.regexp_extract_all(c, F.lit("([0-9]+)"), F.lit(1))


def number_share(own: Column, other: Column) -> Column:
    """Share of ``own``'s numbers (as a multiset) that ``other`` matches; 1 where there are none."""
    count = lambda x, v: F.size(F.filter(x, lambda y: y == v))
    matched = F.aggregate(F.array_distinct(own), F.lit(0), lambda acc, v: acc + F.least(count(own, v), count(other, v)))
    return F.when(F.size(own) == 0, F.lit(1.0)).otherwise(matched / F.size(own))


def ngrams(tok: Column | str, n: int) -> Column:
    """All n-grams of an array of tokens, joined by blanks; none where it is shorter. An expression is evaluated once a row, not once an n-gram."""
    of = lambda t: F.when(F.size(t) >= n, F.transform(F.sequence(F.lit(1), F.size(t) - (n - 1)), lambda i: F.array_join(F.slice(t, i, n), " "))).otherwise(F.array().cast("array<string>"))
    return of(F.col(tok)) if isinstance(tok, str) else F.get(F.transform(F.array(tok), of), F.lit(0))


def draw(c: Column, modulo: int) -> Column:
    """A number below ``modulo`` from the md5 of a value's text: the same in every engine and run."""
    return F.conv(F.substring(F.md5(c.cast("string")), 1, 8), 16, 10).cast("long") % modulo
