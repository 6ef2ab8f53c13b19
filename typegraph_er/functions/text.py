"""Text functions as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LETTERS = "[^\\p{L}]+"


def words(c: Column, pattern: str = " +") -> Column:
    """Lower-case non-empty parts; null stays null."""
    return F.array_remove(F.split(F.lower(c), pattern), "")


def letter_words(c: Column) -> Column:
    return words(c, LETTERS)


def grams(c: Column, q: int) -> Column:
    """Distinct q-grams of a text padded with q - 1 marks at both ends; null stays null."""
    p = F.concat(F.lit("#" * (q - 1)), F.lower(c), F.lit("$" * (q - 1)))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(c) + (q - 1)), lambda i: F.substr(p, i, F.lit(q))))


def normalise_name(c: Column) -> Column:
    """Lower case, 'family, given' turned round, the given name cut to its initial."""
    n = F.trim(F.lower(c))
    n = F.when(n.contains(","), F.concat_ws(" ", F.trim(F.substring_index(n, ",", -1)), F.trim(F.substring_index(n, ",", 1)))).otherwise(n)
    parts = F.split(n, " +")
    return F.when(F.size(parts) < 2, n).otherwise(F.concat(F.substring(parts[0], 1, 1), F.lit(" "), F.element_at(parts, -1)))


def strip_html(c: Column) -> Column:
    bare = F.regexp_replace(c, "(?is)<(script|style)[^>]*>.*?</\\1>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, "<[^>]*>", " "), "\\s+", " "))


def host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, "^[a-zA-Z]+://([^/?#:]+)", 1))


def url_path(url: Column) -> Column:
    """Path without query, fragment, ending and final slash."""
    p = F.regexp_extract(url, "^[a-zA-Z]+://[^/?#]+([^?#]*)", 1)
    return F.regexp_replace(F.regexp_replace(p, "\\.html?$", ""), "/+$", "")
