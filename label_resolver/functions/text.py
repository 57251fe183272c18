"""Titles: extraction, cleaning and tokens, as Catalyst expressions."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column
from pyspark.sql import functions as F

#: A token is a run of letters and digits; a number sign followed by digits stays attached (``brand#2``).
TOKEN = r"[\p{L}\p{N}]+(?:#\p{N}+)?"
JUNK = "%*#$&!|<>"
# The character references that titles carry.
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def unescape(c: Column | str) -> Column:
    out = col(c)
    for name, char in ENTITIES:
        out = F.replace(out, F.lit(name), F.lit(char))
    return out


def title_from_html(c: Column | str) -> Column:
    return F.trim(unescape(F.regexp_extract(col(c), r"(?is)<title[^>]*>(.*?)</title>", 1)))


def title_from_json(c: Column | str, key: str = "page title") -> Column:
    return F.get_json_object(col(c), f"$['{key}']")


def site(url: Column | str) -> Column:
    return F.parse_url(col(url), F.lit("HOST"))


def attr(attrs: Column | str, name: str) -> Column:
    """An attribute of a ragged record; null where the record lacks it."""
    return F.try_element_at(col(attrs), F.lit(name))


def clean(c: Column | str, mode: str = "literal", junk: str = JUNK) -> Column:
    """Lower case with junk symbols as blanks; both modes give the same string.

    ``literal`` maps characters one by one, ``regex`` runs the pattern engine.
    """
    low = F.lower(col(c))
    if mode == "literal":
        return F.translate(low, junk, " " * len(junk))
    return F.regexp_replace(low, "[" + "".join("\\" + x for x in junk) + "]", " ")


def has(c: Column | str, literal: str) -> Column:
    return F.contains(col(c), F.lit(literal))


def normalise_rules(c: Column | str, rules: Iterable[tuple[str, str]]) -> Column:
    """Ordered pattern rules, e.g. joining a number with its unit, before tokens are taken."""
    out = col(c)
    for pattern, replacement in rules:
        out = F.regexp_replace(out, pattern, replacement)
    return out


def tokens(c: Column | str, pattern: str = TOKEN) -> Column:
    return F.regexp_extract_all(F.lower(col(c)), F.lit(pattern), F.lit(0))


def _runs(words: Column, n: int) -> Column:
    return F.transform(F.sequence(F.lit(1), F.size(words) - (n - 1)), lambda i: F.array_join(F.slice(words, i, F.lit(n)), "_"))


def token_set(c: Column | str, ngrams: Iterable[int] = (1,), pattern: str = TOKEN) -> Column:
    """Sorted distinct tokens; with ``ngrams`` also runs of n words joined by ``_``, which carry word order."""
    words = tokens(c, pattern)
    parts = []
    for n in ngrams:
        if n == 1:
            parts.append(words)
        else:
            runs = _runs(words, n)
            parts.append(F.when(F.size(words) >= n, runs).otherwise(F.array().cast("array<string>")))
    return F.array_sort(F.array_distinct(parts[0] if len(parts) == 1 else F.concat(*parts)))


def key_of(tokens_col: Column | str) -> Column:
    """The canonical string of a token set: equal sets, equal strings."""
    return F.array_join(F.array_sort(F.array_distinct(col(tokens_col))), " ")
