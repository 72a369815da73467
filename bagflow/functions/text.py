"""Helpers on text and urls, all as Spark columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def tokens(text: Column) -> Column:
    """Runs of letters of the lower-cased text."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}]+"), lambda w: w != "")


def ngrams(words: Column, n: int) -> Column:
    """Contiguous windows of n words, joined by blanks; none of a shorter list."""
    return F.when(F.size(words) >= n, F.transform(F.sequence(F.lit(1), F.size(words) - n + 1), lambda i: F.array_join(F.slice(words, i, F.lit(n)), " "))).otherwise(F.array().cast("array<string>"))


def stem(word: Column) -> Column:
    """Words of more than four letters lose a final ing, ed, es or s."""
    return F.when(F.length(word) > 4, F.regexp_replace(word, "(ing|ed|es|s)$", "")).otherwise(word)


def canonical_url(url: Column) -> Column:
    """Lower case, without scheme, www. or m. prefix, query and fragment."""
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(F.lower(url), "^[a-z]+://", ""), r"^(www\.|m\.)", ""), "[?#].*$", "")


def host(url: Column) -> Column:
    return F.regexp_extract(F.lower(url), "^[a-z]+://([^/?#]*)", 1)


def anchors(html: Column) -> Column:
    """(href, text) of the links of a page, in order."""
    pattern = F.lit(r'<a [^>]*href="([^"]*)"[^>]*>([^<]*)</a>')
    return F.arrays_zip(F.regexp_extract_all(html, pattern, F.lit(1)).alias("href"), F.regexp_extract_all(html, pattern, F.lit(2)).alias("text"))


def expand_query(term: Column) -> Column:
    """Variants of a query `type:k`: itself, its type, its number."""
    return F.array(term, F.substring_index(term, ":", 1), F.substring_index(term, ":", -1))
