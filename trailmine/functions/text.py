"""Tokens of free text, HTML titles and URLs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Words too generic to be keywords.
GENERIC = ("about", "after", "also", "been", "from", "have", "into", "more", "other", "over", "some", "than", "that", "their", "them", "then", "there", "these", "they", "this", "were", "what", "when", "which", "will", "with", "would", "your")


def tokens(text: Column, least: int = 4) -> Column:
    """Distinct lower-case ASCII words of a least length that are not generic."""
    words = F.filter(F.split(F.lower(text), "[^a-z]+"), lambda w: F.length(w) >= least)
    return F.array_sort(F.array_except(F.array_distinct(words), F.array(*[F.lit(g) for g in GENERIC])))


def html_title(html: Column) -> Column:
    return F.trim(F.regexp_extract(html, r"(?is)<title[^>]*>(.*?)</title>", 1))


def url_host(url: Column) -> Column:
    return F.parse_url(url, F.lit("HOST"))


def url_first_segment(url: Column) -> Column:
    return F.regexp_extract(F.parse_url(url, F.lit("PATH")), "^/([^/]*)", 1)
