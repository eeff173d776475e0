"""Addresses: normal form, canonical query, presentation variants."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def normalise_url(c) -> F.Column:
    """Host and path without scheme, www./m./blog., query, fragment, .html and final slash, in lower case."""
    c = F.lower(F.regexp_replace(F.regexp_replace(c, r"[?#].*$", ""), r"^[a-zA-Z]+://", ""))
    return F.regexp_replace(F.regexp_replace(c, r"^(www|m|blog)\.", ""), r"(\.html)?/*$", "")


def canonical_query(c) -> F.Column:
    """The sorted different predicates of a readable address, joined by &; order, sort and page don't count."""
    steps = F.filter(F.split(F.substring_index(c, "?", 1), "/"), lambda s: s.contains("="))
    return F.array_join(F.array_sort(F.array_distinct(F.transform(steps, lambda s: F.regexp_replace(s, "%23", "#")))), "&")


def strip_presentation(c, params=("sort", "page", "ref", "utm_source")) -> F.Column:
    """The address without the named query parameters."""
    head, tail = F.substring_index(c, "?", 1), F.when(F.instr(c, "?") > 0, F.substring_index(c, "?", -1)).otherwise("")
    keep = F.filter(F.split(tail, "&"), lambda p: (p != "") & ~F.substring_index(p, "=", 1).isin(*params))
    return F.concat(head, F.when(F.size(keep) > 0, F.concat(F.lit("?"), F.array_join(keep, "&"))).otherwise(F.lit("")))


def url_redundancy(pages: DataFrame, url: str = "url") -> DataFrame:
    """query, n_urls, n_paths: addresses and click orders for each canonical query."""
    return pages.groupBy(canonical_query(F.col(url)).alias("query")).agg(F.count_distinct(url).alias("n_urls"), F.count_distinct(F.substring_index(url, "?", 1)).alias("n_paths"))
