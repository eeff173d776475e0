"""Checks of a generated or crawled site, and the classes of a list page's links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .pages import classify_pages


def validate_site(link: DataFrame, page_query: DataFrame) -> DataFrame:
    """rule, url: list pages that serve several queries (shared_page), links to list pages that don't exist
    (dangling: links under a heading, and those of a pager, lead to lists), and pages that list a link twice in a block (twice)."""
    shared = page_query.groupBy("url").agg(F.count_distinct("query").alias("n")).filter("n > 1").select(F.lit("shared_page").alias("rule"), "url")
    to_list = link.filter(F.col("heading").isNotNull() | F.col("anchor").rlike(r"^\d+$")).select(F.col("dst").alias("url")).distinct()
    dangling = to_list.join(page_query.select("url"), "url", "left_anti").select(F.lit("dangling").alias("rule"), "url")
    twice = link.groupBy("src", "dst", "block").agg(F.count("*").alias("n")).filter("n > 1").select(F.lit("twice").alias("rule"), F.col("src").alias("url"))
    return shared.unionByName(dangling).unionByName(twice)


def split_links(link: DataFrame, entity_pattern: str = "^/item/") -> DataFrame:
    """The links of list pages with a class: E to entities, Q to list pages, L to anything else."""
    kind = classify_pages(link, entity_pattern)
    lists = kind.filter("kind = 'list'").select(F.col("url").alias("src"))
    target = kind.select(F.col("url").alias("dst"), "kind")
    cls = F.when(F.col("kind") == "entity", "E").when(F.col("kind") == "list", "Q").otherwise("L")
    return link.join(lists, "src", "left_semi").join(target, "dst").select("src", "dst", cls.alias("class"))
