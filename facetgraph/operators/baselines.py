"""Other ways to entity/attribute pairs: addresses, entity pages, templates, breadcrumbs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.graph import components


def extract_from_urls(link: DataFrame, results: str | None = None) -> DataFrame:
    """entity_id, attr, value: predicates parsed from readable addresses, for the entities listed there (in the block
    `results` only, where the site's layout is known)."""
    e = link.filter(F.col("dst").rlike("^/item/"))
    e = e.filter(F.col("block") == results) if results else e
    steps = F.filter(F.split(F.substring_index("src", "?", 1), "/"), lambda s: s.contains("="))
    p = e.select(F.regexp_extract("dst", r"(\d+)$", 1).cast("long").alias("entity_id"), F.explode(steps).alias("p"))
    return p.select("entity_id", F.substring_index("p", "=", 1).alias("attr"), F.regexp_replace(F.expr("substring(p, instr(p, '=') + 1)"), "%23", "#").alias("value")).distinct()


def render_entity_pages(hidden: DataFrame, facets: list[str], paths: list[list[str]] | None = None) -> DataFrame:
    """entity_id, url, html: pages that print all facets, or (paths given) a breadcrumb for each list of facets, and a
    button to buy. No paths: nothing of the query stands on the page."""

    def items(f: str):
        return F.array_join(F.transform(F.col(f), lambda v: F.concat(F.lit(f"<li>{f}: "), v, F.lit("</li>"))), "")

    lists = [facets] if paths is None else paths
    rows = [F.concat(F.lit("<ul>"), *[items(f) for f in shown], F.lit("</ul>")) for shown in lists]
    head = F.concat(F.lit("<h1>Item "), F.col("entity_id").cast("string"), F.lit("</h1>"))
    return hidden.select("entity_id", F.concat(F.lit("/item/"), F.col("entity_id").cast("string")).alias("url"), F.concat(head, *rows, F.lit('<button class="buy">Add to cart</button>')).alias("html"))


def extract_from_entity_pages(pages: DataFrame, pattern: str = r"<li>([a-z_0-9]+): ([^<]*)</li>") -> DataFrame:
    """entity_id, attr, value by regular expression."""
    z = F.arrays_zip(F.regexp_extract_all("html", F.lit(pattern), F.lit(1)).alias("a"), F.regexp_extract_all("html", F.lit(pattern), F.lit(2)).alias("v"))
    return pages.select("entity_id", F.explode(z).alias("z")).select("entity_id", F.col("z.a").alias("attr"), F.col("z.v").alias("value")).distinct()


def template_extract(link: DataFrame, facet: str, pager: str | None = None) -> DataFrame:
    """entity_id, attr, value by a hand-made template: the heading and anchor of a link in the site's block `facet` name
    the list it leads to, and hold for all entities listed there, on every page that its block `pager` joins; pages aren't
    compared."""
    value = F.trim(F.regexp_replace("anchor", r"\s*\(\d+\)$", ""))
    named = link.filter((F.col("block") == facet) & F.col("heading").isNotNull()).select(F.col("dst").alias("src"), F.col("heading").alias("attr"), value.alias("value")).distinct()
    e = link.filter(F.col("dst").rlike("^/item/")).select("src", F.regexp_extract("dst", r"(\d+)$", 1).cast("long").alias("entity_id"))
    if pager:
        turned = components(link.filter(F.col("block") == pager).select(F.col("src").alias("a"), F.col("dst").alias("b"))).withColumnRenamed("id", "src")
        first = lambda df: df.join(turned, "src", "left").withColumn("src", F.coalesce("comp", "src")).drop("comp")
        named, e = first(named).distinct(), first(e)
    return e.join(named, "src").select("entity_id", "attr", "value").distinct()


def missing_pairs(found: DataFrame, truth: DataFrame) -> DataFrame:
    """attr, missing, total: hidden pairs that a method misses."""
    key = ["entity_id", "attr", "value"]
    t = truth.distinct()
    lost = t.join(found.select(*key).distinct(), key, "left_anti").groupBy("attr").agg(F.count("*").alias("missing"))
    return t.groupBy("attr").agg(F.count("*").alias("total")).join(lost, "attr", "left").select("attr", F.coalesce("missing", F.lit(0)).cast("long").alias("missing"), "total")
