"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KEY = ["entity_id", "attr", "value"]


def precision_recall(recovered: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n_recovered, n_truth, n_both, precision (null when nothing was recovered), recall (null without truth)."""
    both = recovered.select(*KEY).distinct().withColumn("m", F.lit(1)).join(truth.select(*KEY).distinct().withColumn("r", F.lit(1)), KEY, "full_outer")
    c = both.agg(F.count("m").alias("n_recovered"), F.count("r").alias("n_truth"), F.count(F.when(F.col("m").isNotNull() & F.col("r").isNotNull(), 1)).alias("n_both"))
    share = lambda d: F.when(F.col(d) > 0, F.col("n_both") / F.col(d))
    return c.select("*", share("n_recovered").alias("precision"), share("n_truth").alias("recall"))


def uncovered_counts(pairs: DataFrame) -> DataFrame:
    """entities, attribute names, attribute values and pairs."""
    return pairs.agg(F.count_distinct("entity_id").alias("entities"), F.count_distinct("attr").alias("attributes"), F.count_distinct("attr", "value").alias("attribute_values"), F.count_distinct(*KEY).alias("pairs"))


def overhead(log: DataFrame) -> DataFrame:
    """crawled_pages (different pages fetched) and page_scans (link extractions, repeats included)."""
    return log.agg(F.count_distinct(F.when(F.col("op") == "fetch", F.col("url"))).alias("crawled_pages"), F.count(F.when(F.col("op") == "scan", 1)).alias("page_scans"))


def cost_curve(log: DataFrame, found: DataFrame) -> DataFrame:
    """round, pages, scans, pairs so far; found(entity_id, attr, value, round) by first discovery. Windows run over rounds only."""
    from pyspark.sql import Window

    cost = log.groupBy("round").agg(F.count(F.when(F.col("op") == "fetch", 1)).alias("p"), F.count(F.when(F.col("op") == "scan", 1)).alias("s"))
    new = found.groupBy(*KEY).agg(F.min("round").alias("round")).groupBy("round").agg(F.count("*").alias("k"))
    w = Window.orderBy("round")
    r = cost.join(new, "round", "full_outer").na.fill(0)
    return r.select("round", F.sum("p").over(w).alias("pages"), F.sum("s").over(w).alias("scans"), F.sum("k").over(w).alias("pairs"))


def waste_ratio(log: DataFrame, queries: DataFrame) -> DataFrame:
    """Pages for each different query."""
    return log.filter("op = 'fetch'").agg(F.count_distinct("url").alias("pages")).join(queries.agg(F.count("*").alias("queries"))).select("pages", "queries", (F.col("pages") / F.col("queries")).alias("pages_per_query"))


def linearity(points: DataFrame) -> DataFrame:
    """slope, r2 of pages against pairs."""
    return points.agg(F.regr_slope("pages", "pairs").alias("slope"), F.regr_r2("pages", "pairs").alias("r2"))


def cluster_quality(cluster: DataFrame, truth: DataFrame) -> DataFrame:
    """Purity and pairwise precision and recall, from the table of clusters against true queries; truth(url, query).

    Null where there is nothing to share: no pages, or no cluster (query) of two pages."""
    cell = cluster.join(truth, "url").groupBy("node", "query").agg(F.count("*").alias("c"))
    two = lambda c: c * (c - 1) / 2
    top = cell.groupBy("node").agg(F.max("c").alias("m"), F.sum("c").alias("n"))
    a = top.agg(F.sum("m").alias("m"), F.sum("n").alias("n"), F.sum(two(F.col("n"))).alias("pc"))
    b = cell.groupBy("query").agg(F.sum("c").alias("n")).agg(F.sum(two(F.col("n"))).alias("pq"))
    c = cell.agg(F.sum(two(F.col("c"))).alias("pb"))
    return a.join(b).join(c).select(F.try_divide("m", "n").alias("purity"), F.try_divide("pb", "pc").alias("pair_precision"), F.try_divide("pb", "pq").alias("pair_recall"))


def edge_quality(edges: DataFrame, truth: DataFrame) -> DataFrame:
    """n_edges, n_truth, n_both, precision, recall of edges(parent, child) over queries as text, against truth(parent, child)."""
    key = ["parent", "child"]
    both = edges.select(*key).distinct().withColumn("m", F.lit(1)).join(truth.select(*key).distinct().withColumn("r", F.lit(1)), key, "full_outer")
    c = both.agg(F.count("m").alias("n_edges"), F.count("r").alias("n_truth"), F.count(F.col("m") + F.col("r")).alias("n_both"))
    share = lambda d: F.when(F.col(d) > 0, F.col("n_both") / F.col(d))
    return c.select("*", share("n_edges").alias("precision"), share("n_truth").alias("recall"))


def accuracy_curve(log: DataFrame, found: DataFrame, truth: DataFrame) -> DataFrame:
    """tick, pages, n_found, precision, recall after each tick; log(url, tick) of fetches, found(entity_id, attr, value, tick).

    Windows run over ticks only."""
    from pyspark.sql import Window

    first = found.groupBy(*KEY).agg(F.min("tick").alias("tick"))
    hit = first.join(truth.select(*KEY).distinct().withColumn("_t", F.lit(1)), KEY, "left")
    new = hit.groupBy("tick").agg(F.count("*").alias("m"), F.count("_t").alias("b"))
    cost = log.groupBy("tick").agg(F.count_distinct("url").alias("p"))
    n = F.broadcast(truth.select(*KEY).distinct().agg(F.count("*").alias("n")))
    w = Window.orderBy("tick")
    r = cost.join(new, "tick", "full_outer").na.fill(0).join(n)
    m, b = F.sum("m").over(w), F.sum("b").over(w)
    return r.select("tick", F.sum("p").over(w).alias("pages"), m.alias("n_found"), F.when(m > 0, b / m).alias("precision"), F.try_divide(b, F.col("n")).alias("recall"))
