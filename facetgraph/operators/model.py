"""Queries over the hidden table: evaluation, inclusion, drill-down and checks of the model's assumptions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def evaluate_query(pairs: DataFrame, preds: list[tuple[str, str]]) -> DataFrame:
    """entity_id of the entities of pairs(entity_id, attr, value) that meet all predicates; no predicate: all entities."""
    if not preds:
        return pairs.select("entity_id").distinct()
    hit = reduce(lambda a, b: a | b, [(F.col("attr") == a) & (F.col("value") == v) for a, v in preds])
    return pairs.filter(hit).groupBy("entity_id").agg(F.count_distinct("attr", "value").alias("k")).filter(F.col("k") == len(set(preds))).select("entity_id")


def evaluate_queries(pairs: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, entity_id for queries(query_id, preds array<struct<attr, value>>), none of them empty."""
    q = queries.select("query_id", F.size(F.array_distinct("preds")).alias("k"), F.explode(F.array_distinct("preds")).alias("p")).select("query_id", "k", "p.attr", "p.value")
    return q.join(pairs.distinct(), ["attr", "value"]).groupBy("query_id", "k", "entity_id").agg(F.count("*").alias("c")).filter("c = k").select("query_id", "entity_id")


def query_included(member: DataFrame, a, b) -> DataFrame:
    """One row, included: whether every entity of node a is one of node b; member(node, entity_id)."""
    x, y = member.filter(F.col("node") == a).select("entity_id"), member.filter(F.col("node") == b).select("entity_id")
    return x.join(y, "entity_id", "left_anti").agg((F.count("*") == 0).alias("included"))


def syntactic_included(p, q) -> F.Column:
    """Whether predicates p contain all of q, so that p's result lies in q's."""
    return F.size(F.array_except(q, p)) == 0


def relation_kind(p, q) -> F.Column:
    """How q relates to p: drill_down (one more), roll_up (one fewer), skip (more apart, nested), same, sideways."""
    more, less = F.size(F.array_except(q, p)), F.size(F.array_except(p, q))
    return F.when((more == 0) & (less == 0), "same").when((more == 1) & (less == 0), "drill_down").when((more == 0) & (less == 1), "roll_up").when((more == 0) | (less == 0), "skip").otherwise("sideways")


def drill_downs(pairs: DataFrame, preds: list[tuple[str, str]]) -> DataFrame:
    """attr, value, n: the refinements of a query by attributes it doesn't use, and their result sizes."""
    used = [a for a, _ in preds]
    rest = pairs.join(evaluate_query(pairs, preds), "entity_id", "left_semi").distinct()
    return (rest.filter(~F.col("attr").isin(used)) if used else rest).groupBy("attr", "value").agg(F.count("*").alias("n"))


def drill_downs_of_all(pairs: DataFrame) -> DataFrame:
    """parent (attr=value), attr, value, n: the refinements of every query of one predicate, by other attributes."""
    p = pairs.distinct()
    a = p.select("entity_id", F.col("attr").alias("_a"), F.concat("attr", F.lit("="), "value").alias("parent"))
    return a.join(p, "entity_id").filter("_a <> attr").groupBy("parent", "attr", "value").agg(F.count("*").alias("n"))


def inclusions(pairs: DataFrame, member: DataFrame) -> DataFrame:
    """child, parent, included for each of pairs(child, parent): whether all entities of the child are the parent's, in one join."""
    n = member.groupBy(F.col("node").alias("child")).agg(F.count("*").alias("n"))
    both = pairs.join(member.withColumnRenamed("node", "child"), "child").join(member.withColumnRenamed("node", "parent"), ["parent", "entity_id"]).groupBy("parent", "child").agg(F.count("*").alias("k"))
    return pairs.join(n, "child", "left").join(both, ["parent", "child"], "left").select("child", "parent", (F.coalesce("n", F.lit(0)) == F.coalesce("k", F.lit(0))).alias("included"))


def path_explosion(met: DataFrame, page_size: int = 20) -> DataFrame:
    """One row from conjunctions met(preds, entity_id): conjunctions, click_paths (k! orders of k predicates), and list
    pages when each conjunction is crawled once (ideal), once from each parent (online), in each order (offline)."""
    size = met.groupBy("preds").agg(F.count("*").alias("n"))
    k, n_pages = F.size("preds"), F.ceil(F.col("n") / page_size)
    total = lambda c: F.sum(c).cast("long")
    return size.agg(F.count("*").alias("conjunctions"), total(F.factorial(k)).alias("click_paths"), total(n_pages).alias("ideal_pages"), total(n_pages * F.greatest(k, F.lit(1))).alias("online_pages"), total(F.factorial(k) * n_pages).alias("offline_pages"))


def roll_ups(preds: list[tuple[str, str]]) -> list[list[tuple[str, str]]]:
    return [preds[:i] + preds[i + 1 :] for i in range(len(preds))]


def facet_lattice(wide: DataFrame, facets: list[str]) -> DataFrame:
    """gid, the facets, n: every non-empty conjunction with its size, in one cube; a facet is null where unused (see gid)."""
    return wide.cube(*facets).agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


def check_disjoint_pages(page_query: DataFrame) -> DataFrame:
    """url, n of pages that serve several queries; page_query(url, query)."""
    return page_query.groupBy("url").agg(F.count_distinct("query").alias("n")).filter("n > 1")


def check_monotone(edges: DataFrame, member: DataFrame) -> DataFrame:
    """parent, child, entity_id: entities of a child that its parent lacks."""
    kid = edges.select("parent", "child").distinct().join(member.withColumnRenamed("node", "child"), "child")
    return kid.join(member.withColumnRenamed("node", "parent"), ["parent", "entity_id"], "left_anti").select("parent", "child", "entity_id")


def check_one_step(edges: DataFrame, truth: DataFrame) -> DataFrame:
    """n, n_one_step, rate over edges(parent, child) with truth(node, preds)."""
    p, c = truth.select(F.col("node").alias("parent"), F.col("preds").alias("pp")), truth.select(F.col("node").alias("child"), F.col("preds").alias("cp"))
    one = (relation_kind(F.col("pp"), F.col("cp")) == "drill_down").cast("long")
    return edges.join(p, "parent").join(c, "child").agg(F.count("*").alias("n"), F.sum(one).alias("n_one_step"), F.avg(one).alias("rate"))


def coverage_of_root(pairs: DataFrame, root: DataFrame) -> DataFrame:
    """entity_id of entities that the root's list lacks."""
    return pairs.select("entity_id").distinct().join(root, "entity_id", "left_anti")
