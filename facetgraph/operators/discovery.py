"""From clusters to queries: entity sets, drill-down candidates, labels, equivalent nodes."""

from __future__ import annotations

from inspect import signature

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.graph import cut, drop, only, recover_queries, reduce_transitive
from .pages import cluster_pages, joined_pairs, link_sets, split_by_leaders


def cluster_entities(cluster: DataFrame, link: DataFrame, how: str = "none", entity_pattern: str = "^/item/", support: float = 0.5) -> DataFrame:
    """node, entity_id: entities that a cluster's pages link to.

    block: only those in the block that holds most of the cluster's entity links; support: without entities that
    more than `support` of all clusters link to, unless their own page is fuller without."""
    e = link.filter(F.col("dst").rlike(entity_pattern)).join(cluster.withColumnRenamed("url", "src"), "src")
    e = e.select("node", "block", F.regexp_extract("dst", r"(\d+)$", 1).cast("long").alias("entity_id"))
    if how == "block":
        count = e.groupBy("node", "block").agg(F.count("*").alias("_c"))
        best = count.withColumn("_r", F.row_number().over(Window.partitionBy("node").orderBy(F.desc("_c"), "block"))).filter("_r = 1")
        e = e.join(best.select("node", "block"), ["node", "block"])
    m = e.select("node", "entity_id").distinct()
    if how == "support":
        n = F.broadcast(cluster.select("node").distinct().agg(F.count("*").alias("_n")))
        often = m.groupBy("entity_id").agg(F.count("*").alias("_c")).join(n).filter(F.col("_c") > support * F.col("_n")).select("entity_id")
        m = m.join(often, "entity_id", "left_anti").select("node", "entity_id")
    return m


def drill_candidates(cluster: DataFrame, link: DataFrame, member: DataFrame, gamma: float = 0.95) -> DataFrame:
    """parent, child, overlap, child_n, containment: linked clusters whose entities lie in the parent's to gamma or more.

    Only linked pairs are compared, and of these only such where the parent is large enough to hold gamma of the child."""
    src, dst = cluster.select(F.col("url").alias("src"), F.col("node").alias("parent")), cluster.select(F.col("url").alias("dst"), F.col("node").alias("child"))
    linked = link.select("src", "dst").join(src, "src").join(dst, "dst").filter("parent <> child").select("parent", "child").distinct()
    n = cut(member.groupBy("node").agg(F.count("*").alias("child_n")))
    sized = linked.join(n.withColumnRenamed("node", "child"), "child").join(n.select(F.col("node").alias("parent"), F.col("child_n").alias("parent_n")), "parent")
    fits = cut(sized.filter(F.col("parent_n") / F.col("child_n") >= gamma).select("parent", "child"))
    kids = fits.join(member.withColumnRenamed("node", "child"), "child")
    both = kids.join(member.withColumnRenamed("node", "parent"), ["parent", "entity_id"]).groupBy("parent", "child").agg(F.count("*").alias("overlap"))
    out = both.join(n.withColumnRenamed("node", "child"), "child").withColumn("containment", F.col("overlap") / F.col("child_n"))
    return out.filter(F.col("containment") >= gamma).select("parent", "child", "overlap", "child_n", "containment")


def link_labels(link: DataFrame, dictionary: DataFrame | None = None) -> DataFrame:
    """src, dst, attr, value: the heading above a link and its anchor without a count; without a heading, a value that
    the dictionary(value, attr) knows."""
    value = F.trim(F.regexp_replace("anchor", r"\s*\(\d+\)$", ""))
    named = link.filter("heading is not null and anchor is not null").select("src", "dst", F.col("heading").alias("attr"), value.alias("value"))
    if dictionary is None:
        return named
    bare = link.filter("heading is null and anchor is not null").select("src", "dst", value.alias("value")).join(dictionary, "value").select("src", "dst", "attr", "value")
    return named.unionByName(bare)


def label_edges(candidates: DataFrame, cluster: DataFrame, labels: DataFrame) -> DataFrame:
    """Candidates with attr, value: the label that most links between the two clusters carry, ties to the smaller."""
    src, dst = cluster.select(F.col("url").alias("src"), F.col("node").alias("parent")), cluster.select(F.col("url").alias("dst"), F.col("node").alias("child"))
    votes = labels.join(src, "src").join(dst, "dst").groupBy("parent", "child", "attr", "value").agg(F.count("*").alias("_v"))
    best = votes.withColumn("_r", F.row_number().over(Window.partitionBy("parent", "child").orderBy(F.desc("_v"), "attr", "value"))).filter("_r = 1")
    return candidates.join(best.select("parent", "child", "attr", "value"), ["parent", "child"])


def fingerprints(member: DataFrame) -> DataFrame:
    """node, n, fx, fs: size, exclusive or and sum of the entities' hashes."""
    h = F.xxhash64("entity_id")
    return member.groupBy("node").agg(F.count("*").alias("n"), F.bit_xor(h).alias("fx"), F.sum(F.pmod(h, F.lit(1 << 40))).alias("fs"))


def same_entities(member: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs(node, canonical) whose entities are exactly the same."""
    n = member.groupBy("node").agg(F.count("*").alias("n"))
    own = pairs.join(member, "node").join(member.select(F.col("node").alias("canonical"), "entity_id"), ["canonical", "entity_id"])
    both = own.groupBy("node", "canonical").agg(F.count("*").alias("k"))
    return both.join(n, "node").join(n.select(F.col("node").alias("canonical"), F.col("n").alias("m")), "canonical").filter("k = n and k = m").select("node", "canonical")


def signatures(member: DataFrame, outgoing: DataFrame, rule: str) -> DataFrame:
    """node, n, fx, fs, out: what nodes must have in common to be one, by the rule entities or evidence."""
    f = fingerprints(member)
    if rule == "entities":
        return f.withColumn("out", F.lit(""))
    if rule != "evidence":
        raise ValueError(rule)
    out = outgoing.groupBy("node").agg(F.array_join(F.array_sort(F.collect_set("attr")), "|").alias("out"))
    return f.join(out, "node", "left").withColumn("out", F.coalesce("out", F.lit("")))


def equivalent_nodes(member: DataFrame, outgoing: DataFrame, rule: str = "evidence", exact: bool = True) -> DataFrame:
    """node, canonical: nodes with the same entities and, by the rule evidence, the same outgoing attributes
    (outgoing(node, attr) from the node's own pages). Rule entities compares entities only.

    Fingerprints say which nodes may be the same; with exact, their entities are then compared, and nodes whose
    fingerprints only collide stay apart."""
    f = signatures(member, outgoing, rule).select("node", F.min("node").over(Window.partitionBy("n", "fx", "fs", "out")).alias("canonical"))
    if not exact:
        return f
    f = cut(f)
    same = same_entities(member, f.filter("node <> canonical")).withColumnRenamed("canonical", "same")
    return f.join(same, "node", "left").select("node", F.coalesce("same", "node").alias("canonical"))


def _canonical_edges(edges: DataFrame, eq: DataFrame) -> DataFrame:
    p, c = eq.select(F.col("node").alias("parent"), F.col("canonical").alias("_p")), eq.select(F.col("node").alias("child"), F.col("canonical").alias("_c"))
    return edges.join(p, "parent").join(c, "child").select(F.col("_p").alias("parent"), F.col("_c").alias("child"), "attr", "value")


def merge_nodes(edges: DataFrame, eq: DataFrame) -> DataFrame:
    """edges(parent, child, attr, value) between canonical nodes, without loops."""
    return _canonical_edges(edges, eq).filter("parent <> child").distinct()


def loop_labels(edges: DataFrame, eq: DataFrame) -> DataFrame:
    """node, attr, value: labels of edges that lead back to their own node when equal nodes are merged; they hold there."""
    return _canonical_edges(edges, eq).filter("parent = child").select(F.col("parent").alias("node"), "attr", "value").distinct()


def propagate_predicates(member: DataFrame, nodes: DataFrame) -> DataFrame:
    """entity_id, attr, value from member(node, entity_id) and nodes(node, preds)."""
    p = nodes.select("node", F.explode("preds").alias("p")).select("node", F.substring_index("p", "=", 1).alias("attr"), F.expr("substring(p, instr(p, '=') + 1)").alias("value"))
    return member.join(p, "node").select("entity_id", "attr", "value").distinct()


def recover_offline(link: DataFrame, tau: float = 0.6, gamma: float = 0.95, df_max: float | None = 0.5, entity_filter: str = "none", rule: str = "evidence", cluster_how: str = "components", dictionary: DataFrame | None = None, how: str = "longest", entity_pattern: str = "^/item/") -> dict:
    """The offline method over a crawled site's links alone: nodes, edges, loops, member and recovered pairs."""
    options = {k: v for k, v in locals().items() if k != "link"}
    return recover_all(link, {"": options})[""]


def recover_all(link: DataFrame, settings: dict[str, dict]) -> dict[str, dict]:
    """recover_offline(link, **options) for each name: options of settings; steps whose options agree are done once."""
    link, done = cut(link), {}

    def once(step: str, o: dict, names: str, make):
        key = (step, *[o[n] if n != "dictionary" else id(o[n]) for n in names.split()])
        if key not in done:
            done[key] = only(make)
        return done[key]

    out = {}
    for name, given in settings.items():
        every = {k: p.default for k, p in signature(recover_offline).parameters.items() if k != "link"}
        if unknown := set(given) - set(every):
            raise TypeError(f"unknown options: {', '.join(sorted(unknown))}")
        out[name] = _recover(link, every | given, once)
    given_back = {t.written_to for r in out.values() for t in r.values() if hasattr(t, "written_to")}
    made = [t for x in done.values() for t in (x if isinstance(x, tuple) else (x,))]
    drop(link, *[t for t in made if t.written_to not in given_back])
    return out


def _recover(link: DataFrame, o: dict, once) -> dict:
    entity, tau = o["entity_pattern"], o["tau"]
    upto = "entity_pattern df_max"
    sets = once("sets", o, upto, lambda: cut(link_sets(link, entity, df_max=o["df_max"])))
    pages = link.filter(F.col("dst").rlike(entity)).select(F.col("src").alias("url")).distinct()
    cluster = once("components", o, upto + " tau", lambda: cut(cluster_pages(pages, joined_pairs(sets, tau))))
    if o["cluster_how"] == "leader":
        whole = cluster
        cluster = once("leader", o, upto + " tau", lambda: cut(split_by_leaders(whole, sets, tau)))
    upto += " tau cluster_how entity_filter"
    member = once("member", o, upto, lambda: cut(cluster_entities(cluster, link, o["entity_filter"], entity)))
    labels = link_labels(link, o["dictionary"])
    outgoing = labels.join(cluster.withColumnRenamed("url", "src"), "src").select("node", "attr").distinct()
    labelled = once("edges", o, upto + " gamma dictionary", lambda: cut(label_edges(drill_candidates(cluster, link, member, o["gamma"]), cluster, labels)))
    eq = once("eq", o, upto + " dictionary rule", lambda: cut(equivalent_nodes(member, outgoing, o["rule"])))
    own = once("own", o, upto + " dictionary rule", lambda: cut(member.join(eq, "node").select(F.col("canonical").alias("node"), "entity_id").distinct()))
    edges, loops = once("merged", o, upto + " gamma dictionary rule", lambda: (cut(merge_nodes(labelled, eq)), cut(loop_labels(labelled, eq))))
    nodes = only(lambda: cut(recover_queries(reduce_transitive(edges), eq.select(F.col("canonical").alias("node")).distinct(), loops, o["how"])))
    return {"cluster": cluster, "member": own, "edges": edges, "loops": loops, "nodes": nodes, "eq": eq, "recovered": propagate_predicates(own, nodes)}
