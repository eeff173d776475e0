"""Queries of the experiment workloads, graph operators, sources and streams, with SQL twins where SQL can say the same."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from . import experiments
from .catalogue import PAIRS, WIDE, _conj_sql, _paths_sql
from .operators import discovery, metrics, minhash, pages, site_checks
from .plans import graph, online
from .relational import replay
from .sites import FACETS, SiteConfig, conjunctions, generate_site, hidden_table, table, truth_pairs
from .sources import explore_site
from .streaming import events, forest

Q: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def _edges_sql(site: str) -> str:
    """Each non-empty conjunction and each way to leave out one predicate."""
    text = lambda c: " || '&' || ".join(f"'{f}=' || \"{f}\"" for f in c) or "''"
    parts = []
    for k in range(1, len(FACETS[site]) + 1):
        for c in combinations(sorted(FACETS[site]), k):
            for f in c:
                rest = [x for x in c if x != f]
                parts.append(f"SELECT DISTINCT {text(rest)} parent, {text(c)} child, '{f}' attr, \"{f}\" \"value\" FROM w")
    return f"WITH w AS ({WIDE[site]}) " + " UNION ALL ".join(parts)


# Recovery on the larger sites; S4 whole, the others from lists of one or two predicates, which reach every pair.
for _site, _depth in (("s3", 1), ("s5", 1), ("s6", 2)):
    query(f"recovered_offline_{_site}", PAIRS[_site])(lambda s, d, site=_site, depth=_depth: discovery.recover_offline(generate_site(s, d, site, SiteConfig(max_depth=depth, page_size=100)).link)["recovered"])


query("recovered_offline_s4", PAIRS["s4"])(lambda s, d: discovery.recover_offline(generate_site(s, d, "s4", SiteConfig(opaque=True)).link)["recovered"])
query("recovered_online_s4", PAIRS["s4"])(lambda s, d: experiments.crawl(s, d, "s4", SiteConfig(sorts=2))["recovered"])


# The four facets of S3 that several values make hard, at full depth: merged nodes keep the labels of all their queries.
_FOUR = ["segment", "priority", "year", "status"]
query("recovered_offline_s3_lattice", f"SELECT * FROM ({PAIRS['s3']}) WHERE attr <> 'nation'")(lambda s, d: discovery.recover_offline(generate_site(s, d, "s3", SiteConfig(max_depth=2, page_size=100), _FOUR).link)["recovered"])


@query("recovered_online_s3", PAIRS["s3"])
def _online_s3(s, d):
    return experiments.crawl(s, d, "s3", SiteConfig(max_depth=1, page_size=100))["recovered"]


@query("recovered_online_any_seed_s1", PAIRS["s1"])
def _any_seed(s, d):
    """One list page by the hash of its opaque address suffices."""
    link = generate_site(s, d, "s1", SiteConfig(opaque=True)).link
    return online.run_online(link, online.seed_pages(link, "random_k"))["recovered"]


@query("site_violations_s2", "SELECT '' rule, '' url WHERE false")
def _validate(s, d):
    g = generate_site(s, d, "s2")
    return site_checks.validate_site(g.link, g.list_page.select("url", F.array_join(F.array_sort("path"), "&").alias("query")))


@query("split_links_s2", f"SELECT 'E' AS class, CAST(sum(n) AS BIGINT) n FROM ({_paths_sql('s2')}) UNION ALL SELECT 'L', CAST(8 * sum(ceil(n / 20.0)) AS BIGINT) FROM ({_paths_sql('s2')})")
def _split(s, d):
    return site_checks.split_links(generate_site(s, d, "s2").link).filter("class <> 'Q'").groupBy("class").agg(F.count("*").alias("n"))


query("reduced_edges_s2", _edges_sql("s2"))(lambda s, d: experiments.recovered_edges(s, d, "s2").distinct())
query("lattice_edges_s4", _edges_sql("s4"))(lambda s, d: experiments.lattice_edges(conjunctions(hidden_table(s, d, "s4"), FACETS["s4"]).select("preds").distinct()))


@query("edge_quality_s1")
def _edge_quality(s, d):
    truth = experiments.lattice_edges(conjunctions(hidden_table(s, d, "s1"), FACETS["s1"]).select("preds").distinct())
    return metrics.edge_quality(experiments.recovered_edges(s, d, "s1"), truth)


@query("dag_vs_tree_counts", f"SELECT (SELECT CAST(count(*) AS BIGINT) FROM ({_conj_sql('s4')})) dag_nodes, (SELECT CAST(count(*) AS BIGINT) FROM ({_paths_sql('s4')})) tree_nodes, (SELECT CAST(sum(ceil(n / 20.0)) AS BIGINT) FROM ({_conj_sql('s4')})) dag_pages, (SELECT CAST(sum(ceil(n / 20.0)) AS BIGINT) FROM ({_paths_sql('s4')})) tree_pages")
def _dag_tree(s, d):
    """A conjunction of k predicates is one node of the DAG and k! of the tree."""
    size = conjunctions(hidden_table(s, d, "s4"), FACETS["s4"]).groupBy("preds").agg(F.count("*").alias("n"))
    ways, n_pages = F.factorial(F.size("preds")), F.ceil(F.col("n") / 20)
    return size.agg(F.count("*").alias("dag_nodes"), F.sum(ways).alias("tree_nodes"), F.sum(n_pages).alias("dag_pages"), F.sum(ways * n_pages).alias("tree_pages"))


query("jaccard_clusters_pages", "WITH RECURSIVE l AS (SELECT DISTINCT url, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\">', 1)) dst FROM pages), n AS (SELECT url, count(*) n FROM l GROUP BY 1), p AS (SELECT a.url x, b.url y, count(*) k FROM l a JOIN l b ON a.dst = b.dst AND a.url <> b.url GROUP BY 1, 2), e AS (SELECT x, y FROM p JOIN n a ON a.url = x JOIN n b ON b.url = y WHERE k >= 0.6 * (a.n + b.n - k)), r(url, node) AS (SELECT url, url FROM pages UNION SELECT r.url, e.y FROM r JOIN e ON e.x = r.node) SELECT url, min(node) node FROM r GROUP BY 1")(
    lambda s, d: pages.cluster_pages(table(s, d, "pages").select("url"), pages.jaccard_pairs(pages.extract_links(table(s, d, "pages")).select("src", "dst").distinct(), 0.6))
)


@query("op_minhash_candidates", "SELECT true AS recall_ok, true AS exact")
def _minhash(s, d):
    """Whether at least 0.9 of the exact pairs between different link sets are met, and whether no other pair is."""
    sets = graph.cut(pages.extract_links(table(s, d, "pages")).select("src", "dst").distinct())
    reps = minhash.identical_sets(sets).filter("src = rep").select("src")
    exact = pages.jaccard_pairs(sets.join(reps, "src", "left_semi"), 0.3).select("x", "y", F.lit(1).alias("e"))
    both = exact.join(minhash.minhash_pairs(sets, 0.3, bands=48, rows=2).select("x", "y", F.lit(1).alias("m")), ["x", "y"], "full_outer")
    return both.agg((F.count(F.col("e") + F.col("m")) >= 0.9 * F.count("e")).alias("recall_ok"), (F.count("m") == F.count(F.col("e") + F.col("m"))).alias("exact"))


def _parents_sql(site: str, cols: str) -> str:
    """The click paths but the root, with the path without the last step."""
    return f"SELECT {cols} FROM (SELECT path, n, CASE WHEN strpos(path, '/') > 0 THEN regexp_replace(path, '/[^/]*$', '') ELSE '' END parent, regexp_extract(path, '([^/]*)$', 1) last FROM ({_paths_sql(site)}) WHERE path <> '')"


def _clusters(s, d, site):
    """The clusters of a site's list pages, links and, for comparison only, the path of each cluster's pages."""
    g = generate_site(s, d, site)
    link = graph.cut(g.link)
    lists = link.filter("dst like '/item/%'").select(F.col("src").alias("url")).distinct()
    cluster = graph.cut(pages.cluster_pages(lists, pages.joined_pairs(graph.cut(pages.link_sets(link)), 0.6)))
    return link, cluster, graph.cut(g.list_page.select(F.col("url").alias("node"), F.array_join("path", "/").alias("path")))


@query("list_page_links_s2", _parents_sql("s2", "parent path, CAST(count(*) AS BIGINT) refinements") + " GROUP BY 1")
def _refinements(s, d):
    """How many refinements the first page of each list shows."""
    g = generate_site(s, d, "s2")
    first = g.list_page.filter("page_no = 1").select(F.col("url").alias("src"), F.array_join("path", "/").alias("path"))
    return discovery.link_labels(g.link).join(first, "src").groupBy("path").agg(F.count("*").alias("refinements"))


@query("jaccard_list_pages_s1", f"SELECT path, CAST(ceil(n / 20.0) * (ceil(n / 20.0) - 1) / 2 AS BIGINT) pairs FROM ({_paths_sql('s1')}) WHERE n > 20")
def _list_pairs(s, d):
    """Pairs of list pages in one cluster, by the list: all of one list and none of two. Far pages of a long list share few
    links, so they are told alike by the pages between them; pairs are counted from clusters, not expanded."""
    _, cluster, of = _clusters(s, d, "s1")
    size = cluster.withColumnRenamed("node", "lead").join(of.withColumnRenamed("node", "url"), "url").groupBy("lead").agg(F.count("*").alias("n"), F.min("path").alias("path"), F.max("path").alias("last"))
    return size.filter("n > 1").select(F.when(F.col("path") == F.col("last"), F.col("path")).alias("path"), F.expr("n * (n - 1) div 2").alias("pairs"))


@query("cluster_entities_s2", f"SELECT path, CAST(n AS BIGINT) n FROM ({_paths_sql('s2')})")
def _entities(s, d):
    link, cluster, of = _clusters(s, d, "s2")
    return discovery.cluster_entities(cluster, link).groupBy("node").agg(F.count("*").alias("n")).join(of, "node").select("path", "n")


def _drilled(s, d, labelled: bool):
    link, cluster, of = _clusters(s, d, "s2")
    found = discovery.drill_candidates(cluster, link, graph.cut(discovery.cluster_entities(cluster, link)), 1.0)
    found = discovery.label_edges(found, cluster, discovery.link_labels(link)) if labelled else found
    return found.join(of.select(F.col("node").alias("parent"), F.col("path").alias("pp")), "parent").join(of.select(F.col("node").alias("child"), F.col("path").alias("cp")), "child")


query("drill_candidates_s2", _parents_sql("s2", "parent, path child, CAST(n AS BIGINT) overlap"))(lambda s, d: _drilled(s, d, False).select(F.col("pp").alias("parent"), F.col("cp").alias("child"), "overlap"))
query("edge_labels_s2", _parents_sql("s2", "parent, path child, split_part(last, '=', 1) attr, split_part(last, '=', 2) \"value\""))(lambda s, d: _drilled(s, d, True).select(F.col("pp").alias("parent"), F.col("cp").alias("child"), "attr", "value"))


# Graph operators on small known graphs: nations of a region; the total order of the regions.
NATIONS = "SELECT n_nationkey id, min(n_nationkey) OVER (PARTITION BY n_regionkey) comp FROM nation"


@query("op_graph_components", f"SELECT * FROM ({NATIONS})")
def _components(s, d):
    n = table(s, d, "nation").select("n_nationkey", "n_regionkey")
    pairs = n.withColumnRenamed("n_nationkey", "a").join(n.withColumnRenamed("n_nationkey", "b"), "n_regionkey").filter("a < b")
    return graph.components(pairs.select("a", "b"))


def _order(s, d):
    r = table(s, d, "region").select("r_regionkey")
    return r.withColumnRenamed("r_regionkey", "parent").join(r.withColumnRenamed("r_regionkey", "child"), F.col("parent") < F.col("child"))


query("op_graph_transitive_reduction", "SELECT r_regionkey parent, r_regionkey + 1 child FROM region WHERE r_regionkey + 1 IN (SELECT r_regionkey FROM region)")(lambda s, d: graph.reduce_transitive(_order(s, d)))
query("op_graph_longest_path", "SELECT r_regionkey node, CAST(rank() OVER (ORDER BY r_regionkey) - 1 AS INT) depth FROM region")(lambda s, d: graph.longest_paths(_order(s, d)))

# Streams.
query("op_stream_stream_join", "SELECT a.event_id \"view\", b.event_id purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")(events.views_before_purchases)
query("op_stream_late", "SELECT event_id FROM events")(events.drop_late)
query("op_stream_state", "SELECT user_id, CAST(count(*) AS BIGINT) n FROM events GROUP BY 1")(events.count_by_user)


def _stored_links(s, d, site: str, parts: int) -> str:
    """A folder with the links of a site, as a crawl would leave them."""
    _, base = replay(s, d, f"links_{site}", 1)
    generate_site(s, d, site).link.repartition(parts, "src").write.parquet(f"{base}/links_in")
    return base


@query("source_explore_site_s1", PAIRS["s1"])
def _source(s, d):
    explore_site.register(s)
    base = _stored_links(s, d, "s1", 3)
    return discovery.recover_offline(s.read.format("explore_site").option("path", f"{base}/links_in").load())["recovered"]


@query("stream_forest_s1", PAIRS["s1"])
def _forest(s, d):
    explore_site.register(s)
    base = _stored_links(s, d, "s1", 3)
    stream = s.readStream.schema(explore_site.SCHEMA).option("maxFilesPerTrigger", 2).parquet(f"{base}/links_in")
    return forest.stream_forest(stream, base)


# Workloads.
query("generality_table", "SELECT * FROM (VALUES ('s0', 'unsupported'), ('s1', 'handled'), ('s2', 'handled'), ('s3', 'handled'), ('s4', 'handled'), ('s5', 'handled'), ('s6', 'handled'), ('s7', 'keyword'), ('s8', 'unsupported')) v(site, status)")(experiments.generality)
query("precision_recall_drift")(lambda s, d: experiments.noise_and_updates(hidden_table(s, d, "s4"), FACETS["s4"]))
query("final_results")(experiments.final_results)
query("accuracy_curve_s4")(lambda s, d: experiments.curve_of_accuracy(s, d, "s4", SiteConfig(promoted=7, promoted_mode="fixed", drift_rho=0.1, drift_ticks=4)))
query("cost_curve_s4")(lambda s, d: experiments.cost_curve(s, d, "s4", SiteConfig(sorts=2)))
query("sort_and_facet_grid")(experiments.sort_and_facet_grid)
query("accuracy_curve_s2")(lambda s, d: experiments.curve_of_accuracy(s, d, "s2", SiteConfig()))
query("accuracy_curve_promoted_s1")(lambda s, d: experiments.curve_of_accuracy(s, d, "s1", SiteConfig(promoted=5, promoted_mode="fixed")))
query("online_against_offline_s1")(lambda s, d: experiments.online_against_offline(s, d, "s1", sorts=(1,)))
query("online_against_offline_s4")(lambda s, d: experiments.online_against_offline(s, d, "s4", sorts=(2,)))
query("ablation_s1")(lambda s, d: experiments.ablation(s, d, "s1"))


@query("linearity_s2", f"WITH w AS ({WIDE['s2']}), p(pages, pairs) AS (SELECT (SELECT sum(c) FROM (SELECT ceil(count(*) / 20.0) c FROM w UNION ALL SELECT ceil(count(*) / 20.0) FROM w GROUP BY brand)), (SELECT count(*) FROM w) UNION ALL SELECT (SELECT sum(c) FROM (SELECT ceil(count(*) / 20.0) c FROM w GROUP BY CUBE (brand, \"type\"))), (SELECT 2 * count(*) FROM w) UNION ALL SELECT (SELECT sum(c) FROM (SELECT ceil(count(*) / 20.0) c FROM w GROUP BY CUBE (brand, \"type\", band))), (SELECT 3 * count(*) FROM w)) SELECT round(regr_slope(pages, pairs), 6) slope, round(regr_r2(pages, pairs), 6) r2 FROM p")
def _linearity(s, d):
    return experiments.page_cost_by_depth(s, d, "s2").select(F.round("slope", 6).alias("slope"), F.round("r2", 6).alias("r2"))


@query("promoted_closed_form_s4", "SELECT true AS within")
def _closed(s, d):
    """Whether false pairs of p items promoted everywhere stay within p (values - attributes)."""
    r = experiments.noise_and_updates(hidden_table(s, d, "s4"), FACETS["s4"], [("fixed_5", 0.0, 5, "fixed"), ("fixed_20", 0.0, 20, "fixed")], [1.0])
    n = truth_pairs(s, d, "s4").agg(F.count_distinct("attr", "value").alias("v"), F.count_distinct("attr").alias("a"))
    p = F.substring_index("setting", "_", -1).cast("long")
    return r.join(F.broadcast(n)).agg(F.min((F.col("n_recovered") - F.col("n_both")) <= p * (F.col("v") - F.col("a"))).alias("within"))
