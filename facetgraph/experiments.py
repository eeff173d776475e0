"""The experiment workloads over generated sites: noise and updates, curves, costs of online against offline, ablations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .operators import discovery, metrics, pages
from .plans import graph, online
from .sites import FACETS, SiteConfig, SiteServer, conjunctions, generate_site, hidden_table, truth_pairs

#: Settings of the noise and update table: name, share of late entities, promoted items, how they are shown.
NOISE = [("clean", 0.0, 0, "none"), ("fixed_5", 0.0, 5, "fixed"), ("fixed_20", 0.0, 20, "fixed"), ("rot_20", 0.0, 20, "rot"), ("late_05", 0.05, 0, "none"), ("late_10", 0.1, 0, "none"), ("late_10_rot_20", 0.1, 20, "rot"), ("late_30", 0.3, 0, "none")]
GAMMAS = [1.0, 0.95, 0.9, 0.8]


_RUNS: dict = {}


def crawl(spark, sf_dir: str, site: str, config: SiteConfig | None = None, facets: list[str] | None = None, **options) -> dict:
    """run_online from the root of a generated site. Its tables are written, so experiments of one session that look at the
    same crawl share it."""
    config = config or SiteConfig()
    key = (spark.sparkContext.applicationId, sf_dir, site, config, tuple(facets or ()), tuple(sorted(options.items())))
    if key not in _RUNS:
        _RUNS[key] = online.run_online(SiteServer(spark, sf_dir, site, config, facets), **options)
    return _RUNS[key]


def _unit(c, seed: int) -> F.Column:
    """A number in [0, 1) by hash."""
    return F.pmod(F.xxhash64(c, F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)


def lattice_edges(queries: DataFrame) -> DataFrame:
    """parent, child (queries as text joined by &), attr, value: one predicate more; queries(preds) are closed under leaving out."""
    e = queries.select("preds", F.explode("preds").alias("p"))
    rest = F.array_join(F.array_remove("preds", F.col("p")), "&")
    return e.select(rest.alias("parent"), F.array_join("preds", "&").alias("child"), F.substring_index("p", "=", 1).alias("attr"), F.expr("substring(p, instr(p, '=') + 1)").alias("value"))


def noise_and_updates(hidden: DataFrame, facets: list[str], settings=NOISE, gammas=GAMMAS) -> DataFrame:
    """setting, gamma, n_edges, n_recovered, n_truth, n_both, precision, recall: what containment and propagation recover
    when promoted items stand on list pages and entities appear while the site is crawled level by level.

    Clusters and labels are given. All settings run as one plan: what holds in a setting (and gamma) is a bit of a number, so
    entities and queries are met once for all of them."""
    most = 62 // len(gammas)  # bits of a number
    if len(settings) > most:
        return reduce(DataFrame.unionAll, [noise_and_updates(hidden, facets, settings[i : i + most], gammas) for i in range(0, len(settings), most)])
    spark = hidden.sparkSession
    member = conjunctions(hidden, facets).select(F.array_join("preds", "&").alias("q"), F.size("preds").alias("k"), "preds", "entity_id")
    queries = graph.cut(member.groupBy("q", "k").agg(F.first("preds").alias("preds")))
    level = queries.groupBy("k").agg(F.count("*").alias("c"))  # one row for each number of predicates
    level = level.select("k", "c", (F.sum("c").over(Window.orderBy("k")) - F.col("c")).alias("before"), F.sum("c").over(Window.partitionBy()).alias("all"))
    tick = (F.col("before") + _unit(F.col("q"), 1) * F.col("c")) / F.col("all")
    queries = graph.cut(queries.join(F.broadcast(level), "k").select("q", "preds", tick.alias("tick")))
    either = lambda cs: reduce(lambda a, b: a.bitwiseOR(b), cs)
    bit = lambda c, mask: F.when(c, F.lit(mask).cast("long")).otherwise(F.lit(0).cast("long"))
    late, born = _unit(F.col("entity_id"), 2), _unit(F.col("entity_id"), 3)
    there = member.select("q", "entity_id").join(queries.select("q", "tick"), "q")
    there = there.select("q", "entity_id", either([bit(~(late < rho) | (born <= F.col("tick")), 1 << i) for i, (_, rho, _, _) in enumerate(settings)]).alias("bits"))
    rows = spark.createDataFrame([(i, promoted, mode) for i, (_, _, promoted, mode) in enumerate(settings)], "s int, promoted int, mode string")
    most = max(s[2] for s in settings)
    order = hidden.select("entity_id").orderBy(F.xxhash64("entity_id", F.lit(4)), "entity_id").limit(most)  # most is a parameter
    ids = order.withColumn("i", F.row_number().over(Window.orderBy(F.xxhash64("entity_id", F.lit(4)), "entity_id")) - 1)
    shown = (F.col("mode") == "fixed") | (F.pmod(F.xxhash64("q", F.lit(5)), F.col("promoted")) == F.col("i"))
    ads = queries.select("q").join(F.broadcast(rows.filter("promoted > 0"))).join(F.broadcast(ids)).filter((F.col("i") < F.col("promoted")) & shown)
    ads = ads.select("q", "entity_id", F.expr("shiftleft(1L, s)").alias("bits"))
    seen = there.unionByName(ads).groupBy("entity_id", "q").agg(F.bit_or("bits").alias("bits")).filter("bits <> 0")
    # The queries of an entity stand together, so parent and child are met inside a row.
    met = graph.cut(seen.groupBy("entity_id").agg(F.map_from_entries(F.collect_list(F.struct("q", "bits"))).alias("at")))
    held_by = met.select("entity_id", F.explode("at").alias("q", "bits"))
    sums = [F.sum(F.expr(f"(shiftright(c, {i}) & 1L)")).alias(f"n{i}") for i in range(len(settings))]
    name = F.array(*[F.lit(s[0]) for s in settings])
    tall = lambda df, keys, n: df.select(*keys, F.posexplode(F.array(*[f"n{i}" for i in range(len(settings))])).alias("s", n)).filter(F.col(n) > 0)
    size = graph.cut(tall(held_by.withColumn("c", F.col("bits")).groupBy("q").agg(*sums), ["q"], "child_n"))
    edges = graph.cut(lattice_edges(queries.select("preds")))
    kid = met.select("at", F.explode("at").alias("child", "bits")).join(edges, "child")
    kid = kid.withColumn("c", F.col("bits").bitwiseAND(F.coalesce(F.element_at("at", F.col("parent")), F.lit(0).cast("long"))))
    edge = ["parent", "child", "attr", "value"]
    both = tall(kid.groupBy(*edge).agg(*sums), edge, "overlap")
    held = graph.cut(both.join(size.withColumnRenamed("q", "child"), ["s", "child"]).withColumn("setting", F.get(name, F.col("s"))))
    gamma = F.posexplode(F.array(*map(F.lit, gammas))).alias("g", "gamma")
    node = lambda q: F.concat_ws("#", "setting", F.col("gamma").cast("string"), q)
    passed = held.select("*", gamma).filter("overlap >= gamma * child_n")
    passed = graph.cut(passed.select("setting", "gamma", node("parent").alias("parent"), node("child").alias("child"), "attr", "value"))
    nodes = graph.cut(size.select("s", F.get(name, F.col("s")).alias("setting"), "q", gamma).select("s", "g", "setting", "gamma", "q", node("q").alias("node")))
    preds = graph.recover_queries(passed, nodes.select("node")).join(nodes, "node")
    place = lambda s, g: s * len(gammas) + g
    steps = preds.select("q", F.explode("preds").alias("p"), place(F.col("s"), F.col("g")).alias("b"))
    steps = graph.cut(steps.groupBy("q", "p").agg(F.bit_or(F.expr("shiftleft(1L, b)")).alias("told")))
    every = (1 << len(gammas)) - 1
    wide = either([bit(F.col("bits").bitwiseAND(1 << i) != 0, every << place(i, 0)) for i in range(len(settings))])
    found = held_by.select("entity_id", "q", wide.alias("wide")).join(steps, "q").groupBy("entity_id", "p").agg(F.bit_or(F.col("wide").bitwiseAND(F.col("told"))).alias("c"))
    truth = member.filter("k = 1").select("entity_id", F.col("q").alias("p"), F.lit(1).alias("t")).distinct()
    spots = [(place(i, g), s[0], x) for i, s in enumerate(settings) for g, x in enumerate(gammas)]
    ones = lambda b: F.expr(f"(shiftright(c, {b}) & 1L)")
    hit = found.join(truth, ["entity_id", "p"], "left").agg(*[F.sum(ones(b)).alias(f"r{b}") for b, _, _ in spots], *[F.sum(F.when(F.col("t") == 1, ones(b)).otherwise(F.lit(0).cast("long"))).alias(f"b{b}") for b, _, _ in spots])
    hit = hit.select(F.explode(F.array(*[F.struct(F.lit(s).alias("setting"), F.lit(x).alias("gamma"), F.col(f"r{b}").alias("n_recovered"), F.col(f"b{b}").alias("n_both")) for b, s, x in spots])).alias("x")).select("x.*").filter("n_recovered > 0")
    n = F.broadcast(truth.agg(F.count("*").alias("n_truth")))
    n_edges = passed.groupBy("setting", "gamma").agg(F.count("*").alias("n_edges"))
    out = hit.join(n_edges, ["setting", "gamma"], "left").join(n)
    return out.select("setting", "gamma", "n_edges", "n_recovered", "n_truth", "n_both", (F.col("n_both") / F.col("n_recovered")).alias("precision"), (F.col("n_both") / F.col("n_truth")).alias("recall"))


def curve_of_accuracy(spark, sf_dir: str, site: str, config: SiteConfig, ticks: int = 5) -> DataFrame:
    """tick, pages, n_found, precision, recall of the online method, each round cut into ticks by the hash of the address."""
    r = crawl(spark, sf_dir, site, config)
    tick = (F.col("round") * ticks + F.pmod(F.xxhash64("url"), F.lit(ticks))).alias("tick")
    shown = r["pages"].select("url", tick, F.explode("entities").alias("e")).select("url", "tick", "e.entity_id")
    log = r["pages"].select("url", tick)
    canon = r["cluster"].join(r["eq"], "node").select("url", F.col("canonical").alias("node"))
    steps = canon.join(r["nodes"], "node").select("url", F.explode("preds").alias("p"))
    found = shown.join(steps, "url").select("entity_id", F.substring_index("p", "=", 1).alias("attr"), F.expr("substring(p, instr(p, '=') + 1)").alias("value"), "tick")
    return metrics.accuracy_curve(log, found, truth_pairs(spark, sf_dir, site))


def online_against_offline(spark, sf_dir: str, site: str, sorts=(1, 2)) -> DataFrame:
    """sorts, method, crawled_pages, page_scans: the page-centric crawl against the online method with and without lookahead."""
    rows = []
    for s in sorts:
        config = SiteConfig(sorts=s)
        ways = {
            "offline": lambda config=config: online.crawl_by_url(graph.cut(generate_site(spark, sf_dir, site, config).link)),
            "online_lazy": lambda config=config: crawl(spark, sf_dir, site, config)["log"],
            "online_fetch_all": lambda config=config: crawl(spark, sf_dir, site, config, lookahead="fetch_all")["log"],
        }
        logs = dict(zip(ways, graph.together(*ways.values())))
        rows += [metrics.overhead(log).select(F.lit(s).alias("sorts"), F.lit(m).alias("method"), "*") for m, log in logs.items()]
    return reduce(DataFrame.unionAll, rows)


def ablation(spark, sf_dir: str, site: str) -> DataFrame:
    """setting, n_nodes, precision, recall of the offline method when one option changes."""
    link, truth = generate_site(spark, sf_dir, site).link, truth_pairs(spark, sf_dir, site)
    options = {"default": {}, "union_over_parents": {"how": "union_over_parents"}, "tau_80": {"tau": 0.8}, "gamma_100": {"gamma": 1.0}, "no_df_cut": {"df_max": None}, "leader": {"cluster_how": "leader"}, "entities_only": {"rule": "entities"}}
    rows = []
    for name, r in discovery.recover_all(link, options).items():
        n = F.broadcast(r["nodes"].agg(F.count("*").alias("n_nodes")))
        rows.append(metrics.precision_recall(r["recovered"], truth).join(n).select(F.lit(name).alias("setting"), "n_nodes", "precision", "recall"))
    return reduce(DataFrame.unionAll, rows)


def generality(spark, sf_dir: str, sites=tuple(FACETS)) -> DataFrame:
    """site, status, by running the online method from the root: handled where it recovers pairs; keyword where the root
    leads nowhere, but addresses made from a dictionary lead to lists; else unsupported. The lists of two facets stand
    for each generated site; s0 is the crawled pages."""
    rows = []
    for site in sites:
        config = SiteConfig(max_depth=1, page_size=1000, form_only=site == "s8", search_only=site == "s7")
        facets = ["keyword", "event_type"] if site == "s7" else FACETS[site][:2]
        server = SiteServer(spark, sf_dir, site, config, facets)
        root = spark.createDataFrame([("/f?sort=0&page=1",)], "url string")
        found = online.run_online(server, root, rollups=False)["recovered"].limit(1).select(F.lit(0).alias("way"))
        words = truth_pairs(spark, sf_dir, "s7").filter("attr = 'keyword'").select(F.col("value").alias("word")).distinct().orderBy("word").limit(3) if site == "s7" else spark.createDataFrame([], "word string")  # a few words tell that there are lists
        seeded = online.fetch(server, online.keyword_seeds(words), 0).filter("is_list").limit(1).select(F.lit(1).alias("way"))
        rows.append(found.union(seeded).agg(F.min("way").alias("way")).select(F.lit(site).alias("site"), "way"))
    crawled = pages.extract_links(pages_table(spark, sf_dir)).select("src", "dst", "anchor", F.lit("nav").alias("block"), F.lit(None).cast("string").alias("heading"))
    rows.append(discovery.recover_offline(crawled)["recovered"].limit(1).select(F.lit(0).alias("way")).agg(F.min("way").alias("way")).select(F.lit("s0").alias("site"), "way"))
    status = F.when(F.col("way") == 0, "handled").when(F.col("way") == 1, "keyword").otherwise("unsupported")
    return reduce(DataFrame.unionAll, rows).select("site", status.alias("status"))


#: How each site is crawled for the table of final results: the length of its lists, and what disturbs it. Every site is
#: crawled over all its facets and to its full depth.
FINAL = {
    "s1": {},
    "s2": {},
    "s3": {"page_size": 100},
    "s4": {"promoted": 7, "promoted_mode": "fixed", "drift_rho": 0.1, "drift_ticks": 4},
    "s5": {"page_size": 100, "promoted": 5, "promoted_mode": "fixed", "drift_rho": 0.09, "drift_ticks": 2},
    "s6": {"page_size": 100, "promoted": 20, "promoted_mode": "fixed", "drift_rho": 0.05, "drift_ticks": 3},
}


def final_results(spark, sf_dir: str, sites=tuple(FINAL)) -> DataFrame:
    """site, entities, attributes, attribute_values, pairs (recovered), crawled_pages, page_scans, precision, recall of the
    online method from the root; S4 to S6 with promoted items and entities that appear while the site is crawled."""
    rows = []
    for site in sites:
        r = crawl(spark, sf_dir, site, SiteConfig(**FINAL[site]))
        counts, cost = metrics.uncovered_counts(r["recovered"]), metrics.overhead(r["log"])
        rows.append(counts.join(cost).join(metrics.precision_recall(r["recovered"], truth_pairs(spark, sf_dir, site)).select("precision", "recall")).select(F.lit(site).alias("site"), "*"))
    return reduce(DataFrame.unionAll, rows)


def cost_by_share(r: dict, shares=(0.1, 0.25, 0.5, 0.75, 0.9, 1.0)) -> DataFrame:
    """share, pages, scans: what an online run r had fetched and scanned when it had met that share of the pairs it
    recovers. A pair is met with the first page of its query that lists the entity."""
    shown = r["pages"].select("url", "step", F.explode("entities").alias("e")).select("url", "step", "e.entity_id")
    canon = r["cluster"].join(r["eq"], "node").select("url", F.col("canonical").alias("node"))
    steps = canon.join(r["nodes"], "node").select("url", F.explode("preds").alias("p"))
    first = shown.join(steps, "url").groupBy("entity_id", "p").agg(F.min("step").alias("step"))
    return _cost_of_share(first, r["log"], shares)


def _cost_of_share(first: DataFrame, log: DataFrame, shares) -> DataFrame:
    """first(step) of each pair; windows run over steps only."""
    cost = log.groupBy("step").agg(F.count(F.when(F.col("op") == "fetch", 1)).alias("p"), F.count(F.when(F.col("op") == "scan", 1)).alias("s"))
    by = cost.join(first.groupBy("step").agg(F.count("*").alias("k")), "step", "full_outer").na.fill(0)
    w = Window.orderBy("step")
    by = by.select(F.sum("k").over(w).alias("found"), F.sum("p").over(w).alias("pages"), F.sum("s").over(w).alias("scans"), F.sum("k").over(Window.partitionBy()).alias("all"))
    return by.select("*", F.explode(F.array(*map(F.lit, shares))).alias("share")).filter(F.col("found") >= F.col("share") * F.col("all")).groupBy("share").agg(F.min("pages").alias("pages"), F.min("scans").alias("scans"))


def cost_curve(spark, sf_dir: str, site: str, config: SiteConfig, facets: list[str] | None = None) -> DataFrame:
    """method, share, pages, scans on the way to a share of the pairs, online (lazy) and page by page."""
    shares = (0.1, 0.25, 0.5, 0.75, 0.9, 1.0)
    g = generate_site(spark, sf_dir, site, config, facets)

    def page_by_page():
        link = graph.cut(g.link)
        log = graph.cut(online.crawl_by_url(link))
        # The page-centric crawler meets a pair with the first page of any of its queries' presentations.
        steps = g.list_page.select("url", F.explode("path").alias("p"))
        shown = link.filter(F.col("dst").rlike(online.LISTS)).select(F.col("src").alias("url"), F.regexp_extract("dst", r"(\d+)$", 1).cast("long").alias("entity_id"))
        shown = shown.join(log.filter("op = 'fetch'").select("url", "step"), "url")
        first = shown.join(steps, "url").groupBy("entity_id", "p").agg(F.min("step").alias("step"))
        return graph.cut(_cost_of_share(first, log, shares))

    on, off = graph.together(lambda: graph.cut(cost_by_share(crawl(spark, sf_dir, site, config, facets), shares)), page_by_page)
    return on.select(F.lit("online").alias("method"), "*").unionAll(off.select(F.lit("offline").alias("method"), "*"))


def sort_and_facet_grid(spark, sf_dir: str, facets=(2, 3), sorts=(2,)) -> DataFrame:
    """facets, sorts, offline, online (pages): the saving grows with both."""
    rows = []
    for k in facets:
        for n in sorts:
            link = graph.cut(generate_site(spark, sf_dir, "s4", SiteConfig(sorts=n), FACETS["s4"][:k]).link)
            off = metrics.overhead(online.crawl_by_url(link)).select(F.col("crawled_pages").alias("offline"))
            on = metrics.overhead(crawl(spark, sf_dir, "s4", SiteConfig(sorts=n), FACETS["s4"][:k])["log"]).select(F.col("crawled_pages").alias("online"))
            rows.append(off.join(on).select(F.lit(k).alias("facets"), F.lit(n).alias("sorts"), "offline", "online"))
    return reduce(DataFrame.unionAll, rows)


def pages_table(spark, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/pages.parquet")


def page_cost_by_depth(spark, sf_dir: str, site: str, page_size: int = 20) -> DataFrame:
    """slope, r2 of list pages against distinct pairs as the site's depth grows."""
    hidden = hidden_table(spark, sf_dir, site)
    points = None
    for n in range(1, len(FACETS[site]) + 1):
        facets = FACETS[site][:n]
        size = conjunctions(hidden, facets).groupBy("preds").agg(F.count("*").alias("n"))
        pairs = truth_pairs(spark, sf_dir, site).filter(F.col("attr").isin(facets)).distinct().agg(F.count("*").alias("pairs"))
        row = size.agg(F.sum(F.ceil(F.col("n") / page_size)).alias("pages")).join(pairs)
        points = row if points is None else points.unionAll(row)
    return metrics.linearity(points)


def recovered_edges(spark, sf_dir: str, site: str, reduced: bool = True) -> DataFrame:
    """parent, child as texts: edges between recovered queries."""
    r = discovery.recover_offline(generate_site(spark, sf_dir, site).link)
    edges = graph.reduce_transitive(r["edges"]) if reduced else r["edges"]
    text = r["nodes"].select("node", F.array_join("preds", "&").alias("q"))
    p, c = text.select(F.col("node").alias("parent"), F.col("q").alias("pq")), text.select(F.col("node").alias("child"), F.col("q").alias("cq"))
    return edges.join(p, "parent").join(c, "child").select(F.col("pq").alias("parent"), F.col("cq").alias("child"), "attr", "value")


