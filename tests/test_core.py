from pyspark.sql import functions as F

from facetgraph.functions import urls
from facetgraph.operators import baselines, discovery, metrics, model, pages
from facetgraph.plans import graph, online
from facetgraph.sites import SiteConfig, generate_site, truth_pairs


def test_entry_imports():
    import __spark_entry__ as e

    assert callable(e.entry) and set(e.oracle_sql()) <= set(e.queries())


def test_two_click_orders_are_one_query(spark):
    df = spark.createDataFrame([("/f/brand=Brand%237/type=LARGE?sort=0&page=1",), ("/f/type=LARGE/brand=Brand%237?sort=1&page=3",)], "u string")
    assert df.select(urls.canonical_query(F.col("u"))).distinct().count() == 1
    assert df.select(urls.strip_presentation(F.col("u")).alias("s")).first()["s"] == "/f/brand=Brand%237/type=LARGE"


def test_jaccard_edges(spark):
    s = spark.createDataFrame([("a", 1), ("a", 2), ("a", 3), ("b", 1), ("b", 2), ("b", 3), ("c", 9)], "src string, dst int")
    for prefix in (True, False):
        assert [tuple(r) for r in pages.jaccard_pairs(s, 0.6, prefix).collect()] == [("a", "b", 3, 1.0)]


def test_links_skip_scripts_and_comments(spark):
    html = '<script>var t="<a href="/x">x</a></p>";</script><!-- <a href="/y">y</a> --><nav><a href="/z">z <b>1</b></a><p>'
    df = spark.createDataFrame([("u", html), ("v", None)], "url string, html string")
    assert [tuple(r) for r in pages.extract_links(df).collect()] == [("u", 0, "/z", "z 1")]


def test_label_strips_count_and_uses_dictionary(spark):
    link = spark.createDataFrame([("p", "q", "LARGE (34)", "facet", "type"), ("p", "r", "Brand#7 (2)", "facet", None)], "src string, dst string, anchor string, block string, heading string")
    d = spark.createDataFrame([("Brand#7", "brand")], "value string, attr string")
    assert {tuple(r) for r in discovery.link_labels(link, d).collect()} == {("p", "q", "type", "LARGE"), ("p", "r", "brand", "Brand#7")}


def test_links_without_double_quotes(spark):
    df = spark.createDataFrame([("u", "<a class=x href='/a'>a</a><a href=/b>b</a><A HREF = \"/c d\">c</A>")], "url string, html string")
    assert [tuple(r)[2:] for r in pages.extract_links(df).collect()] == [("/a", "a"), ("/b", "b"), ("/c d", "c")]


def test_leaders_are_greedy(spark):
    chain = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "d"), ("a", "e"), ("d", "e")], "x string, y string")
    urls = spark.createDataFrame([(u,) for u in "abcdef"], "url string")
    got = {r.url: r.node for r in pages.cluster_pages(urls, chain, "leader").collect()}
    assert got == {"a": "a", "b": "a", "c": "c", "d": "c", "e": "a", "f": "f"}


def test_leaders_without_all_pairs(spark):
    window = [(f"p{i * 37 % 60:03d}", k) for i in range(60) for k in range(i // 2, i // 2 + 9)]
    sets = spark.createDataFrame(window + [("q", k) for k in range(4)] + [("zz", 900)], "src string, dst int")
    urls = sets.select("src").distinct().withColumnRenamed("src", "url")
    for tau in (0.6, 0.8):
        want = {tuple(r) for r in pages.cluster_pages(urls, pages.jaccard_pairs(sets, tau), "leader").collect()}
        whole = pages.cluster_pages(urls, pages.joined_pairs(sets, tau))
        assert {tuple(r) for r in pages.split_by_leaders(whole, sets, tau).collect()} == want


def test_settings_share_steps(spark, monkeypatch):
    rows = [("/r", "/b", "x (2)", "f", "a"), ("/r", "/c", "y (1)", "f", "a")] + [(f"/{p}", f"/item/{i}", None, "e", None) for p, es in (("r", (1, 2, 3)), ("b", (1, 2)), ("c", (3,))) for i in es]
    link = spark.createDataFrame(rows, "src string, dst string, anchor string, block string, heading string")
    made, keep = [], discovery.joined_pairs
    monkeypatch.setattr(discovery, "joined_pairs", lambda *a: made.append(1) or keep(*a))
    got = discovery.recover_all(link, {"a": {}, "b": {"gamma": 1.0}, "c": {"cluster_how": "leader"}, "d": {"tau": 0.8}})
    assert len(made) == 2 and all({tuple(r) for r in g["recovered"].collect()} == {(1, "a", "x"), (2, "a", "x"), (3, "a", "y")} for g in got.values())


def test_equal_fingerprints_are_not_enough(spark):
    m = spark.createDataFrame([("p", 1), ("p", 2), ("q", 1), ("q", 2), ("r", 1), ("r", 3)], "node string, entity_id long")
    pairs = spark.createDataFrame([("q", "p"), ("r", "p")], "node string, canonical string")
    assert [tuple(r) for r in discovery.same_entities(m, pairs).collect()] == [("q", "p")]


def test_labels_of_loops_stay(spark):
    e = spark.createDataFrame([("r", "x", "a", "1"), ("x", "y", "b", "2"), ("y", "z", "c", "3")], "parent string, child string, attr string, value string")
    eq = spark.createDataFrame([("r", "r"), ("x", "x"), ("y", "x"), ("z", "z")], "node string, canonical string")
    kept, loops = discovery.merge_nodes(e, eq), discovery.loop_labels(e, eq)
    nodes = eq.select(F.col("canonical").alias("node")).distinct()
    for how in ("longest", "union_over_parents"):
        got = {r.node: r.preds for r in graph.recover_queries(kept, nodes, loops, how).collect()}
        assert got == {"r": [], "x": ["a=1", "b=2"], "z": ["a=1", "b=2", "c=3"]}
    found = graph.recover_queries(kept, nodes, loops)
    assert graph.conflicting_parents(kept, found).count() == 0 and graph.conflicting_parents(kept, graph.recover_queries(kept, nodes)).count() == 0


def test_components_of_paths_in_no_order(spark):
    mixed = [i * 7919 % 3001 for i in range(3001)]  # 3000 pages of a list with opaque addresses
    edges = list(zip(mixed, mixed[1:])) + [(5000 + i, 5001 + i) for i in range(500)] + [(9001 + i % 7, 9000) for i in range(1, 7)]
    got = {r.id: r.comp for r in graph.components(spark.createDataFrame(edges, "a int, b int"), max_rounds=16).collect()}
    assert len(got) == 3001 + 501 + 7 and all(c == (0 if i < 5000 else 5000 if i < 9000 else 9000) for i, c in got.items())


def test_skip_edge_goes_and_longest_path(spark):
    e = spark.createDataFrame([(1, 2, "a", "1"), (2, 3, "b", "2"), (1, 3, "b", "2")], "parent int, child int, attr string, value string")
    kept = graph.reduce_transitive(e)
    assert {(r.parent, r.child) for r in kept.collect()} == {(1, 2), (2, 3)}
    n = spark.createDataFrame([(1,), (2,), (3,)], "node int")
    assert {r.node: r.preds for r in graph.recover_queries(kept, n).collect()} == {1: [], 2: ["a=1"], 3: ["a=1", "b=2"]}


def test_empty_measures_are_null(spark):
    none = spark.createDataFrame([], "entity_id long, attr string, value string")
    r = metrics.precision_recall(none, none).first()
    assert r["precision"] is None and r["recall"] is None


def test_online_equals_hidden_pairs_from_the_root(spark, sf):
    g, t = generate_site(spark, sf, "s1"), truth_pairs(spark, sf, "s1")
    r = online.run_online(g.link)
    m = metrics.precision_recall(r["recovered"], t).first()
    assert (m["precision"], m["recall"], r["nodes"].count(), r["complete"]) == (1.0, 1.0, 54, True)
    assert r["forest"].select("tree").distinct().count() == 1
    assert baselines.extract_from_urls(generate_site(spark, sf, "s1", SiteConfig(opaque=True)).link).count() == 0


def test_page_centric_crawl_of_long_lists(spark):
    """A list of 900 pages whose pager shows one page on each side, the first and the last; more rounds than 64."""
    n, way = 900, lambda i, j: (f"/l{i}", f"/l{j}", str(j), "p", None)
    rows = [way(i, j) for i in range(1, n + 1) for j in sorted({1, n, max(1, i - 1), i, min(n, i + 1)})]
    rows += [(f"/l{i}", f"/item/{i}", None, "e", None) for i in range(1, n + 1)]
    rows += [("/l200", "/lists/x", "x", "f", "a"), ("/lists/x", "/item/1", None, "e", None), ("/lists/x", "/l300", "back", "r", None), ("/lists/x", "/lists/gone", "g", "t", None)]
    site = spark.createDataFrame(rows, "src string, dst string, anchor string, block string, heading string")
    log = online.crawl_by_url(site)
    got = {r.url: r.round for r in log.filter("op = 'fetch'").collect()}
    want = {f"/l{i}": min(i - 1, n - i + 1) for i in range(1, n + 1)} | {"/lists/x": 200, "/lists/gone": 201}
    for i in range(1, n + 1):
        want[f"/l{i}"] = min(want[f"/l{i}"], 201 + abs(i - 300))
    assert got == want and log.count() == 2 * len(want)


def test_pagers_are_walked_as_by_rings(spark, monkeypatch):
    n, way = 60, lambda i, j: (f"/l{i}", f"/l{j}", str(j), "p", None)
    rows = [way(i, j) for i in range(1, n + 1) for j in sorted({1, n, *range(max(1, i - 3), min(n, i + 3) + 1)})]
    rows += [(f"/l{i}", f"/item/{i}", None, "e", None) for i in range(1, n + 1)]
    rows += [(f"/l{i}", f"/about/{k}", "t", "t", None) for i in range(1, n + 1) for k in range(8 if i != 30 else 1)]  # page 30 is unlike its neighbours
    rows += [(f"/l{i}", "/lists/x", "x", "f", "a") for i in range(1, n + 1)] + [("/lists/x", "/item/1", None, "e", None), ("/lists/x", "/lists/y", "2", "p", None)]  # /y is no list
    site = spark.createDataFrame(rows, "src string, dst string, anchor string, block string, heading string")
    steps, keep = [], online.Crawl.fetch
    monkeypatch.setattr(online.Crawl, "fetch", lambda self, urls, rnd: steps.append(rnd) or keep(self, urls, rnd))
    look = lambda r: (sorted(map(tuple, r["log"].collect())), sorted(map(tuple, r["cluster"].collect())))
    fast = look(online.run_online(site))
    few = len(steps)
    monkeypatch.setattr(online.Crawl, "walk", lambda *_: None)
    assert look(online.run_online(site)) == fast and few <= 5 and len(steps) - few > 10


def test_evaluation(spark):
    p = spark.createDataFrame([(1, "a", "x"), (1, "b", "y"), (2, "a", "x")], "entity_id int, attr string, value string")
    assert [r.entity_id for r in model.evaluate_query(p, [("a", "x"), ("b", "y")]).collect()] == [1]
    assert {tuple(r) for r in model.drill_downs(p, [("a", "x")]).collect()} == {("b", "y", 1)}


def test_copies_are_paired_with_one_page_each(spark):
    s = spark.createDataFrame([(u, k) for u in "abcd" for k in range(5)] + [("e", k) for k in range(6)] + [("f", 9)], "src string, dst int")
    for prefix in (True, False):
        got = sorted(tuple(r) for r in pages.jaccard_classes(s, 0.6, prefix).collect())
        assert got == [("a", "b", 5), ("a", "c", 5), ("a", "d", 5), ("a", "e", 5)]


def test_joined_pairs_have_the_components_of_all_pairs(spark):
    window = [(f"p{i:03d}", k) for i in range(60) for k in range(i // 2, i // 2 + 9)]  # overlapping windows
    odd = [("q", k) for k in range(4)] + [("r", k) for k in range(5)] + [("zz", k) for k in range(34, 40)] + [(c, 70) for c in "stu"] + [("t", 71)]
    sets = spark.createDataFrame(window + odd, "src string, dst int")
    urls = sets.select("src").distinct().withColumnRenamed("src", "url")
    for tau in (0.6, 0.8, 0.95):
        every, few = pages.jaccard_pairs(sets, tau), pages.joined_pairs(sets, tau)
        assert {tuple(r) for r in pages.cluster_pages(urls, every).collect()} == {tuple(r) for r in pages.cluster_pages(urls, few).collect()}
    lists = spark.createDataFrame([(f"m{i}", k) for i in range(200) for k in range(10)], "src string, dst int")
    assert pages.joined_pairs(lists, 0.6).count() == 199  # of 19,900 pairs


def test_parents_too_small_are_not_compared(spark, monkeypatch):
    cluster = spark.createDataFrame([("/p", "/p"), ("/c", "/c")], "url string, node string")
    link = spark.createDataFrame([("/p", "/c"), ("/c", "/p")], "src string, dst string")
    member = spark.createDataFrame([("/p", i) for i in range(10)] + [("/c", i) for i in range(3)], "node string, entity_id long")
    written, keep = [], discovery.cut
    monkeypatch.setattr(discovery, "cut", lambda df: written.append(df.columns) or keep(df))
    assert [tuple(r) for r in discovery.drill_candidates(cluster, link, member, 1.0).collect()] == [("/p", "/c", 3, 3, 1.0)]
    assert written[-1] == ["parent", "child"]
    assert discovery.drill_candidates(cluster, link, member, 0.3).count() == 2


def test_degree_of_each_page(spark):
    df = spark.createDataFrame([("u", '<a href="/a">a</a><a href="/b">b</a>'), ("u", '<a href="/a">a</a>'), ("v", None)], "url string, html string")
    assert sorted(tuple(r) for r in pages.link_degree(df).collect()) == [("u", 1), ("u", 2), ("v", 0)]


def test_template_holds_on_all_pages_of_a_list(spark):
    rows = [("/r", "/b1", "x (3)", "f", "brand"), ("/b1", "/b2", "2", "p", None), ("/b2", "/b3", "3", "p", None), ("/r", "/r2", "2", "p", None), ("/r2", "/item/9", None, "e", None)]
    link = spark.createDataFrame(rows + [(f"/b{i}", f"/item/{i}", None, "e", None) for i in (1, 2, 3)], "src string, dst string, anchor string, block string, heading string")
    assert sorted(tuple(r) for r in baselines.template_extract(link, "f", "p").collect()) == [(i, "brand", "x") for i in (1, 2, 3)]


def test_pairs_of_long_lists(spark, monkeypatch):
    from facetgraph import workloads

    lists = {"a": 40, "b": 3, "c": 1}
    link = [(f"/{k}{i}", f"/{k}{j}", None, "p", None) for k, n in lists.items() for i in range(n) for j in range(max(0, i - 5), min(n, i + 6))]
    link += [(f"/{k}{i}", f"/item/{i}", None, "e", None) for k, n in lists.items() for i in range(n)]
    page = [(f"/{k}{i}", [k]) for k, n in lists.items() for i in range(n)]
    site = type("G", (), {"link": spark.createDataFrame(link, "src string, dst string, anchor string, block string, heading string"), "list_page": spark.createDataFrame(page, "url string, path array<string>")})
    monkeypatch.setattr(workloads, "generate_site", lambda *_: site)
    assert {tuple(r) for r in workloads.Q["jaccard_list_pages_s1"](spark, "").collect()} == {("a", 780), ("b", 3)}


def test_only_returned_tables_stay_on_disk(spark, sf):
    import os

    folder = lambda: f"{graph.shared_dir(spark)}/facetgraph-{spark.sparkContext.applicationId}".removeprefix("file:")
    graph.cut(spark.range(1))
    before = set(os.listdir(folder()))
    r = discovery.recover_offline(generate_site(spark, sf, "s1", SiteConfig(max_depth=1)).link)
    assert len(set(os.listdir(folder())) - before) <= 6  # one for each table given back
    assert all(r[k].count() > 0 for k in ("cluster", "member", "edges", "nodes", "eq", "recovered")) and r["loops"].count() >= 0
    left = set(os.listdir(folder()))
    two = graph.only(lambda: (graph.cut(spark.range(2)), graph.cut(graph.cut(spark.range(5)).filter("id > 1"))))
    assert [t.count() for t in two] == [2, 3] and len(set(os.listdir(folder())) - left) == 2


def test_plans_know_that_written_tables_are_packed(spark):
    """A few MB of files with millions of rows are not taken for a table to broadcast."""
    rows = graph.cut(spark.range(2_000_000, numPartitions=4).select(F.concat(F.lit("/f/segment=MACHINERY?sort=0&page="), F.col("id") % 50).alias("node"), F.col("id").alias("entity_id")))
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    assert size > 10 << 20


def test_pages_of_lists_are_told_apart_after_joins(spark, sf):
    """Spark takes what lists are exploded into for as small as the lists, so no join may hold the pages of all lists."""
    plan = generate_site(spark, sf, "s4", SiteConfig(opaque=True)).link._jdf.queryExecution().optimizedPlan()

    def joins(node):
        own = [node] if node.nodeName() == "Join" else []
        kids = node.children()
        return own + [j for i in range(kids.size()) for j in joins(kids.apply(i))]

    found = [j.toString() for j in joins(plan)]
    assert found and not any("sequence(1, n_pages" in j for j in found)
