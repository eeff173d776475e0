import pytest

from facetgraph import experiments, workloads
from facetgraph.operators import discovery, metrics, minhash, pages, site_checks
from facetgraph.plans import online
from facetgraph.sites import FACETS, SiteConfig, generate_site, hidden_table, truth_pairs
from facetgraph.sources import explore_site
from facetgraph.streaming import forest


def test_noise_lowers_precision_and_updates_lower_recall(spark, sf):
    settings = [("clean", 0.0, 0, "none"), ("fixed", 0.0, 5, "fixed"), ("late", 0.3, 0, "none"), ("late_rot", 0.1, 20, "rot")]
    rows = experiments.noise_and_updates(hidden_table(spark, sf, "s4"), FACETS["s4"], settings, [1.0, 0.8]).collect()
    got = {(r.setting, r.gamma): r for r in rows}
    assert (got["clean", 1.0].precision, got["clean", 1.0].recall, got["clean", 1.0].n_edges) == (1.0, 1.0, 2951)
    assert got["fixed", 1.0].precision == 800 / 970 and got["fixed", 1.0].recall == 1.0  # 5 items x (38 values - 4 attributes)
    assert got["late", 1.0].precision == 1.0 and got["late", 1.0].recall < 0.9
    assert got["late_rot", 1.0].n_edges < got["late_rot", 0.8].n_edges and got["late_rot", 1.0].recall < got["late_rot", 0.8].recall


def test_one_seed_anywhere_reaches_all(spark, sf):
    g = generate_site(spark, sf, "s1", SiteConfig(opaque=True, max_depth=1))
    seed = online.seed_pages(g.link, "random_k")
    found = lambda r: metrics.precision_recall(r["recovered"], truth_pairs(spark, sf, "s1")).first()["recall"]
    assert found(online.run_online(g.link, seed)) == 1.0


def test_recovery_reads_nothing_but_links(spark, sf):
    g = generate_site(spark, sf, "s1", SiteConfig(opaque=True))
    assert set(g.link.columns) == {"src", "dst", "anchor", "block", "heading"}
    less = g.link.filter("heading is null or heading <> 'region'")
    r = metrics.precision_recall(discovery.recover_offline(less)["recovered"], truth_pairs(spark, sf, "s1")).first()
    assert r["recall"] < 1.0


def test_attributes_of_several_values(spark, sf):
    link = generate_site(spark, sf, "s6", SiteConfig(max_depth=1, page_size=1000)).link
    r = metrics.precision_recall(discovery.recover_offline(link)["recovered"], truth_pairs(spark, sf, "s6")).first()
    assert (r["precision"], r["recall"], r["n_truth"]) == (1.0, 1.0, 774)


def test_site_checks_find_what_is_wrong(spark):
    link = spark.createDataFrame([("/l", "/item/1", "d1", None, None), ("/l", "/m", "d2", "x", "attr"), ("/l", "/m", "d2", "x", "attr"), ("/l", "/about", "d3", "about", None)], "src string, dst string, block string, anchor string, heading string")
    page_query = spark.createDataFrame([("/l", "a"), ("/l", "b")], "url string, query string")
    got = {tuple(r) for r in site_checks.validate_site(link, page_query).collect()}
    assert got == {("shared_page", "/l"), ("dangling", "/m"), ("twice", "/l")}
    assert {(r["dst"], r["class"]) for r in site_checks.split_links(link).collect()} == {("/item/1", "E"), ("/m", "L"), ("/about", "L")}


def test_minhash_pairs_are_exact(spark):
    rows = [(f"p{i}", k) for i in range(12) for k in range(i, i + 20)] + [("copy", k) for k in range(20)]
    sets = spark.createDataFrame(rows, "src string, dst int")
    reps = {r.src: r.rep for r in minhash.identical_sets(sets).collect()}
    assert reps["p0"] == "copy" and reps["p3"] == "p3"
    kept = sets.filter("src <> 'p0'")
    exact = {(r.x, r.y, r.both) for r in pages.jaccard_pairs(kept, 0.6).collect()}
    met = {(r.x, r.y, r.both) for r in minhash.minhash_pairs(sets, 0.6).collect()}
    assert met <= exact and len(met) >= 0.9 * len(exact)


def test_edge_and_curve_measures(spark):
    e = spark.createDataFrame([("", "a=1"), ("a=1", "b=1")], "parent string, child string")
    t = spark.createDataFrame([("", "a=1"), ("", "b=1")], "parent string, child string")
    r = metrics.edge_quality(e, t).first()
    assert (r.n_edges, r.n_truth, r.n_both, r.precision, r.recall) == (2, 2, 1, 0.5, 0.5)
    log = spark.createDataFrame([("u", 0), ("v", 1)], "url string, tick long")
    found = spark.createDataFrame([(1, "a", "x", 1), (1, "a", "x", 0), (1, "a", "y", 1)], "entity_id long, attr string, value string, tick long")
    truth = spark.createDataFrame([(1, "a", "x"), (2, "a", "x")], "entity_id long, attr string, value string")
    assert [tuple(r) for r in metrics.accuracy_curve(log, found, truth).orderBy("tick").collect()] == [(0, 1, 1, 1.0, 0.5), (1, 2, 2, 0.5, 0.5)]


def test_source_and_stream_give_the_batch_result(spark, sf):
    explore_site.register(spark)
    base = workloads._stored_links(spark, sf, "s1", 3)
    path = f"{base}/links_in"
    read = spark.read.format("explore_site").option("path", path).load()
    assert read.count() == generate_site(spark, sf, "s1").link.count()
    stream = spark.readStream.format("explore_site").option("path", path).load()
    got = forest.stream_forest(stream, base)
    assert got.exceptAll(truth_pairs(spark, sf, "s1")).isEmpty() and got.count() == 30


def test_empty_site(spark):
    none = spark.createDataFrame([], explore_site.SCHEMA)
    assert discovery.recover_offline(none)["recovered"].count() == 0


@pytest.mark.parametrize("name", ["dag_vs_tree_counts", "op_minhash_candidates", "op_stream_late", "op_stream_state"])
def test_queries_run(spark, sf, name):
    assert workloads.Q[name](spark, sf).count() > 0


def test_generality(spark, sf):
    got = {r.site: r.status for r in experiments.generality(spark, sf, ("s7", "s8")).collect()}
    assert got == {"s7": "keyword", "s8": "unsupported", "s0": "unsupported"}


def test_pages_change_while_they_are_fetched(spark, sf):
    link = generate_site(spark, sf, "s2", SiteConfig(max_depth=1, page_size=1000, drift_rho=0.3, drift_ticks=3)).link
    site, root = online.site_pages(link), spark.createDataFrame([("/f?sort=0&page=1",), ("/gone",)], "url string")
    seen = [{r.url: len(r.entities) for r in online.fetch(site, root, t).collect()} for t in range(4)]
    sizes = [s["/f?sort=0&page=1"] for s in seen]
    assert sizes == sorted(sizes) and sizes[0] < 160 and sizes[3] == 200 and all(s["/gone"] == 0 for s in seen)


def test_crawl_that_does_not_end_is_an_error(spark):
    row = lambda i: [(f"/l{i}", f"/l{i + 1}", f"v{i}", "b", "a"), (f"/l{i}", f"/item/{i}", None, "c", None)]
    link = spark.createDataFrame([x for i in range(5) for x in row(i)], explore_site.SCHEMA)
    with pytest.raises(RuntimeError):
        online.run_online(link, max_rounds=2)
    r = online.run_online(link, max_pages=2)
    assert not r["complete"] and r["pages"].count() >= 2


def test_labels_before_crawling_save_pages(spark, sf):
    link = generate_site(spark, sf, "s1").link
    r = online.run_online(link, rule="evidence_or_labels")
    m = metrics.precision_recall(r["recovered"], truth_pairs(spark, sf, "s1")).first()
    # One page set for each of the 54 queries instead of one for each edge between them.
    assert (m["precision"], m["recall"], r["nodes"].count()) == (1.0, 1.0, 54) and r["pages"].count() < 60


def test_kinds_and_surveys_read_given_tables(spark, tmp_path):
    from facetgraph import catalogue

    part = [(1, "b1", "t1", 5), (2, "b1", "t2", 5)]
    spark.createDataFrame(part, "p_partkey long, p_brand string, p_type string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    kinds = {r.kind: r.n for r in catalogue.Q["relation_kinds"](spark, str(tmp_path)).collect()}
    # Of 2 x 64 pairs, the 16 without a type are the same for both parts.
    assert kinds == {"same": 12, "drill_down": 20, "roll_up": 20, "skip": 26, "sideways": 34}
    page = [("http://a.x.com/1", '<a href="/y">y</a>'), ("http://a.x.com/1?p=1", None), ("http://b.x.net/2?p=1", '<a href="/y">y</a>'), ("http://c.x.net/3", "")]
    spark.createDataFrame(page, "url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    assert {tuple(r) for r in catalogue.Q["survey_table1"](spark, str(tmp_path)).collect()} == {(None, 1, 1, 1), ("com", 1, 0, 0), ("net", 0, 1, 1)}
    assert tuple(catalogue.Q["survey_shares"](spark, str(tmp_path)).first()) == (66.7, 33.3)


def test_settings_share_rows(spark, sf, monkeypatch):
    """Tables of entities don't grow with the settings; more settings than bits are cut into several runs."""
    hidden, counts, keep = hidden_table(spark, sf, "s4"), [], experiments.graph.cut

    def cut(df):
        out = keep(df)
        counts.append(out.count() if "entity_id" in out.columns else 0)
        return out

    monkeypatch.setattr(experiments.graph, "cut", cut)
    settings = [(f"late_{i}", i / 100, 0, "none") for i in range(40)]
    many = experiments.noise_and_updates(hidden, FACETS["s4"][:2], settings, [1.0, 0.9])
    assert many.count() == 80 and max(counts) == hidden.count()
    one = experiments.noise_and_updates(hidden, FACETS["s4"][:2], settings[35:36], [0.9]).first()
    assert one in many.collect()


def test_final_results_take_whole_sites(spark, sf, monkeypatch):
    """Every site is crawled over all facets to full depth, and measured against all its pairs."""
    asked = {}

    def crawl(spark, sf_dir, site, config=None, facets=None, **options):
        asked[site] = (config.max_depth, facets or FACETS[site])
        log = spark.createDataFrame([("/f", "fetch"), ("/f", "scan")], "url string, op string")
        return {"recovered": truth_pairs(spark, sf_dir, site).distinct(), "log": log}

    monkeypatch.setattr(experiments, "crawl", crawl)
    got = experiments.final_results(spark, sf).collect()
    assert {r.site: (r.precision, r.recall) for r in got} == {s: (1.0, 1.0) for s in ("s1", "s2", "s3", "s4", "s5", "s6")}
    assert all(depth >= len(FACETS[s]) and facets == FACETS[s] for s, (depth, facets) in asked.items()), asked


def test_crawls_of_a_cost_curve_run_beside_each_other(spark, sf, monkeypatch):
    """Each of the two waits until the other has begun; the session's settings are as before."""
    import threading

    both, before = threading.Barrier(2), spark.conf.get(experiments.graph.FREE_SHUFFLES)
    meet = lambda f: lambda *a, **kw: (both.wait(60), f(*a, **kw))[1]
    monkeypatch.setattr(experiments, "crawl", meet(experiments.crawl))
    monkeypatch.setattr(experiments.online, "crawl_by_url", meet(online.crawl_by_url))
    rows = experiments.cost_curve(spark, sf, "s1", SiteConfig(max_depth=1, page_size=2), ["acctbal_ge_5000"]).collect()
    assert sorted((r.method, r.share) for r in rows) == [(m, x) for m in ("offline", "online") for x in (0.1, 0.25, 0.5, 0.75, 0.9, 1.0)]
    assert spark.conf.get(experiments.graph.FREE_SHUFFLES) == before
