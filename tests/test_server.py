"""Pages made when asked for are those of the site with all links."""

import pytest
from pyspark.sql import functions as F

from facetgraph.plans import online
from facetgraph.sites import SiteConfig, SiteServer, generate_site

SITES = {
    "s1": (SiteConfig(sorts=2, promoted=3, promoted_mode="rot", promoted_block="promo", drift_rho=0.3, drift_ticks=3), None),
    "s2": (SiteConfig(promoted=2, promoted_mode="fixed", page_size=7), ["brand", "band"]),
    "s3": (SiteConfig(max_depth=2, page_size=5), ["segment", "priority", "year"]),
    "s8": (SiteConfig(form_only=True, page_size=100), ["status"]),
    "s7": (SiteConfig(search_only=True, page_size=100, max_depth=1), ["keyword", "event_type"]),
}


@pytest.mark.parametrize("site", SITES)
def test_server_shows_what_the_links_say(spark, sf, site):
    config, facets = SITES[site]
    link = generate_site(spark, sf, site, config, facets).link
    born = F.col("born") if "born" in link.columns else F.lit(0)
    want = link.select("src", "dst", "anchor", "heading", "block", born.cast("int").alias("born")).distinct()
    urls = link.select(F.col("src").alias("url")).union(link.select("dst")).distinct().union(spark.createDataFrame([("/gone",), ("/f?sort=0&page=9999",), ("/f?sort=&page=",)], "url string"))
    server = SiteServer(spark, sf, site, config, facets)
    got = server.read(urls).select(F.col("url").alias("src"), F.explode("l").alias("l")).select("src", "l.*").distinct()
    assert got.count() == want.count() > 100 and got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_crawl_of_a_server_is_the_crawl_of_its_links(spark, sf):
    config = SiteConfig(max_depth=1, promoted=2, promoted_mode="fixed", drift_rho=0.3, drift_ticks=1, page_size=2)
    look = lambda r: [sorted(map(tuple, r[k].collect())) for k in ("log", "cluster", "eq", "recovered")]
    one = online.run_online(SiteServer(spark, sf, "s1", config))
    assert look(one) == look(online.run_online(generate_site(spark, sf, "s1", config).link)) and one["pages"].count() > 10


def test_runs_walked_in_one_call_stay_apart():
    import pandas as pd

    own = lambda run, i, way, s: {"run": run, "u": 100 * run + i, "is_list": True, "pager": [100 * run + j for j in way], "s": s, "start": i == 0}
    rows = [own(1, 0, [0, 1], [1, 2, 3]), own(1, 1, [0, 1, 2], [1, 2, 3]), own(1, 2, [1, 2], [9])]  # its third page is unlike
    rows += [own(2, 0, [0, 1], [1, 2, 3]), own(2, 1, [0, 7], [1, 2, 3])]  # its pager leads out
    rows += [own(3, 0, [0], [1])]
    got = online.walk_runs(0.6)(pd.DataFrame(rows).sample(frac=1, random_state=1))
    assert sorted(map(tuple, got.values.tolist())) == [(1, 100, 0, True, 2), (1, 101, 1, True, 2), (1, 102, 2, False, 2), (3, 300, 0, True, 1)]


def test_all_links_are_looked_at_in_one_walk(spark, sf, monkeypatch):
    """By fetch_all a list is walked in one task, not in a few jobs for each ring, with the log and clusters of rings."""
    config = SiteConfig(max_depth=1, page_size=1, pager_window=1)
    look = lambda r: [sorted(map(tuple, r[k].drop("step").collect())) for k in ("log", "cluster", "eq", "recovered")]
    crawl = lambda: online.run_online(SiteServer(spark, sf, "s1", config, ["acctbal_ge_5000"]), lookahead="fetch_all")
    calls, walk = [], online.Crawl.walk

    def seen(self, new, rnd):
        out = walk(self, new, rnd)
        calls.append(0 if out is None else out.select("node").distinct().count())
        return out

    monkeypatch.setattr(online.Crawl, "walk", seen)
    one = look(crawl())
    assert calls[0] == 1 and max(calls[1:]) > 1
    monkeypatch.setattr(online.Crawl, "walk", lambda *a: None)
    assert one == look(crawl()) and len(one[0]) > 20
