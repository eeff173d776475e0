"""From pages and links to clusters of list pages."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.graph import components, cut

ANCHOR = r"""(?is)<a\s(?:[^>]*?\s)?href\s*=\s*("[^"]*"|'[^']*'|[^\s>"']+)[^>]*>(.*?)</a>"""
HIDDEN = r"(?is)<script\b.*?</script>|<!--.*?-->"


def extract_links(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """src, pos, dst, anchor: every anchor of the html in order; scripts and comments don't count. Stays in the JVM."""
    body = F.regexp_replace(F.coalesce(F.col(html), F.lit("")), HIDDEN, "")
    found = F.arrays_zip(F.regexp_extract_all(body, F.lit(ANCHOR), F.lit(1)).alias("h"), F.regexp_extract_all(body, F.lit(ANCHOR), F.lit(2)).alias("t"))
    return pages.select(F.col(url).alias("src"), F.posexplode(found).alias("pos", "x")).select("src", "pos", F.btrim(F.col("x.h"), F.lit("\"'")).alias("dst"), F.trim(F.regexp_replace("x.t", "<[^>]*>", "")).alias("anchor"))


def link_degree(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """src, n: how many anchors each page has, one row for each page, also where addresses repeat or there are no links."""
    body = F.regexp_replace(F.coalesce(F.col(html), F.lit("")), HIDDEN, "")
    return pages.select(F.col(url).alias("src"), F.size(F.regexp_extract_all(body, F.lit(ANCHOR), F.lit(1))).cast("long").alias("n"))


def classify_pages(link: DataFrame, entity_pattern: str = "^/item/") -> DataFrame:
    """url, kind (entity, list, other): entity pages by pattern; list pages link to one and aren't one themselves."""
    src = link.groupBy(F.col("src").alias("url")).agg(F.max(F.col("dst").rlike(entity_pattern).cast("int")).alias("to_entity"))
    every = link.select(F.col("dst").alias("url")).distinct().join(src, "url", "full_outer")
    kind = F.when(F.col("url").rlike(entity_pattern), "entity").when(F.col("to_entity") == 1, "list").otherwise("other")
    return every.select("url", kind.alias("kind"))


def entity_pages(pages: DataFrame, pattern: str | None = None, marker: str | None = None, listed: DataFrame | None = None, url: str = "url", html: str = "html") -> DataFrame:
    """url of the entity pages: addresses that fit a pattern, pages that show a marker (a button to buy, say), or those
    in a list made by hand, listed(url). Rules given together all count."""
    hit = F.lit(False)
    if pattern is not None:
        hit = hit | F.col("url").rlike(pattern)
    if marker is not None:
        hit = hit | F.coalesce(F.col("html").rlike(marker), F.lit(False))
    own = pages.select(F.col(url).alias("url"), F.col(html).alias("html"))
    found = own.filter(hit).select("url")
    return (found.union(own.select("url").join(listed.select("url"), "url", "left_semi")) if listed is not None else found).distinct()


def link_sets(link: DataFrame, entity_pattern: str = "^/item/", mode: str = "offline", df_max: float | None = 0.5) -> DataFrame:
    """src, dst: the links of list pages that pages are compared by.

    offline: all but links to entities; online: links to list pages only. Links on more than df_max of the list pages
    are left out (navigation)."""
    entity = F.col("dst").rlike(entity_pattern)
    lists = link.filter(entity & ~F.col("src").rlike(entity_pattern)).select("src").distinct()
    rest = link.filter(~entity).select("src", "dst").distinct().join(lists, "src", "left_semi")
    if mode == "online":
        rest = rest.join(lists.withColumnRenamed("src", "dst"), "dst", "left_semi").select("src", "dst")
    if df_max is not None:
        n = F.broadcast(lists.agg(F.count("*").alias("_n")))
        usual = rest.groupBy("dst").agg(F.count("*").alias("_d")).join(n).filter(F.col("_d") > F.greatest(F.lit(2), F.col("_n") * df_max)).select("dst")
        rest = rest.join(usual, "dst", "left_anti").select("src", "dst")
    return rest


def jaccard_pairs(sets: DataFrame, tau: float, prefix: bool = True) -> DataFrame:
    """x, y (x < y), both, j: pairs of pages whose link sets have Jaccard tau or more; sets(src, dst) is distinct.

    With prefix, a page is met only under its n - ceil(tau n) + 1 rarest links, and sizes must fit; counts stay exact."""
    size = sets.groupBy("src").agg(F.count("*").alias("n"))
    s = sets.join(size, "src")
    if prefix:
        df = sets.groupBy("dst").agg(F.count("*").alias("d"))
        r = s.join(df, "dst").withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy("d", "dst")))
        key = r.filter(F.col("r") <= F.col("n") - F.ceil(F.col("n") * tau) + 1).select("src", "dst", "n")
        cand = key.alias("a").join(key.alias("b"), (F.col("a.dst") == F.col("b.dst")) & (F.col("a.src") < F.col("b.src")) & (F.least("a.n", "b.n") >= F.greatest("a.n", "b.n") * tau))
        cand = cand.select(F.col("a.src").alias("x"), F.col("b.src").alias("y"), F.col("a.n").alias("nx"), F.col("b.n").alias("ny")).distinct()
        both = cand.join(sets.select(F.col("src").alias("x"), "dst"), "x").join(sets.select(F.col("src").alias("y"), "dst"), ["y", "dst"]).groupBy("x", "y", "nx", "ny").agg(F.count("*").alias("both"))
    else:
        both = s.alias("a").join(s.alias("b"), (F.col("a.dst") == F.col("b.dst")) & (F.col("a.src") < F.col("b.src"))).groupBy(F.col("a.src").alias("x"), F.col("b.src").alias("y"), F.col("a.n").alias("nx"), F.col("b.n").alias("ny")).agg(F.count("*").alias("both"))
    return both.withColumn("j", F.col("both") / (F.col("nx") + F.col("ny") - F.col("both"))).filter(F.col("j") >= tau).select("x", "y", "both", "j")


def same_sets(sets: DataFrame) -> DataFrame:
    """src, n, rep: rep is the smallest page with exactly the same links; sets(src, dst) is distinct."""
    whole = sets.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("s"))
    rep = whole.groupBy("s").agg(F.min("src").alias("rep"), F.collect_list("src").alias("src"))
    return rep.select(F.explode("src").alias("src"), F.size("s").cast("long").alias("n"), "rep")


def jaccard_classes(sets: DataFrame, tau: float, prefix: bool = True) -> DataFrame:
    """x, y, both: the pairs of jaccard_pairs between the smallest pages of each link set, and each other page as y with the
    smallest page of its set as x. So no pair is lost, and copies aren't expanded into all their pairs."""
    same = cut(same_sets(sets))
    first = sets.join(same.filter("src = rep").select("src"), "src", "left_semi")
    copies = same.filter("src <> rep").select(F.col("rep").alias("x"), F.col("src").alias("y"), F.col("n").alias("both"))
    return jaccard_pairs(cut(first), tau, prefix).select("x", "y", "both").unionByName(copies)


def joined_pairs(sets: DataFrame, tau: float) -> DataFrame:
    """x, y: edges with the same components as jaccard_pairs(sets, tau), without expanding components into all their pairs.

    The pages under one rare link are first compared with the next one only, in the order of the lengths of their addresses;
    then all pairs under a link that no component holds yet are compared, so nothing is missed. Counts are exact."""
    size = sets.groupBy("src").agg(F.count("*").alias("n")).orderBy(F.length("src"), "src")
    page = cut(size.select("src", "n", F.monotonically_increasing_id().alias("p")))  # numbered in that order
    many = cut(sets.groupBy("dst").agg(F.count("*").alias("d")).withColumn("l", F.monotonically_increasing_id()))
    own = cut(sets.join(page, "src").join(many, "dst").select("p", "n", "l", "d"))
    rare = own.withColumn("r", F.row_number().over(Window.partitionBy("p").orderBy("d", "l")))
    rare = cut(rare.filter((F.col("r") <= F.col("n") - F.ceil(F.col("n") * tau) + 1) & (F.col("d") > 1)).select("p", "n", "l"))
    links = cut(own.groupBy("p").agg(F.collect_list("l").alias("s")))

    def similar(cand: DataFrame) -> DataFrame:
        a, b = links.select(F.col("p").alias("x"), F.col("s").alias("sx")), links.select(F.col("p").alias("y"), F.col("s").alias("sy"))
        both = F.size(F.array_intersect("sx", "sy"))
        return cand.join(a, "x").join(b, "y").filter(both / (F.size("sx") + F.size("sy") - both) >= tau).select("x", "y")

    fits = lambda a, b: F.least(a, b) >= F.greatest(a, b) * tau
    w = Window.partitionBy("l").orderBy("p")
    after = rare.select(F.col("p").alias("x"), F.lead("p").over(w).alias("y"), F.col("n").alias("nx"), F.lead("n").over(w).alias("ny"))
    near = cut(similar(after.filter(F.col("y").isNotNull() & fits("nx", "ny")).select("x", "y").distinct()))
    comp = cut(components(near.select(F.col("x").alias("a"), F.col("y").alias("b"))).withColumnRenamed("id", "p"))
    held = rare.join(comp, "p", "left").select("p", "n", "l", F.coalesce("comp", "p").alias("c"))
    apart = held.groupBy("l").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).filter("lo < hi").select("l")
    held = cut(held.join(apart, "l", "left_semi"))
    u, v = held.alias("u"), held.alias("v")
    far = u.join(v, (F.col("u.l") == F.col("v.l")) & (F.col("u.p") < F.col("v.p")) & (F.col("u.c") != F.col("v.c")) & fits("u.n", "v.n"))
    more = similar(far.select(F.col("u.p").alias("x"), F.col("v.p").alias("y")).distinct())
    every = comp.filter("p <> comp").select(F.col("comp").alias("x"), F.col("p").alias("y")).unionByName(more)
    x, y = page.select(F.col("p").alias("x"), F.col("src").alias("_x")), page.select(F.col("p").alias("y"), F.col("src").alias("_y"))
    return every.join(x, "x").join(y, "y").select(F.col("_x").alias("x"), F.col("_y").alias("y"))


def leaders(pairs: DataFrame, max_rounds: int = 64) -> DataFrame:
    """url, node over pairs(x, y), x < y: each round, pages without an undecided smaller page or a leader beside them lead."""
    pairs = cut(pairs)
    lead = cut(pairs.select(F.col("x").alias("url")).limit(0))
    left = cut(pairs.select(F.col("x").alias("url")).union(pairs.select("y")).distinct())
    for _ in range(max_rounds):
        waits = pairs.join(left.select(F.col("url").alias("x")), "x", "left_semi").select(F.col("y").alias("url")).distinct()
        new = cut(left.join(waits, "url", "left_anti"))
        lead = cut(lead.union(new))
        followers = pairs.join(new.select(F.col("url").alias("x")), "x", "left_semi").select(F.col("y").alias("url"))
        left = cut(left.join(new.union(followers), "url", "left_anti"))
        if left.isEmpty():
            follow = pairs.join(lead.select(F.col("url").alias("x")), "x", "left_semi").groupBy(F.col("y").alias("url")).agg(F.min("x").alias("node"))
            return lead.select("url", F.col("url").alias("node")).union(follow)
    raise RuntimeError(f"pages stay undecided after {max_rounds} rounds")


def split_by_leaders(cluster: DataFrame, sets: DataFrame, tau: float) -> DataFrame:
    """url, node as by cluster_pages(..., how="leader") over all pairs of Jaccard tau or more, from the components
    cluster(url, node) of these pairs: similar pages stand in one component, so each is gone through in one task, in the
    order of addresses, and a page is compared with the leaders before it only."""

    def lead(pages):
        import pandas as pd

        leaders, node = [], []
        pages = pages.sort_values("url")
        for url, links in zip(pages["url"], pages["s"]):
            own = frozenset(links)
            first = next((u for u, s in leaders if (both := len(own & s)) / (len(own) + len(s) - both) >= tau), None)
            if first is None:
                leaders.append((url, own))
            node.append(first if first is not None else url)
        return pd.DataFrame({"url": pages["url"], "node": node})

    many = cluster.groupBy("node").agg(F.count("*").alias("c")).filter("c > 1").select("node")
    held = cluster.join(many, "node", "left_semi").join(sets.groupBy(F.col("src").alias("url")).agg(F.collect_list("dst").alias("s")), "url")
    led = held.groupBy("node").applyInPandas(lead, "url string, node string")
    return cluster.select("url").join(led, "url", "left").select("url", F.coalesce("node", "url").alias("node"))


def cluster_pages(pages: DataFrame, pairs: DataFrame, how: str = "components") -> DataFrame:
    """url, node: node is the smallest url of the page's cluster. pages(url); how: components, or leader: in the order of
    their addresses, a page that is similar to no leader becomes one, others go to the smallest leader they are similar to."""
    if how == "leader":
        lead = leaders(pairs.select("x", "y"))
    else:
        lead = components(pairs.select(F.col("x").alias("a"), F.col("y").alias("b"))).select(F.col("id").alias("url"), F.col("comp").alias("node"))
    return pages.select("url").join(lead, "url", "left").select("url", F.coalesce("node", "url").alias("node"))
