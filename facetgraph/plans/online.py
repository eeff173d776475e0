"""The online method: clusters, queries and equivalences are found while crawling; below equivalent queries only one is crawled.

The site is a table of pages that only fetch() reads, as of a tick. A round takes the whole frontier (bulk synchronous):
fetch, grow clusters, summarise them, relate them to what is known, merge equal nodes, extend the forest, prune."""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.discovery import propagate_predicates, same_entities, signatures
from .graph import components, cut

LISTS = "^/item/"


def seed_pages(link: DataFrame, strategy: str = "root", k: int = 1) -> DataFrame:
    """url: the list page with the shortest address, k pages by the hash of their address, or (all_hosts) the shortest
    address of each host."""
    pages = link.filter(F.col("dst").rlike(LISTS)).select(F.col("src").alias("url")).distinct()
    if strategy == "all_hosts":
        host = F.regexp_extract("url", r"^[a-zA-Z]+://([^/?#]*)", 1)
        return pages.groupBy(host.alias("_h")).agg(F.min_by("url", F.struct(F.length("url"), F.col("url"))).alias("url")).select("url")
    order = [F.length("url"), F.col("url")] if strategy == "root" else [F.md5("url"), F.col("url")]
    return pages.orderBy(*order).limit(1 if strategy == "root" else k)


def keyword_seeds(dictionary: DataFrame, template: str = "/f/keyword={}?sort=0&page=1") -> DataFrame:
    """url for each word of dictionary(word)."""
    head, tail = template.split("{}")
    return dictionary.select(F.concat(F.lit(head), "word", F.lit(tail)).alias("url"))


LINKS = "array<struct<dst: string, anchor: string, heading: string, block: string, born: int>>"


def site_pages(link: DataFrame) -> DataFrame:
    """url, page: the site as its server has it, one row a page, its links as one JSON text that only fetch reads; so a scan
    for a few pages decodes no links of the others."""
    born = F.col("born") if "born" in link.columns else F.lit(0)
    row = F.struct("dst", "anchor", "heading", "block", born.cast("int").alias("born"))
    return cut(link.groupBy(F.col("src").alias("url")).agg(F.to_json(F.collect_set(row)).alias("page")))


def root_page(site: DataFrame) -> DataFrame:
    """url: the list page with the shortest address, as seed_pages gives it, from the pages as the server has them."""
    lists = site.filter(F.exists(F.from_json("page", LINKS), lambda x: x["dst"].rlike(LISTS))).select("url")
    return lists.orderBy(F.length("url"), "url").limit(1)


def read_pages(site, urls: DataFrame) -> DataFrame:
    """url, l (links) of the pages at urls(url) that exist; site: pages as by site_pages, or a server that makes them."""
    if not isinstance(site, DataFrame):
        return site.read(urls)
    # inner, so that a few addresses are broadcast and the site is neither shuffled nor sorted
    return urls.join(site, "url").select("url", F.from_json("page", LINKS).alias("l"))


def fetch(site, urls: DataFrame, tick: int, entity_pattern: str = LISTS) -> DataFrame:
    """url, is_list, entities, ways, labels, pager: what the pages at urls(url) show at a tick.

    ways: links that don't lead to entities; labels (dst, attr, value): those under a heading, without the count in the
    anchor; pager: those whose anchor is a number. A page that doesn't exist shows nothing."""
    urls = urls.select("url")
    held = read_pages(site, urls)
    shown = urls.join(held, "url", "left")
    live = F.filter(F.coalesce("l", F.array().cast(LINKS)), lambda x: x["born"] <= tick)
    shown = shown.select("url", live.alias("l"))
    item = F.filter("l", lambda x: x["dst"].rlike(entity_pattern))
    rest = shown.select("url", item.alias("e"), F.filter("l", lambda x: ~x["dst"].rlike(entity_pattern)).alias("o"))
    entity = F.transform("e", lambda x: F.struct(F.regexp_extract(x["dst"], r"(\d+)$", 1).cast("long").alias("entity_id"), x["block"].alias("block")))
    label = F.filter("o", lambda x: x["heading"].isNotNull() & x["anchor"].isNotNull())
    named = F.transform(label, lambda x: F.struct(x["dst"].alias("dst"), x["heading"].alias("attr"), F.trim(F.regexp_replace(x["anchor"], r"\s*\(\d+\)$", "")).alias("value")))
    number = F.filter("o", lambda x: x["heading"].isNull() & x["anchor"].rlike(r"^\d+$"))
    return rest.select("url", (F.size("e") > 0).alias("is_list"), F.array_distinct(entity).alias("entities"), F.array_distinct(F.transform("o", lambda x: x["dst"])).alias("ways"), F.array_distinct(named).alias("labels"), F.array_distinct(F.transform(number, lambda x: x["dst"])).alias("pager"))


def pager_runs(site: DataFrame) -> DataFrame:
    """url, u (hash of url), run: pages that hang together by the first and last numbers in their pagers get the same run.

    Tells only which pages are worth reading in one task, not which are lists or alike: another cut costs time, no page."""
    link = site.select("url", F.explode(F.from_json("page", LINKS)).alias("l")).filter(F.col("l.heading").isNull() & F.col("l.anchor").rlike(r"^\d+$"))
    n = F.struct(F.length("l.anchor"), F.col("l.anchor"))
    ends = link.groupBy("url").agg(F.array(F.min_by("l.dst", n), F.max_by("l.dst", n)).alias("to"))
    edges = ends.select(F.xxhash64("url").alias("a"), F.explode("to").alias("d")).select("a", F.xxhash64("d").alias("b"))
    comp = components(edges).select(F.col("id").alias("u"), F.col("comp").alias("run"))
    return cut(site.select("url", F.xxhash64("url").alias("u")).join(comp, "u").select("url", "u", "run"))


class StoredSite:
    """A site of which all links are given."""

    def __init__(self, link: DataFrame, runs: bool = True):
        self.sparkSession, self.pages = link.sparkSession, site_pages(link)
        self.runs = pager_runs(self.pages) if runs else None

    def read(self, urls: DataFrame) -> DataFrame:
        return read_pages(self.pages, urls)

    def with_run(self, df: DataFrame) -> DataFrame:
        return df.join(self.runs.select("url", "run"), "url")

    def of_runs(self, starts: DataFrame) -> DataFrame:
        return self.runs.join(starts.drop("url"), "run").select(*starts.columns, "u")

    def root(self) -> DataFrame:
        return root_page(self.pages)


def walk_runs(tau: float):
    """A function of the pages of some runs (run, u, is_list, pager, s as hashes; start; outer, where left out: none) that
    walks from each run's start ring by ring, as Crawl.grow does: run, u, hop where a page is first looked at, joined, and the
    rings walked. outer pages are none of the run, but the walk looks at them too.

    No rows for a run where a page is no list, a link to follow leads to a page not given, an outer page would join, or one
    that is no list is not linked from the start: these are walked by grow itself."""

    def walk(pages):
        import pandas as pd

        out = []
        for run, held in pages.groupby("run", sort=False):
            us, sets, lists = held["u"].tolist(), [frozenset(s) for s in held["s"]], held["is_list"].tolist()
            outer = held["outer"].tolist() if "outer" in held else [False] * len(us)
            at = {u: i for i, u in enumerate(us)}
            if not all(x or o for x, o in zip(lists, outer)) or any(v not in at for p in held["pager"] for v in p):
                continue
            pager = [[at[v] for v in p] for p in held["pager"]]
            new = [i for i, x in enumerate(held["start"]) if x]
            if not {i for i, x in enumerate(lists) if not x} <= {j for i in new for j in pager[i]}:
                continue
            hop, joined, rings = dict.fromkeys(new, 0), set(new), 0
            while new:
                rings += 1
                look = [(x, y) for x in new for y in pager[x] if y not in joined]
                ok = set()
                for x, y in look:
                    hop.setdefault(y, rings)
                    if y not in ok and lists[y] and sets[x] and sets[y]:
                        both = len(sets[x] & sets[y])
                        if both >= tau * (len(sets[x]) + len(sets[y]) - both):
                            ok.add(y)
                joined |= ok
                new = list(ok)
            if not any(outer[i] for i in joined):
                out += [(run, us[i], h, i in joined, rings) for i, h in hop.items()]
        return pd.DataFrame(out, columns=["run", "u", "hop", "joined", "rings"]).astype({"run": "int64", "u": "int64", "hop": "int32", "joined": "bool", "rings": "int32"})

    return walk


#: Runs that are walked in one call of Python.
RUNS_AT_ONCE = 64


class Rows:
    """A table that grows by written parts; many parts are written together again."""

    def __init__(self, spark, schema: str, most: int = 4):
        self.none, self.parts, self.most = spark.createDataFrame([], schema), [], most

    @property
    def df(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.parts, self.none) if self.parts else self.none

    def add(self, df: DataFrame) -> DataFrame:
        """df must be written already, or a projection of what is."""
        self.parts.append(df.select(*self.none.columns))
        if len(self.parts) > self.most:
            self.parts = [cut(self.df)]
        return df

    def replace(self, df: DataFrame) -> None:
        self.parts = [cut(df.select(*self.none.columns))]


PAGE = "url string, is_list boolean, entities array<struct<entity_id: bigint, block: string>>, ways array<string>, labels array<struct<dst: string, attr: string, value: string>>, pager array<string>, round int, step int"


class Crawl:
    """What a crawler knows: pages fetched, clusters, nodes and the forest of queries; grows round by round."""

    def __init__(self, site, tau: float, gamma: float, lookahead: str, rule: str, entity_filter: str, rollups: bool):
        rows = lambda schema: Rows(site.sparkSession, schema)
        self.site, self.tau, self.gamma, self.lookahead, self.rule, self.entity_filter, self.rollups = site, tau, gamma, lookahead, rule, entity_filter, rollups
        self.step = 0
        self.pages = rows(PAGE)
        self.scans = rows("url string, round int, step int")
        self.cluster = rows("url string, node string")
        self.alias = rows("url string, rep string")  # pages not fetched: known to show the query of another page
        self.member = rows("node string, entity_id long")
        self.label = rows("node string, dst string, attr string, value string")
        self.sign = rows("node string, n long, fx long, fs long, out string, round int")
        self.eq = rows("node string, canonical string")
        self.edges = rows("parent string, child string, attr string, value string")
        self.loops = rows("node string, attr string, value string")
        self.forest = rows("node string, tree string, preds array<string>")

    @property
    def log(self) -> DataFrame:
        """crawl_log(url, op, round, step)"""
        line = lambda df, op: df.select("url", F.lit(op).alias("op"), "round", "step")
        return line(self.pages.df, "fetch").union(line(self.scans.df, "scan"))

    # Fetching.
    def fetch(self, urls: DataFrame, rnd: int) -> DataFrame:
        """Pages not fetched before are fetched; all of them are given back."""
        urls = urls.select("url").distinct()
        new = cut(urls.join(self.pages.df.select("url"), "url", "left_anti"))
        self.pages.add(cut(fetch(self.site, new, rnd).withColumn("round", F.lit(rnd)).withColumn("step", F.lit(self.step))))
        return self.pages.df.join(urls, "url", "left_semi")

    def _scan(self, urls: DataFrame, rnd: int) -> None:
        self.scans.add(urls.select("url", F.lit(rnd).alias("round"), F.lit(self.step).alias("step")))

    # Clusters.
    def walk(self, new: DataFrame, rnd: int) -> DataFrame | None:
        """url, node, joined, hop of the pages that the walks from new(url, node) look at, along pagers (lazy) or all links
        (fetch_all), each walk in one task; they are fetched and scanned by then, at the step of their ring. Starts that share
        a run, or whose run was seen before, are left to the caller. The pages of a run, and by fetch_all those that it links
        to, are read ahead for this, but only those that the walk comes to count."""
        lazy = self.lookahead == "lazy"
        paged = self.site.with_run(self.pages.df.select("url", "step", "pager"))
        first = paged.join(new, "url").filter((F.size("pager") > 0) | F.lit(not lazy)).select("url", "node", "run")  # others have nowhere to go
        seen = paged.join(first.select("run"), "run", "left_semi").groupBy("run").agg(F.count("*").alias("k"), F.max("step").alias("at"))
        # By fetch_all a start was often looked at before, from another list.
        start = cut(first.join(seen.filter((F.col("k") == 1) & ((F.col("at") == self.step) | F.lit(not lazy))), "run").select("url", "run", "node"))
        n = start.count()
        if n == 0:
            return None
        shelf = cut(self.site.of_runs(start))
        outside = None
        if lazy:
            shelf = cut(fetch(self.site, shelf, rnd).join(shelf, "url"))
        else:
            shelf = cut(self._read(shelf.select("url"), rnd).join(shelf, "url"))
            to = shelf.select("run", "node", F.explode("ways").alias("url")).distinct().join(shelf.select("run", "url"), ["run", "url"], "left_anti")
            to = cut(to)
            outside = cut(cut(self._read(to.select("url"), rnd)).join(to, "url").withColumn("u", F.xxhash64("url")))
        hashes = lambda c: F.transform(c, lambda d: F.xxhash64(d))
        other = self.pages.df.filter("not is_list").select(F.col("url").alias("d"))
        if not lazy:  # those beside a start are known by the first ring
            beside = shelf.join(new.select("url"), "url", "left_semi").select(F.explode("ways").alias("d"))
            other = other.union(outside.filter("not is_list").select(F.col("url").alias("d")).join(beside, "d", "left_semi")).distinct()
        other = cut(other)
        sets = shelf.select("u", "run", "is_list", hashes("pager" if lazy else "ways").alias("pager"), (F.col("url") == F.col("node")).alias("start"), F.lit(False).alias("outer"), "ways")
        if not lazy:
            sets = sets.unionByName(outside.select("u", "run", "is_list", F.array().cast("array<bigint>").alias("pager"), F.lit(False).alias("start"), F.lit(True).alias("outer"), "ways"))
        if not other.isEmpty():
            kept = sets.select("u", "run", F.explode("ways").alias("d")).join(other, "d", "left_anti").groupBy("u", "run").agg(F.collect_set(F.xxhash64("d")).alias("s"))
            sets = sets.drop("ways").join(kept, ["u", "run"], "left").withColumn("s", F.coalesce("s", F.array().cast("array<bigint>")))
        else:
            sets = sets.withColumn("s", hashes("ways")).drop("ways")
        deal = -(-n // RUNS_AT_ONCE)
        # A number of partitions is named, else rows this short would be dealt to a task or two.
        parts = min(deal, 4 * self.site.sparkSession.sparkContext.defaultParallelism)
        sets = sets.withColumn("deal", F.pmod(F.xxhash64("run"), F.lit(deal))).repartition(parts, "deal")
        told = cut(sets.groupBy("deal").applyInPandas(walk_runs(self.tau), "run long, u long, hop int, joined boolean, rings int"))
        met = lambda df: df.drop("round", "step").join(told, ["run", "u"]).withColumn("round", F.lit(rnd)).withColumn("step", F.lit(self.step) + F.col("hop"))
        got = cut(met(shelf) if lazy else met(shelf).unionByName(met(outside)))
        far = got.filter("hop > 0")
        self.scans.add(far)
        if not lazy:  # lists may look at the same page, and at pages known before
            page = F.struct(*[c for c in self.pages.none.columns if c != "step"])
            far = far.join(self.pages.df.select("url"), "url", "left_anti").groupBy("url").agg(F.min_by(page, "step").alias("p"), F.min("step").alias("step"))
            far = cut(far.select("p.*", "step"))
        self.pages.add(far)
        self.step += told.agg(F.max("rings").alias("n")).first()["n"] or 0
        return got.select("url", "node", "joined", "hop")

    def _read(self, urls: DataFrame, rnd: int) -> DataFrame:
        """The pages at urls as they were fetched, or as they would be now; nothing is logged."""
        urls = cut(urls.distinct())
        held = self.pages.df
        now = fetch(self.site, urls.join(held.select("url"), "url", "left_anti"), rnd).withColumn("round", F.lit(rnd)).withColumn("step", F.lit(self.step))
        return held.join(urls, "url", "left_semi").unionByName(now.select(*held.columns))

    def grow(self, starts: DataFrame, rnd: int, max_steps: int = 4096) -> tuple[DataFrame, bool]:
        """(url, node) of the new clusters around the start pages that turn out to be lists, and whether clusters merged.

        A page joins the cluster of a page that links to it if their link sets (links but those to entities and to
        pages known to be no lists) have Jaccard tau or more; joined pages go on. lazy looks at pages behind numbers
        only, fetch_all at every linked page. Each page that a cluster looks at is scanned, once for each cluster."""
        spark = starts.sparkSession
        self.step += 1
        first = cut(self.fetch(starts, rnd).select("url", "is_list"))
        self._scan(first, rnd)
        new = cut(first.filter("is_list").select("url", F.col("url").alias("node")).join(self.cluster.df.select("url"), "url", "left_anti"))
        grown, ties, looked = Rows(spark, "url string, node string"), Rows(spark, "a string, b string"), Rows(spark, "url string, node string")
        grown.add(new)
        looked.add(new)
        base = self.step
        walked = self.walk(new, rnd)
        after, self.step = self.step, base  # the rings of the other starts are numbered beside those walked
        if walked is not None:
            grown.add(walked.filter("joined and hop > 0"))
            looked.add(walked.filter("hop > 0"))
            new = cut(new.join(walked.select("node"), "node", "left_anti"))
        for _ in range(max_steps):
            self.step += 1
            pages = self.pages.df
            way = F.col("pager" if self.lookahead == "lazy" else "ways")
            look = pages.join(new, "url").select("node", F.col("url").alias("x"), F.explode(way).alias("y")).filter("x <> y")
            # A page that one neighbour didn't take in may still be like another; it is not scanned again for that.
            look = cut(look.join(grown.df.withColumnRenamed("url", "y"), ["node", "y"], "left_anti"))
            if look.isEmpty():
                break
            fresh = cut(look.select(F.col("y").alias("url"), "node").distinct().join(looked.df, ["url", "node"], "left_anti"))
            self.fetch(fresh, rnd)
            self._scan(fresh, rnd)
            looked.add(fresh)
            pages = self.pages.df
            other = pages.filter("not is_list").select(F.col("url").alias("d"))
            ends = look.select(F.col("x").alias("url")).union(look.select("y")).distinct()
            sets = pages.filter("is_list").join(ends, "url", "left_semi").select("url", F.explode("ways").alias("d")).join(other, "d", "left_anti").groupBy("url").agg(F.collect_set(F.xxhash64("d")).alias("s"))
            a, b = sets.select(F.col("url").alias("x"), F.col("s").alias("sx")), sets.select(F.col("url").alias("y"), F.col("s").alias("sy"))
            both = F.size(F.array_intersect("sx", "sy"))
            ok = look.join(a, "x").join(b, "y").filter(both >= self.tau * (F.size("sx") + F.size("sy") - both)).select("node", F.col("y").alias("url")).distinct()
            known = self.cluster.df.union(grown.df).withColumnRenamed("node", "old")
            hit = cut(ok.join(known, "url", "left").withColumn("best", F.coalesce("old", F.min("node").over(Window.partitionBy("url")))))
            ties.add(hit.filter("node <> best").select(F.col("node").alias("a"), F.col("best").alias("b")))
            new = cut(hit.filter("old is null").select("url", F.col("best").alias("node")).distinct())
            if new.isEmpty():
                break
            grown.add(new)
        else:
            raise RuntimeError(f"clusters still grow after {max_steps} steps")
        self.step = max(self.step, after)
        out, merged = grown.df, not ties.df.isEmpty()
        if merged:  # several starts in one cluster
            comp = cut(components(ties.df.select("a", "b").distinct()).withColumnRenamed("id", "node"))
            one = lambda d: d.join(comp, "node", "left").select("url", F.coalesce("comp", "node").alias("node"))
            touched = one(out).select("node").distinct()
            old = self.cluster.df.join(comp, "node").select("url", F.col("comp").alias("node"))
            out = one(out).union(old.join(touched, "node", "left_semi"))  # earlier pages of these clusters are summarised again
            out = cut(out.distinct())
            gone = comp.select("node").union(comp.select("comp")).distinct()
            for t in (self.cluster, self.member, self.label, self.sign, self.eq, self.forest):
                t.replace(t.df.join(gone, "node", "left_anti"))
        return cut(out) if not merged else out, merged

    # Nodes.
    def summarise(self, grown: DataFrame, rnd: int) -> None:
        """Entities, labelled links and signature of the new clusters."""
        held = self.pages.df.join(grown, "url").select("url", "node", "entities", "labels")
        seen = held.select("node", F.explode("entities").alias("e")).select("node", "e.entity_id", "e.block")
        if self.entity_filter == "block":
            count = seen.groupBy("node", "block").agg(F.count("*").alias("c"))
            main = count.groupBy("node").agg(F.max(F.struct("c", "block"))["block"].alias("block"))
            seen = seen.join(main, ["node", "block"], "left_semi")
        member = self.member.add(cut(seen.select("node", "entity_id").distinct()))
        label = self.label.add(cut(held.select("node", F.explode("labels").alias("l")).select("node", "l.dst", "l.attr", "l.value").distinct()))
        self.cluster.add(grown)
        by = "entities" if self.rule == "entities" else "evidence"
        self.sign.add(cut(signatures(member, label, by).withColumn("round", F.lit(rnd))))

    def merge(self, grown: DataFrame) -> DataFrame:
        """Canonical nodes of the new ones: the earliest node with the same entities and outgoing attributes."""
        new = grown.select("node").distinct()
        if self.rule in ("none", "labels"):
            found = new.select("node", F.col("node").alias("canonical"))
        else:
            old = self.sign.df.join(self.eq.df.filter("node <> canonical"), "node", "left_anti")
            first = F.min(F.struct("round", "node")).over(Window.partitionBy("n", "fx", "fs", "out"))["node"]
            guess = cut(old.select("node", first.alias("canonical")).join(new, "node", "left_semi"))
            same = same_entities(self.member.df, guess.filter("node <> canonical")).withColumnRenamed("canonical", "same")
            found = guess.join(same, "node", "left").select("node", F.coalesce("same", "node").alias("canonical"))
        return self.eq.add(cut(found))

    def relate(self, found: DataFrame) -> DataFrame:
        """New edges (parent, child, attr, value): between nodes that a labelled link joins, of which one is new, where the
        child's entities lie in the parent's to gamma or more. Links inside a node leave their label as a loop.

        Links vote before clusters merge: a node that stands for several queries gets an edge for the label of each."""
        place = self.cluster.df
        if self.alias.parts:
            place = place.union(self.alias.df.join(place.withColumnRenamed("url", "rep"), "rep").select("url", "node"))
        canon = self.eq.df.join(found.select("node", F.lit(1).alias("is_new")), "node", "left")
        child = place.join(canon, "node").select(F.col("url").alias("dst"), F.col("node").alias("to"), F.col("canonical").alias("child"), F.col("is_new").alias("c_new"))
        ends = self.label.df.join(canon, "node").select(F.col("node").alias("of"), F.col("canonical").alias("parent"), "dst", "attr", "value", F.col("is_new").alias("p_new"))
        votes = cut(ends.join(child, "dst").filter("p_new = 1 or c_new = 1").groupBy("of", "to", "parent", "child", "attr", "value").agg(F.count("*").alias("v")))
        self.loops.add(votes.filter("parent = child").select(F.col("parent").alias("node"), "attr", "value").distinct())
        best = votes.filter("parent <> child").withColumn("r", F.row_number().over(Window.partitionBy("of", "to").orderBy(F.desc("v"), "attr", "value"))).filter("r = 1")
        edge = ["parent", "child", "attr", "value"]
        best = best.select(*edge).distinct().join(self.edges.df, edge, "left_anti")
        kid = best.join(self.member.df.withColumnRenamed("node", "child"), "child")
        both = kid.join(self.member.df.withColumnRenamed("node", "parent"), ["parent", "entity_id"]).groupBy("parent", "child", "attr", "value").agg(F.count("*").alias("overlap"))
        n = self.sign.df.select(F.col("node").alias("child"), "n")
        return self.edges.add(cut(both.join(n, "child").filter(F.col("overlap") >= self.gamma * F.col("n")).select("parent", "child", "attr", "value")))

    # Forest.
    def extend_forest(self, found: DataFrame, edges: DataFrame, max_rounds: int = 64) -> None:
        """tree and predicates, relative to the tree's root, of each canonical node; trees that an edge joins become one.

        A new node stands in its parents' smallest tree, or is the root of its own. New labels go down from where they
        are found, changed nodes only; so when a root gets a parent, its tree's predicates are resolved by the parent's."""
        empty = F.array().cast("array<string>")
        step = F.concat("attr", F.lit("="), "value")
        loop = self.loops.df.groupBy("node").agg(F.collect_set(step).alias("own"))
        start = found.filter("node = canonical").select("node", F.lit(None).cast("string").alias("tree"), empty.alias("preds"))
        told = self.forest.df.unionByName(start).join(loop, "node", "left").withColumn("after", F.array_sort(F.array_union("preds", F.coalesce("own", empty))))
        told = cut(told.select("node", "tree", "preds", "after"))
        say = edges.select("parent", "child", step.alias("step")).union(self.edges.df.join(told.filter("size(preds) <> size(after)").select(F.col("node").alias("parent")), "parent", "left_semi").select("parent", "child", step)).distinct()
        for _ in range(max_rounds):
            say = cut(say)
            if say.isEmpty():
                break
            forest = told.select("node", "tree", F.col("after").alias("preds"))
            heard = say.join(forest.withColumnRenamed("node", "parent"), "parent").select(F.col("child").alias("node"), F.col("tree").alias("t"), F.array_union("preds", F.array("step")).alias("p"))
            heard = heard.groupBy("node").agg(F.flatten(F.collect_set("p")).alias("more"), F.min("t").alias("t"))
            told = cut(forest.join(heard, "node", "left").select("node", F.coalesce("tree", "t").alias("tree"), "preds", F.array_sort(F.array_union("preds", F.coalesce("more", empty))).alias("after"), (F.col("tree").isNull() & F.col("t").isNotNull()).alias("placed")))
            moved = told.filter("placed or size(preds) <> size(after)").select(F.col("node").alias("parent"))
            say = self.edges.df.join(moved, "parent", "left_semi").select("parent", "child", step.alias("step"))
        else:
            raise RuntimeError(f"predicates still change after {max_rounds} rounds")
        forest = told.select("node", F.coalesce("tree", "node").alias("tree"), F.col("after").alias("preds"))
        tree = forest.select("node", "tree")
        joined = cut(edges.join(tree.select(F.col("node").alias("parent"), F.col("tree").alias("a")), "parent").join(tree.select(F.col("node").alias("child"), F.col("tree").alias("b")), "child").filter("a <> b").select("a", "b").distinct())
        if not joined.isEmpty():
            comp = components(joined).select(F.col("id").alias("tree"), "comp")
            forest = forest.join(comp, "tree", "left").select("node", F.coalesce("comp", "tree").alias("tree"), "preds")
        self.forest.replace(forest)

    # Frontier.
    def next_frontier(self, grown: DataFrame, found: DataFrame) -> DataFrame:
        """Addresses to start from: linked from new nodes that stand for themselves, not clustered yet. By the rules with
        labels, pages that must show a query known in the same tree are not fetched: they become aliases."""
        alive = found.filter("node = canonical").select("node") if self.rule != "none" else found.select("node")
        own = self.pages.df.join(grown.join(alive, "node", "left_semi"), "url").select("node", "ways", "labels", "pager")
        past = self.cluster.df.select("url").union(self.alias.df.select("url")).union(self.pages.df.filter("not is_list").select("url"))
        to = own.select("node", F.explode("labels").alias("l")).select("node", F.col("l.dst").alias("url"), F.concat("l.attr", F.lit("="), "l.value").alias("step"))
        to = to.distinct().join(past, "url", "left_anti")
        if "labels" in self.rule:
            tell = to.join(self.forest.df, "node").select("url", "tree", F.array_sort(F.array_union("preds", F.array("step"))).alias("preds"))
            tell = tell.groupBy("url", "tree").agg(F.min("preds").alias("preds"))
            # Trees start at roots of their own, so sets of labels are compared inside a tree only.
            place = self.eq.df.join(self.cluster.df, "node").groupBy(F.col("canonical").alias("node")).agg(F.min("url").alias("rep"))
            known = self.forest.df.join(place, "node").groupBy("tree", "preds").agg(F.min("rep").alias("known"))
            tell = cut(tell.join(known, ["tree", "preds"], "left").withColumn("rep", F.coalesce("known", F.min("url").over(Window.partitionBy("tree", "preds")))))
            self.alias.add(tell.filter("url <> rep").select("url", "rep"))
        front = to.select("url")
        if self.rollups:
            # Links without a heading and a number in the anchor: to shorter queries, other orders, or no lists at all.
            rest = F.array_except(F.array_except("ways", F.transform("labels", lambda x: x["dst"])), F.col("pager"))
            front = front.union(own.select(F.explode(rest).alias("url")).distinct().join(past, "url", "left_anti"))
        return cut(front.distinct().join(self.alias.df.select("url"), "url", "left_anti"))


def run_online(link, seeds: DataFrame | None = None, tau: float = 0.6, gamma: float = 0.95, lookahead: str = "lazy", rule: str = "evidence", entity_filter: str = "none", max_rounds: int = 64, max_pages: int | None = None, rollups: bool | None = None) -> dict:
    """Nodes, edges, loops, forest (node, tree, preds), member and recovered pairs, crawl_log(url, op, round, step), and
    complete: False if max_pages ended the crawl. A crawl that has not ended after max_rounds is an error.

    rule: evidence (entities and outgoing attributes), entities, labels (before crawling), evidence_or_labels, none
    (nothing is pruned). With rollups (left out: with seeds given), unlabelled links are followed too, so one list page
    anywhere reaches the whole site; from the root, labelled links and pagers do. link: all links of the site, or a server
    that makes its pages when they are asked for."""
    rollups = seeds is not None if rollups is None else rollups
    site = StoredSite(link) if isinstance(link, DataFrame) else link
    crawl = Crawl(site, tau, gamma, lookahead, rule, entity_filter, rollups)
    frontier = cut((seeds if seeds is not None else site.root()).select("url").distinct())
    complete = True
    for rnd in range(max_rounds):
        grown, merged = crawl.grow(frontier, rnd)
        crawl.summarise(grown, rnd)
        found = crawl.merge(grown)
        crawl.extend_forest(found, crawl.relate(found))
        frontier = crawl.next_frontier(grown, found)
        if frontier.isEmpty():
            break
        if max_pages and crawl.pages.df.count() >= max_pages:
            complete = False
            break
    else:
        raise RuntimeError(f"the crawl has not ended after {max_rounds} rounds")
    eq, nodes = crawl.eq.df, crawl.forest.df.select("node", "preds")
    own = cut(crawl.member.df.join(eq, "node").select(F.col("canonical").alias("node"), "entity_id").distinct())
    return {"cluster": crawl.cluster.df, "member": own, "edges": crawl.edges.df, "loops": crawl.loops.df.distinct(), "forest": crawl.forest.df, "nodes": nodes, "eq": eq, "log": crawl.log, "pages": crawl.pages.df, "complete": complete, "recovered": propagate_predicates(own, nodes)}


def spread_run():
    """A function of the pages of one run (u, is_list, pager as hashes; told, the round in which another page leads there;
    best, the one known before): u, round of those reached earlier than known, along the run's pagers too. A closure, as
    Spark's Python workers need not have this package."""

    def spread(pages):
        import heapq

        import pandas as pd

        us, lists = pages["u"].tolist(), pages["is_list"].tolist()
        at = {u: i for i, u in enumerate(us)}
        pager = [[at[v] for v in p if v in at] for p in pages["pager"]]
        known = dict(enumerate(pages["best"].tolist()))
        first = {i: b for i, b in known.items() if b >= 0}
        heap = [(t, i) for i, t in enumerate(pages["told"].tolist()) if t >= 0]
        heapq.heapify(heap)
        while heap:
            t, i = heapq.heappop(heap)
            if t < first.get(i, t + 1):
                first[i] = t
                if lists[i]:
                    for j in pager[i]:
                        heapq.heappush(heap, (t + 1, j))
        news = [(us[i], t) for i, t in first.items() if t != known[i]]
        return pd.DataFrame({"u": [u for u, _ in news], "round": [t for _, t in news]}).astype({"u": "int64", "round": "int32"})

    return spread


def crawl_by_url(link: DataFrame, seeds: DataFrame | None = None, max_rounds: int | None = None) -> DataFrame:
    """The page-centric crawler: crawl_log(url, op, round, step) of every page reached but entity pages, each new address
    fetched and scanned once, in the round after the first page that links to it. It ends when no address is new, after
    however many rounds; with max_rounds, a crawl that has more is an error.

    Where pages don't change, rounds are found list by list: each pass takes what other pages lead to, and goes through whole
    pagers in one task; a page that a later pass reaches earlier is told on again. Else a pass is a round."""
    site = site_pages(link)
    front = cut((seeds if seeds is not None else root_page(site)).select("url").distinct())
    log = _rounds_of_changing(site, front, max_rounds) if "born" in link.columns else _rounds(site, front)
    if max_rounds is not None and not log.filter(F.col("round") >= max_rounds).isEmpty():
        raise RuntimeError("the crawl did not end")
    return log.select("url", F.explode(F.array(F.lit("fetch"), F.lit("scan"))).alias("op"), "round", F.col("round").alias("step"))


def _rounds_of_changing(site: DataFrame, front: DataFrame, max_rounds: int | None) -> DataFrame:
    seen = Rows(site.sparkSession, "url string, round int")
    for rnd in count() if max_rounds is None else range(max_rounds + 1):
        got = cut(fetch(site, front, rnd).select("url", "is_list", F.lit(rnd).alias("round"), "ways"))
        seen.add(got)
        front = cut(got.filter("is_list").select(F.explode("ways").alias("url")).distinct().join(seen.df.select("url"), "url", "left_anti"))
        if front.isEmpty():
            break
    return seen.df


def _rounds(site: DataFrame, front: DataFrame) -> DataFrame:
    runs, spark = pager_runs(site), site.sparkSession
    best = spark.createDataFrame([], "url string, round int")
    told = front.select("url", F.lit(0).alias("round"))
    hashed = F.transform("pager", lambda d: F.xxhash64(d)).alias("pager")
    while True:
        known = best.withColumnRenamed("round", "best")
        news = cut(told.join(known, "url", "left").filter("best is null or round < best").join(runs, "url", "left").select("url", "round", "run"))
        if news.isEmpty():
            return best
        shelf = runs.join(news.select("run").distinct(), "run")
        shelf = fetch(site, shelf, 0).select("url", "is_list", hashed).join(shelf, "url")
        shelf = shelf.join(news.select("url", F.col("round").alias("told")), "url", "left").join(known, "url", "left")
        shelf = shelf.select("run", "u", "pager", F.coalesce("is_list", F.lit(False)).alias("is_list"), F.coalesce("told", F.lit(-1)).alias("told"), F.coalesce("best", F.lit(-1)).alias("best"))
        walked = shelf.groupBy("run").applyInPandas(spread_run(), "u long, round int").join(runs, "u").select("url", "round")
        got = cut(walked.unionByName(news.filter("run is null").select("url", "round")))
        best = cut(best.unionByName(got).groupBy("url").agg(F.min("round").alias("round")))
        ways = fetch(site, got, 0).filter("is_list").join(got, "url").select(F.explode("ways").alias("url"), (F.col("round") + 1).alias("round"))
        told = cut(ways.groupBy("url").agg(F.min("round").alias("round")))
