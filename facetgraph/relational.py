"""The operators around the methods, one query each, with SQL twins."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .operators.pages import extract_links, link_degree
from .plans.graph import shared_dir
from .sites import size_band, table

Q: dict = {}
SQL: dict = {}


def op(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def _simple(name, sql, f):
    op(name, sql)(lambda s, d: f(lambda t: table(s, d, t)))


_simple("op_scan_project_filter", "SELECT p_partkey, p_brand, p_size FROM part WHERE p_brand = 'Brand#7' AND p_type LIKE 'S%'", lambda t: t("part").filter((F.col("p_brand") == "Brand#7") & F.col("p_type").startswith("S")).select("p_partkey", "p_brand", "p_size"))
_simple("op_null_safe_filter", "SELECT d.doc_id, coalesce(l.toxic, -1) toxic FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.toxic IS NOT DISTINCT FROM NULL OR l.toxic = 1", lambda t: t("documents").select("doc_id").join(t("labels"), "doc_id", "left").filter(F.col("toxic").eqNullSafe(None) | (F.col("toxic") == 1)).select("doc_id", F.coalesce("toxic", F.lit(-1)).alias("toxic")))
_simple("op_like_rlike", "SELECT page_id FROM pages WHERE regexp_matches(url, '/(en|de)/[0-9]+') AND html LIKE '%<article>%'", lambda t: t("pages").filter(F.col("url").rlike("/(en|de)/[0-9]+") & F.col("html").like("%<article>%")).select("page_id"))
_simple("op_join_broadcast", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey", lambda t: t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name"))
_simple("op_join_sortmerge", "SELECT o_orderstatus, CAST(count(*) AS BIGINT) n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1", lambda t: t("orders").hint("merge").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")))
_simple("op_join_shuffle_hash", "SELECT c_mktsegment, CAST(count(*) AS BIGINT) n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", lambda t: t("orders").join(t("customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")))
_simple("op_join_left", "SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)", lambda t: t("documents").select("doc_id").join(t("labels").select("doc_id", "quality"), "doc_id", "left"))
_simple("op_join_full", "SELECT a.k x, b.k y FROM (SELECT p_partkey k FROM part WHERE p_size < 30) a FULL JOIN (SELECT p_partkey k FROM part WHERE p_size > 20) b ON a.k = b.k", lambda t: t("part").filter("p_size < 30").select(F.col("p_partkey").alias("x")).join(t("part").filter("p_size > 20").select(F.col("p_partkey").alias("y")), F.col("x") == F.col("y"), "full_outer"))
_simple("op_join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)", lambda t: t("customer").join(t("orders").filter("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
_simple("op_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)", lambda t: t("customer").join(t("orders").filter("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
_simple("op_join_range", "WITH b(lo, hi, band) AS (VALUES (0, 920, 'a'), (920, 960, 'b'), (960, 100000, 'c')) SELECT p_partkey, band FROM part JOIN b ON p_retailprice >= lo AND p_retailprice < hi", lambda t: t("part").join(F.broadcast(t("part").sparkSession.createDataFrame([(0, 920, "a"), (920, 960, "b"), (960, 100000, "c")], "lo int, hi int, band string")), (F.col("p_retailprice") >= F.col("lo")) & (F.col("p_retailprice") < F.col("hi"))).select("p_partkey", "band"))


@op("op_join_asof", "SELECT a.event_id, max(b.ts) last_view FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'view' AND b.ts <= a.ts WHERE a.event_type = 'purchase' GROUP BY 1")
def _asof(s, d):
    """The latest view at or before each purchase, by a window over both sides together."""
    e = table(s, d, "events").filter("event_type in ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return seen.filter("event_type = 'purchase'").select("event_id", "last_view")


_simple("op_join_interval", "SELECT a.event_id x, b.event_id y FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR", lambda t: t("events").select("user_id", F.col("event_id").alias("x"), F.col("ts").alias("tx")).join(t("events").select("user_id", F.col("event_id").alias("y"), F.col("ts").alias("ty")), "user_id").filter((F.col("x") < F.col("y")) & F.col("ty").between(F.col("tx") - F.expr("interval 1 hour"), F.col("tx") + F.expr("interval 1 hour"))).select("x", "y"))
_simple("op_join_self", "SELECT a.n_nationkey x, b.n_nationkey y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", lambda t: t("nation").select("n_regionkey", F.col("n_nationkey").alias("x")).join(t("nation").select("n_regionkey", F.col("n_nationkey").alias("y")), "n_regionkey").filter("x < y").select("x", "y"))
_simple("op_join_cross", "SELECT r_name, p.t template FROM region, (VALUES ('/s/'), ('/k/')) p(t)", lambda t: t("region").select("r_name").crossJoin(t("region").sparkSession.createDataFrame([("/s/",), ("/k/",)], "template string")))


@op("op_join_lateral", "SELECT p_brand, x.p_partkey FROM (SELECT DISTINCT p_brand FROM part) b, LATERAL (SELECT p_partkey FROM part q WHERE q.p_brand = b.p_brand ORDER BY p_retailprice DESC, p_partkey LIMIT 2) x")
def _lateral(s, d):
    p = table(s, d, "part")
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return p.withColumn("r", F.row_number().over(w)).filter("r <= 2").select("p_brand", "p_partkey")


_simple("op_agg_basic", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) q, CAST(count(*) AS BIGINT) n FROM lineitem GROUP BY 1, 2", lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").cast("long").alias("q"), F.count("*").alias("n")))
_simple("op_agg_distinct", "SELECT l_returnflag, CAST(count(DISTINCT l_partkey) AS BIGINT) parts FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts")))
_simple("op_agg_filtered", "SELECT CAST(count(*) FILTER (l_quantity > 25) AS BIGINT) a, CAST(count(*) FILTER (l_returnflag = 'R') AS BIGINT) b FROM lineitem", lambda t: t("lineitem").agg(F.count(F.when(F.col("l_quantity") > 25, 1)).alias("a"), F.count(F.when(F.col("l_returnflag") == "R", 1)).alias("b")))
_simple("op_agg_cube", "SELECT p_brand, p_type, CAST(grouping_id(p_brand, p_type) AS BIGINT) gid, CAST(count(*) AS BIGINT) n FROM part GROUP BY CUBE (p_brand, p_type)", lambda t: t("part").cube("p_brand", "p_type").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n")))
_simple("op_agg_rollup", "SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS BIGINT) n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", lambda t: t("orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
_simple("op_agg_grouping_sets", "SELECT p_brand, p_type, CAST(count(*) AS BIGINT) n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())", lambda t: t("part").groupingSets([[F.col("p_brand")], [F.col("p_type")], []], F.col("p_brand"), F.col("p_type")).agg(F.count("*").alias("n")))
_simple("op_agg_pivot", "SELECT user_id, CAST(count(*) FILTER (event_type = 'view') AS BIGINT) views, CAST(count(*) FILTER (event_type = 'purchase') AS BIGINT) purchases FROM events GROUP BY 1", lambda t: t("events").groupBy("user_id").pivot("event_type", ["view", "purchase"]).agg(F.count("event_id")).na.fill(0).withColumnsRenamed({"view": "views", "purchase": "purchases"}))
_simple("op_agg_collect", "SELECT n_regionkey, list_sort(list(DISTINCT n_name)) names FROM nation GROUP BY 1", lambda t: t("nation").groupBy("n_regionkey").agg(F.array_sort(F.collect_set("n_name")).alias("names")))
_simple("op_agg_approx", "SELECT true AS close", lambda t: t("lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("e")).select((F.abs(F.col("a") - F.col("e")) <= 0.08 * F.col("e")).alias("close")))
_simple("op_agg_having", "SELECT o_custkey, CAST(count(*) AS BIGINT) n FROM orders GROUP BY 1 HAVING count(*) > 10", lambda t: t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).filter("n > 10"))
_simple("op_agg_argmax", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey DESC) = 1", lambda t: t("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("o_orderkey")))
_simple("op_agg_mode", "SELECT user_id, event_type FROM (SELECT user_id, event_type, count(*) c FROM events GROUP BY 1, 2) QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY c DESC, event_type) = 1", lambda t: t("events").groupBy("user_id").agg(F.mode("event_type", True).alias("event_type")))
_simple("op_win_rank", "SELECT p_partkey, CAST(rank() OVER w AS INT) r, CAST(dense_rank() OVER w AS INT) dr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice)", lambda t: t("part").select("p_partkey", F.rank().over(Window.partitionBy("p_brand").orderBy("p_retailprice")).alias("r"), F.dense_rank().over(Window.partitionBy("p_brand").orderBy("p_retailprice")).alias("dr")))
_simple("op_win_page_number", "SELECT p_partkey, CAST(ceil(row_number() OVER (PARTITION BY p_brand ORDER BY p_partkey) / 20.0) AS INT) page_no FROM part", lambda t: t("part").select("p_partkey", F.ceil(F.row_number().over(Window.partitionBy("p_brand").orderBy("p_partkey")) / 20).cast("int").alias("page_no")))
_simple("op_win_lag", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) prev FROM orders", lambda t: t("orders").select("o_orderkey", F.lag("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("prev")))
_simple("op_win_running", "SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) n FROM events", lambda t: t("events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("n")))
_simple("op_win_range", "SELECT p_partkey, CAST(count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS BIGINT) n FROM part", lambda t: t("part").select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 0)).alias("n")))
_simple("op_win_ntile", "SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey) AS INT) q FROM part", lambda t: t("part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_type").orderBy("p_retailprice", "p_partkey")).alias("q")))
_simple("op_sort_limit", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10", lambda t: t("part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select("p_partkey", "p_retailprice"))
_simple("op_topk_per_group", "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) <= 3", lambda t: t("part").withColumn("r", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey"))).filter("r <= 3").select("p_brand", "p_partkey"))
for _name, _word, _f in (("union", "UNION", lambda a, b: a.union(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.union(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    _simple(f"op_{_name}", f"SELECT p_brand, p_size FROM part WHERE p_size < 30 {_word} SELECT p_brand, p_size FROM part WHERE p_type LIKE 'S%'", lambda t, f=_f: f(t("part").filter("p_size < 30").select("p_brand", "p_size"), t("part").filter("p_type like 'S%'").select("p_brand", "p_size")))
_simple("op_string", "SELECT p_partkey, upper(p_name) u, length(p_name) n, md5(p_brand) h, levenshtein(p_brand, 'Brand#10') d FROM part", lambda t: t("part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.md5("p_brand").alias("h"), F.levenshtein("p_brand", F.lit("Brand#10")).cast("long").alias("d")))
_simple("op_regex", "SELECT page_id, regexp_extract(url, '/([a-z]{2})/', 1) lang FROM pages", lambda t: t("pages").select("page_id", F.regexp_extract("url", "/([a-z]{2})/", 1).alias("lang")))
_simple("op_url", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) host FROM pages", lambda t: t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")))
_simple("op_date", "SELECT CAST(year(l_shipdate) AS INT) y, CAST(month(l_shipdate) AS INT) m, CAST(count(*) AS BIGINT) n FROM lineitem GROUP BY 1, 2", lambda t: t("lineitem").groupBy(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m")).agg(F.count("*").alias("n")))
_simple("op_math", "SELECT p_partkey, CAST(p_size % 7 AS INT) m, CAST(floor(p_size / 3.0) AS BIGINT) f, CAST(factorial(p_size % 5) AS BIGINT) k FROM part", lambda t: t("part").select("p_partkey", F.pmod("p_size", F.lit(7)).cast("int").alias("m"), F.floor(F.col("p_size") / 3).alias("f"), F.factorial(F.col("p_size") % 5).alias("k")))
_simple("op_array", "SELECT vec_id, len(embedding) n, len(list_filter(embedding, lambda x: x > 0)) pos FROM embeddings", lambda t: t("embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos")))
_simple("op_map", "SELECT p_partkey, p_type v FROM part", lambda t: t("part").select("p_partkey", F.create_map(F.lit("type"), "p_type", F.lit("brand"), "p_brand").alias("a")).select("p_partkey", F.map_filter("a", lambda k, _: k == "type")["type"].alias("v")))
_simple("op_struct", "SELECT p_partkey, p_brand b FROM part", lambda t: t("part").select("p_partkey", F.struct(F.col("p_brand").alias("b"), "p_size").alias("s")).select("p_partkey", "s.b"))
_simple("op_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) k FROM events", lambda t: t("events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
_simple("op_variant", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) k FROM events", lambda t: t("events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")))
_simple("op_explode", "SELECT vec_id, unnest(embedding[1:3]) x FROM embeddings", lambda t: t("embeddings").select("vec_id", F.explode(F.slice("embedding", 1, 3)).alias("x")))
_simple("op_posexplode", "SELECT vec_id, CAST(i AS INT) i, embedding[i + 1] x FROM embeddings, range(3) r(i)", lambda t: t("embeddings").select("vec_id", F.posexplode(F.slice("embedding", 1, 3)).alias("i", "x")))


@op("op_udf_scalar", "SELECT page_id, CAST(length(url) AS BIGINT) n FROM pages")
def _udf(s, d):
    @F.pandas_udf(T.LongType())
    def n(u: pd.Series) -> pd.Series:
        return u.str.len()

    return table(s, d, "pages").select("page_id", n("url").alias("n"))


@op("op_udaf", "SELECT l_returnflag, CAST(max(l_quantity) - min(l_quantity) AS DOUBLE) spread FROM lineitem GROUP BY 1")
def _udaf(s, d):
    @F.pandas_udf(T.DoubleType())
    def spread(x: pd.Series) -> float:
        return float(x.max() - x.min())

    return table(s, d, "lineitem").groupBy("l_returnflag").agg(spread("l_quantity").alias("spread"))


@op("op_udtf_links", "SELECT page_id, CAST(count(*) AS BIGINT) n FROM (SELECT page_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\">')) FROM pages) GROUP BY 1")
def _udtf(s, d):
    @F.udtf(returnType="dst string, anchor string")
    class Links:
        """Anchors by a tolerant parser."""

        def eval(self, html: str):
            from html.parser import HTMLParser

            out: list = []

            class P(HTMLParser):
                def handle_starttag(self, tag, attrs):
                    if tag == "a" and dict(attrs).get("href") is not None:
                        out.append([dict(attrs)["href"], ""])
                        self.open = True

                def handle_endtag(self, tag):
                    if tag == "a":
                        self.open = False

                def handle_data(self, data):
                    if getattr(self, "open", False):
                        out[-1][1] += data

            P().feed(html or "")
            yield from map(tuple, out)

    s.udtf.register("page_anchors", Links)
    table(s, d, "pages").createOrReplaceTempView("_pages")
    return s.sql("SELECT page_id, count(*) n FROM _pages, LATERAL page_anchors(html) GROUP BY page_id")


@op("op_apply_per_site", "SELECT n_regionkey, CAST(count(*) AS BIGINT) n FROM nation GROUP BY 1")
def _apply(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").applyInPandas(lambda k, p: pd.DataFrame({"n_regionkey": [k[0]], "n": [len(p)]}), "n_regionkey int, n long")


@op("op_sink_roundtrip", "SELECT CAST(p_partkey AS BIGINT) p_partkey, p_brand, p_size FROM part")
def _sink(s, d):
    """Through Parquet, ORC, JSON and CSV in turn, in the shared folder."""
    df = table(s, d, "part").select("p_partkey", "p_brand", "p_size")
    base = f"{shared_dir(s)}/sink-{uuid.uuid4().hex}"
    for fmt in ("parquet", "orc", "json", "csv"):
        w = df.write.partitionBy("p_size") if fmt == "parquet" else df.write
        w.format(fmt).save(f"{base}/{fmt}")
        df = s.read.format(fmt).schema("p_partkey long, p_brand string, p_size int").load(f"{base}/{fmt}")
    return df


_simple("page_links", "SELECT url src, CAST(pos AS INT) pos, dst FROM (SELECT url, unnest(range(len(a))) pos, unnest(a) dst FROM (SELECT url, regexp_extract_all(html, '<a href=\"([^\"]*)\">', 1) a FROM pages))", lambda t: extract_links(t("pages")).select("src", "pos", "dst"))
_simple("link_df", "SELECT dst, CAST(count(*) AS BIGINT) n FROM (SELECT DISTINCT url, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\">', 1)) dst FROM pages) GROUP BY 1", lambda t: extract_links(t("pages")).select("src", "dst").distinct().groupBy("dst").agg(F.count("*").alias("n")))
_simple("link_degree", "SELECT url src, CAST(len(regexp_extract_all(html, '<a href=\"([^\"]*)\">', 1)) AS BIGINT) n FROM pages", lambda t: link_degree(t("pages")))
_simple("page_titles", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) title FROM pages", lambda t: t("pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")))
_simple("size_bands", "SELECT p_partkey, CAST(CAST(least(4, (p_size - 1) // 10) AS INT) AS VARCHAR) band FROM part", lambda t: t("part").select("p_partkey", size_band("p_size").alias("band")))


def replay(s, d, name: str, parts: int = 4):
    """The events as a file stream, several files one by one; a frame with a TIMESTAMP ts."""
    e = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    base = f"{shared_dir(s)}/{name}-{uuid.uuid4().hex}"
    e.repartitionByRange(parts, "event_id").write.parquet(f"{base}/in")
    return s.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in"), base


def drain(stream: DataFrame, base: str, mode: str = "append") -> DataFrame:
    """Runs the stream to its end into Parquet (append) or keeps the last complete result, and reads it."""
    s = stream.sparkSession
    out = f"{base}/out"
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True)
    if mode == "append":
        q = w.format("parquet").option("path", out).start()
    else:
        q = w.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).start()
    q.awaitTermination()
    return s.read.schema(stream.schema).parquet(out)


def _stream(name, sql, build, mode="complete"):
    def f(s, d):
        st, base = replay(s, d, name)
        return drain(build(st, s, d), base, mode)

    op(name, sql)(f)


_stream("op_stream_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) t, event_type, CAST(count(*) AS BIGINT) n FROM events GROUP BY 1, 2", lambda st, s, d: st.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("t"), "event_type", "n"))
_stream("op_stream_sliding", "SELECT time_bucket(INTERVAL 12 HOUR, ts) - o * INTERVAL 12 HOUR t, CAST(count(*) AS BIGINT) n FROM events, range(2) r(o) GROUP BY 1", lambda st, s, d: st.groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("t"), "n"))
_stream("op_stream_session", "SELECT user_id, CAST(count(*) AS BIGINT) n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) k FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END new FROM events)) GROUP BY user_id, k", lambda st, s, d: st.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n")).select("user_id", "n"))
_stream("op_stream_dedup", "SELECT DISTINCT event_id FROM events", lambda st, s, d: st.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "append")
_stream("op_stream_static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey", lambda st, s, d: st.join(table(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"), "append")
