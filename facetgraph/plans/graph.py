"""Iterative graph plans: components, transitive reduction, accumulation of labels along paths."""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; where it is unset, a temporary folder of a single machine. Also sets the
    folder of checkpoints."""
    context = spark.sparkContext._jsc.sc()
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not context.getCheckpointDir().isDefined():
        if not named and not context.isLocal():
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="facetgraph_"))
    return (named or context.getCheckpointDir().get()).rstrip("/")


def _drop(spark: SparkSession, path: str) -> None:
    try:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001  the session may be gone when the interpreter ends
        pass


#: Folders of the applications of this interpreter, dropped at its end.
_FOLDERS: set[str] = set()


def cut(df: DataFrame) -> DataFrame:
    """Ends df's lineage: written as Parquet in the session's shared folder and read again.

    Written once (a checkpoint computes its last stage twice), read by column, and of known size, so that joins with small
    tables need no sort. Lost executors cost nothing that is written; the files go when the driver's interpreter ends.

    Spark plans by the size of files, and these hold names and ids packed many times; so the session's plans count them as
    PACKED times as large, else millions of rows are broadcast through the driver. What proves small when run still is."""
    spark = df.sparkSession
    folder = f"{shared_dir(spark)}/facetgraph-{spark.sparkContext.applicationId}"
    if folder not in _FOLDERS:
        _FOLDERS.add(folder)
        atexit.register(_drop, spark, folder)
    path = f"{folder}/{uuid.uuid4().hex}"
    if float(spark.conf.get(FILE_FACTOR)) < PACKED:
        spark.conf.set(FILE_FACTOR, str(PACKED))
    with _free_shuffles(spark):
        df.write.option("compression", "zstd").parquet(path)  # addresses and pages as text: much smaller than by default
    _WRITTEN.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out.written_to = path
    return out


FILE_FACTOR = "spark.sql.sources.fileCompressionFactor"
#: How much larger tables written by cut are in memory than in their files.
PACKED = 16.0
FREE_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Tables that cut wrote and nobody has dropped.
_WRITTEN: list[tuple[SparkSession, str]] = []


#: Threads that write, and the session's setting before the first of them.
_WRITING: dict = {"n": 0, "before": None}
_LOCK = threading.Lock()


@contextmanager
def _free_shuffles(spark: SparkSession):
    """What was shuffled for a table is of no use once it is written; threads may write at the same time."""
    with _LOCK:
        if not _WRITING["n"]:
            _WRITING["before"] = spark.conf.get(FREE_SHUFFLES)
            spark.conf.set(FREE_SHUFFLES, "true")
        _WRITING["n"] += 1
    try:
        yield
    finally:
        with _LOCK:
            _WRITING["n"] -= 1
            if not _WRITING["n"]:
                spark.conf.set(FREE_SHUFFLES, _WRITING["before"])


def together(*makes) -> list:
    """The results of functions that don't need each other, run in threads: the many small jobs of one crawl leave most cores
    idle. Not for functions that call only(), which deletes what is written beside it."""
    with ThreadPoolExecutor(len(makes)) as pool:
        return [f.result() for f in [pool.submit(m) for m in makes]]


def drop(*tables: DataFrame) -> None:
    """Deletes what cut wrote for the tables; only for those that nothing reads any more."""
    gone = {t.written_to for t in tables}
    for entry in [e for e in _WRITTEN if e[1] in gone]:
        _drop(*entry)
        _WRITTEN.remove(entry)


def only(make):
    """make(), a table or several given back by cut; the other tables that were written for it are deleted."""
    mark = len(_WRITTEN)
    out = make()
    kept = {t.written_to for t in (out if isinstance(out, tuple) else (out,))}
    for entry in [e for e in _WRITTEN[mark:] if e[1] not in kept]:
        _drop(*entry)
        _WRITTEN.remove(entry)
    return out


def components(edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(id, comp): comp is the smallest id reachable over edges(a, b). Each round all ids of a label move together to the
    least label beside any of them, and labels to their labels' labels; so rounds grow with the logarithm of the ids, also
    on long paths whose ids are in no order."""
    both = cut(edges.select("a", "b").union(edges.select("b", "a")).filter("a <> b").distinct())
    last = label = cut(both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("comp")))
    for _ in range(max_rounds):
        near = both.join(label.select(F.col("id").alias("b"), F.col("comp").alias("n")), "b").groupBy(F.col("a").alias("id")).agg(F.min("n").alias("n"))
        hook = label.join(near, "id").groupBy("comp").agg(F.min("n").alias("n")).select(F.col("comp").alias("id"), "n")
        up = cut(label.join(hook, "id", "left").select("id", "comp", F.least("comp", F.coalesce("n", "comp")).alias("up")))
        to = up.select(F.col("id").alias("via"), F.col("up").alias("to"))
        step = up.select("id", "comp", F.col("comp").alias("via")).join(to, "via").select("id", "comp", F.col("to").alias("via")).join(to, "via")
        step = cut(step.select("id", F.col("comp").alias("old"), F.least("to", "comp").alias("comp")))
        drop(last, up)
        last, label = step, step.select("id", "comp")
        if step.filter("comp <> old").isEmpty():
            drop(both)
            return label
    raise RuntimeError(f"no fixpoint in {max_rounds} rounds")


def reduce_transitive(edges: DataFrame) -> DataFrame:
    """edges(parent, child, ...) without those that a path of two edges replaces."""
    e = edges.select("parent", "child").distinct()
    two = e.alias("x").join(e.alias("y"), F.col("x.child") == F.col("y.parent")).select(F.col("x.parent").alias("parent"), F.col("y.child").alias("child")).distinct()
    return edges.join(two, ["parent", "child"], "left_anti")


def recover_queries(edges: DataFrame, nodes: DataFrame, loops: DataFrame | None = None, how: str = "longest", max_rounds: int = 64) -> DataFrame:
    """(node, preds): the sorted set of attr=value labels gathered on the way from a source; nodes(node).

    longest: on longest paths; several to one query carry the same labels. union_over_parents: on all paths. A node that
    stands for several queries with equal entities gets the labels of all, and those of loops(node, attr, value): each
    is true of every entity there."""
    none = F.array().cast("array<string>")
    own = nodes.select("node").withColumn("own", none)
    if loops is not None:
        kept = loops.groupBy("node").agg(F.array_sort(F.collect_set(F.concat("attr", F.lit("="), "value"))).alias("own"))
        own = nodes.select("node").join(kept, "node", "left").select("node", F.coalesce("own", none).alias("own"))
    own = cut(own)
    has_parent = edges.select(F.col("child").alias("node")).distinct()
    level = own.join(has_parent, "node", "left_anti").select("node", F.col("own").alias("preds"))
    found = level.withColumn("depth", F.lit(0))
    steps = edges.select("parent", F.col("child").alias("node"), F.concat("attr", F.lit("="), "value").alias("step")).distinct()
    for depth in range(1, max_rounds + 1):
        reached = level.withColumnRenamed("node", "parent").join(steps, "parent").select("node", F.array_union("preds", F.array("step")).alias("preds"))
        level = reached.groupBy("node").agg(F.flatten(F.collect_set("preds")).alias("preds"))
        level = cut(level.join(own, "node").select("node", F.array_sort(F.array_union("preds", "own")).alias("preds")))
        if level.isEmpty():
            if how == "union_over_parents":
                return found.groupBy("node").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("preds")))).alias("preds"))
            return found.groupBy("node").agg(F.max_by("preds", "depth").alias("preds"))
        found = cut(found.unionByName(level.withColumn("depth", F.lit(depth))))
    raise RuntimeError("the graph has a cycle or is too deep")


def conflicting_parents(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """node, parent, lacking: parents whose labels and edge a node's predicates lack; nodes(node, preds). Empty where all
    paths to a node say the same."""
    p = nodes.select(F.col("node").alias("parent"), F.col("preds").alias("_p"))
    e = edges.join(p, "parent").join(nodes.select(F.col("node").alias("child"), "preds"), "child")
    lacking = F.array_except(F.array_union("_p", F.array(F.concat("attr", F.lit("="), "value"))), "preds")
    return e.select(F.col("child").alias("node"), "parent", lacking.alias("lacking")).filter(F.size("lacking") > 0)


def longest_paths(edges: DataFrame, max_rounds: int = 16) -> DataFrame:
    """(node, depth): edges on a longest path from a source."""
    e = edges.select("parent", "child").distinct()
    level = e.select(F.col("parent").alias("node")).union(e.select("child")).distinct().join(e.select(F.col("child").alias("node")).distinct(), "node", "left_anti").withColumn("depth", F.lit(0))
    found = level
    for depth in range(1, max_rounds + 1):
        level = cut(e.join(level.select(F.col("node").alias("parent")), "parent").select(F.col("child").alias("node")).distinct().withColumn("depth", F.lit(depth)))
        if level.isEmpty():
            return found.groupBy("node").agg(F.max("depth").alias("depth"))
        found = found.union(level)
    raise RuntimeError("the graph has a cycle or is too deep")
