"""N-gram Jaccard self-join with adaptive multi-match prefixes, as connected components of near-duplicate documents.

A document is its set of different 5-word shingles (64-bit hashes). Equal sets are one node. A pair of sets of n and m
shingles that links shares at least o(n) = ceil(0.8 n) of them. In any common order of the shingles, sets that share
o have l common shingles among the first n - o(n) + l of each (the l-prefix): the multi-match prefix of level l.

1. Every shingle goes, packed with its node, to its hash bucket. There the number of nodes that hold it is known;
   those of one node only can't be shared and go no further. Shingles that many nodes of one map chunk hold already
   are known to be frequent and are not sent; a chunk sends one witness of each, so a hot shingle stays small.
2. At the node, shingles are ordered rarest first. Single ones fill the 1-prefix before all others, so a node with
   fewer than o(n) shared shingles has an empty prefix and drops out.
3. Nodes that share a 1-prefix shingle are tied by stars (each map chunk's own first, then the chunks'), and the
   components of these ties are the candidate clusters: every link lies inside one.
4. Each cluster is joined exactly by verify(): a pivot's prefix is lengthened level by level while the documents that
   share l of its l-prefix cost more to verify than the next lists to read. Large clusters are cut in blocks and
   joined by pairs of blocks, so a task's size is bounded. Only spanning edges leave a task, never all pairs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import give_back, heavy_split_join, materialise, mix, planes, shuffle_count, table, unplanes, word_hashes
from .components import connected_components

WORDS, PERCENT = 5, 80
#: Nodes of one chunk that make a shingle frequent; shingles of a chunk; nodes and shingles of a block of a large cluster.
FREQUENT, CHUNK_SHINGLES, BLOCK_NODES, BLOCK_SHINGLES = 256, 1_500_000, 1024, 1_000_000
#: Input rows for each hash bucket.
BUCKET_ROWS = 8000

_WORD_BYTE = np.ones(256, bool)
_WORD_BYTE[[32, 9, 10, 11, 12, 13]] = False
_STEPS = mix(np.arange(1, 100, dtype=np.uint64)) | np.uint64(1)
_POSTINGS, _DIRECT, _SIZES, _ROWS, _WITNESS, _SHARED = range(6)
_PACKED = "bucket int, kind int, a binary, b binary, c binary"


def shingle_sets(texts: pa.Array, words: int = WORDS):
    """For each row its number and the sorted different hashes of its shingles."""
    for lo, at, w in word_hashes(texts, _WORD_BYTE):
        rolled = np.zeros(len(w), np.uint64)
        for k in range(words):
            rolled[: max(0, len(w) - k)] += w[k:] * _STEPS[k]
        rolled = mix(rolled)
        for i in range(len(at) - 1):
            n = at[i + 1] - at[i]
            if n >= words:
                yield lo + i, np.unique(rolled[at[i] : at[i + 1] - words + 1])
            elif n:
                whole = np.append(w[at[i] : at[i + 1]] * _STEPS[:n], _STEPS[50 + n]).sum(dtype=np.uint64)
                yield lo + i, mix(np.array([whole], np.uint64))
            else:
                yield lo + i, np.zeros(0, np.uint64)


def _node(s: np.ndarray) -> int:
    """The set's fingerprint, never 0; 0 is the empty set."""
    if not len(s):
        return 0
    f = mix(np.array([mix(s ^ _STEPS[60]).sum(dtype=np.uint64) + np.uint64(len(s))], np.uint64))[0]
    return int((f | np.uint64(1 << 62)).view(np.int64))


def _slices(keys: np.ndarray, buckets: int):
    """(bucket, lo, hi) of sorted unsigned keys, cut into equal ranges."""
    edges = np.array([(i << 64) // buckets for i in range(1, buckets)], np.uint64)
    cut = np.concatenate([[0], np.searchsorted(keys, edges), [len(keys)]])
    for b in np.flatnonzero(np.diff(cut)):
        yield int(b), cut[b], cut[b + 1]


def _u(a: np.ndarray) -> np.ndarray:
    return a.view(np.uint64)


def _pack(rows: list, kind: int, keys: np.ndarray, others: list, buckets: int) -> None:
    order = np.argsort(keys, kind="stable")
    keys, others = keys[order], [o[order] for o in others]
    for b, lo, hi in _slices(keys, buckets):
        rows.append((b, kind, planes(keys[lo:hi]), *[planes(o[lo:hi]) for o in others], *[None] * (2 - len(others))))


def _batch(rows: list) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["bucket", "kind", "a", "b", "c"])


def _scan(buckets: int, words: int):
    def flush(sets: dict, ids: list, rows_n: list, rows_node: list, null: list):
        rows: list = []
        if sets:
            size = np.array([len(s) for s in sets.values()], np.int64)
            node = np.fromiter(sets, np.int64, len(sets))
            tok, own = np.concatenate(list(sets.values())), np.repeat(node, size)
            order = np.argsort(tok)
            tok, own = tok[order], own[order]
            first = np.flatnonzero(np.concatenate([[True], tok[1:] != tok[:-1]]))
            count = np.diff(np.append(first, len(tok)))
            frequent = np.repeat(count >= FREQUENT, count)
            cold, whose = tok[~frequent], own[~frequent]
            for b, lo, hi in _slices(cold, buckets):  # nodes as places in a list of the slice's own
                names, place = np.unique(whose[lo:hi], return_inverse=True)
                rows.append((b, _POSTINGS, planes(cold[lo:hi]), planes(place.astype(np.uint32)), planes(names)))
            _pack(rows, _DIRECT, _u(own[frequent]), [tok[frequent]], buckets)
            _pack(rows, _WITNESS, tok[first[count >= FREQUENT]], [], buckets)
            _pack(rows, _SIZES, _u(node), [size], buckets)
        if ids:
            i = np.array(ids, np.int64)
            rows.append((int(mix(_u(i[:1]))[0] % np.uint64(buckets)), _ROWS, planes(i), planes(np.array(rows_n, np.int64)), planes(np.array(rows_node, np.int64))))
        if null:  # rows without an id: n and node only
            rows.append((0, _ROWS, b"", planes(np.array([x for x, _ in null], np.int64)), planes(np.array([x for _, x in null], np.int64))))
        return _batch(rows)

    def run(batches):
        sets, ids, ns, nodes, null, held = {}, [], [], [], [], 0
        for b in batches:
            doc = b.column(0).to_pylist()
            for i, s in shingle_sets(b.column(1), words):
                node = _node(s)
                if doc[i] is None:
                    null.append((len(s), node))
                else:
                    ids.append(doc[i])
                    ns.append(len(s))
                    nodes.append(node)
                if len(s) and node not in sets:
                    sets[node] = s
                    held += len(s)
                if held >= CHUNK_SHINGLES or len(ids) >= CHUNK_SHINGLES // 8:
                    yield flush(sets, ids, ns, nodes, null)
                    sets, ids, ns, nodes, null, held = {}, [], [], [], [], 0
        yield flush(sets, ids, ns, nodes, null)
        sets = {}
        give_back()

    return run


def _of(t: pa.Table, kind: int, *columns) -> list[np.ndarray]:
    own = t.filter(pa.compute.equal(t.column("kind"), kind))
    return [np.concatenate([unplanes(x, d) for x in own.column(c).to_pylist()] or [np.zeros(0, d)]) for c, d in columns]


def _distinct(a: np.ndarray, b: np.ndarray, *more):
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    keep = np.ones(len(a), bool)
    keep[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return (a[keep], b[keep], *[m[order][keep] for m in more])


def _count_nodes(buckets: int):
    """At a hash bucket: which shingles several nodes hold, sent on to these nodes."""

    def run(t: pa.Table) -> pa.Table:
        import pyarrow.compute  # noqa: F401

        give_back()
        posted = t.filter(pa.compute.equal(t.column("kind"), _POSTINGS))
        (tok,) = _of(t, _POSTINGS, ("a", np.uint64))
        node = [unplanes(c, np.int64)[unplanes(b, np.uint32)] for b, c in zip(posted.column("b").to_pylist(), posted.column("c").to_pylist(), strict=True)]
        tok, node = _distinct(tok, np.concatenate(node or [np.zeros(0, np.int64)]))
        (known,) = _of(t, _WITNESS, ("a", np.uint64))
        first = np.flatnonzero(np.concatenate([[True], tok[1:] != tok[:-1]])) if len(tok) else np.zeros(0, np.int64)
        count = np.diff(np.append(first, len(tok)))
        count[np.isin(tok[first], known)] = FREQUENT
        count = np.repeat(np.minimum(count, FREQUENT), np.diff(np.append(first, len(tok))))
        shared = count >= 2
        rows: list = []
        _pack(rows, _SHARED, _u(node[shared]), [tok[shared], count[shared].astype(np.uint16)], buckets)
        rest = t.filter(pa.compute.is_in(t.column("kind"), pa.array([_DIRECT, _SIZES, _ROWS], pa.int32()))).select(["bucket", "kind", "a", "b", "c"])
        return pa.concat_tables([pa.Table.from_batches([_batch(rows)]), rest])

    return run


def _order_shingles(percent: int):
    """At a node's bucket: shared shingles rarest first, and the length of the 1-prefix; nodes with an empty one drop out."""

    def run(t: pa.Table) -> pa.Table:
        import pyarrow.compute  # noqa: F401

        give_back()
        a, at, ac = _of(t, _SHARED, ("a", np.int64), ("b", np.uint64), ("c", np.uint16))
        b, bt = _of(t, _DIRECT, ("a", np.int64), ("b", np.uint64))
        node, tok, df = _distinct(np.append(a, b), np.append(at, bt), np.append(ac, np.full(len(b), FREQUENT, np.uint16)))
        s, n = _of(t, _SIZES, ("a", np.int64), ("b", np.int64))
        s, where = np.unique(s, return_index=True)
        n = n[where]
        out: list = [[], [], [], []]
        lo, hi = np.searchsorted(node, s), np.searchsorted(node, s, side="right")
        for i in np.flatnonzero(hi - lo >= -(-percent * n // 100)):
            order = np.lexsort((tok[lo[i] : hi[i]], df[lo[i] : hi[i]]))
            out[0].append(int(s[i]))
            out[1].append(int(n[i]))
            out[2].append(tok[lo[i] : hi[i]][order].tobytes())
            out[3].append(int(hi[i] - lo[i] - -(-percent * n[i] // 100) + 1))
        return pa.table([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int64(), pa.binary(), pa.int32()), strict=True)], names=["node", "n", "shingles", "prefix"])

    return run


def _stars(batches):
    """Ties (kind 0) inside the task between nodes that share a prefix shingle, and each shingle's smallest node (kind 1)."""

    def flush(tok, node):
        tok, node = _distinct(np.concatenate(tok), np.concatenate(node))
        first = np.flatnonzero(np.concatenate([[True], tok[1:] != tok[:-1]]))
        least = np.repeat(node[first], np.diff(np.append(first, len(tok))))
        a, b = _distinct(node[node != least], least[node != least])
        yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(a), np.int32)), pa.array(a), pa.array(b)], names=["kind", "a", "b"])
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(first), np.int32)), pa.array(tok[first].view(np.int64)), pa.array(node[first])], names=["kind", "a", "b"])

    tok, node, held = [], [], 0
    for batch in batches:
        for i, s, p in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            tok.append(np.frombuffer(s, np.uint64)[:p])
            node.append(np.full(p, i, np.int64))
            held += p
        if held >= CHUNK_SHINGLES:
            yield from flush(tok, node)
            tok, node, held = [], [], 0
    if held:
        yield from flush(tok, node)


def verify(n: np.ndarray, sets: list[np.ndarray], percent: int = PERCENT) -> np.ndarray:
    """A label for each set: the same exactly where sets are connected by links 100 |x & y| >= percent |x | y|.

    n: full sizes; sets: at least all shingles that two of the sets share. Pivots are joined with all others, in
    passes, until all sets that have not been pivots lie in one component; that one needs no more comparing inside."""
    k = len(sets)
    label = np.arange(k)
    if k < 2:
        return label
    size = np.array([len(s) for s in sets])
    _, tok, df = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    doc = np.repeat(np.arange(k), size)
    own = df[tok] >= 2
    tok, doc = tok[own], doc[own]
    rank = np.empty(len(df), np.int64)
    rank[np.lexsort((np.arange(len(df)), df))] = np.arange(len(df))
    tok = rank[tok]
    order = np.lexsort((tok, doc))
    tok, doc = tok[order], doc[order]
    held = np.bincount(doc, minlength=k)
    ptr = np.concatenate([[0], np.cumsum(held)])
    pos = np.arange(len(tok)) - ptr[doc]
    lists = np.argsort(tok, kind="stable")
    list_doc, list_pos = doc[lists], pos[lists]
    list_ptr = np.searchsorted(tok[lists], np.arange(len(df) + 1))
    need = -(-percent * n // 100)
    base = held - need  # the l-prefix has base + l shared shingles
    mark = np.zeros(len(df), np.int64)
    weight = np.bincount(doc, weights=np.sort(df)[tok], minlength=k)
    done = np.zeros(k, bool)
    todo = np.argsort(-weight, kind="stable")
    members = np.ones(k, np.int64)

    def candidates(x):
        level = 1
        while True:
            mine = tok[ptr[x] : ptr[x] + max(0, min(base[x] + level, held[x]))]
            lo, hi = list_ptr[mine], list_ptr[mine + 1]
            at = np.repeat(lo - np.concatenate([[0], np.cumsum(hi - lo)[:-1]]), hi - lo) + np.arange((hi - lo).sum())
            y = list_doc[at]
            count = np.bincount(y[list_pos[at] < base[y] + level], minlength=k)
            found = np.flatnonzero((count >= level) & (label != label[x]))
            found = found[(100 * np.minimum(n[found], n[x]) >= percent * np.maximum(n[found], n[x]))]
            # Longer prefixes read more lists and leave fewer documents to verify.
            if level * 2 > need[x] or held[found].sum() <= 2 * len(at):
                return found
            level *= 2

    def join(x):
        found = candidates(x)
        if not len(found):
            return
        mark[tok[ptr[x] : ptr[x + 1]]] = 1
        lo, hi = ptr[found], ptr[found + 1]
        at = np.repeat(lo - np.concatenate([[0], np.cumsum(hi - lo)[:-1]]), hi - lo) + np.arange((hi - lo).sum())
        both = np.bincount(np.repeat(np.arange(len(found)), hi - lo), weights=mark[tok[at]], minlength=len(found)).astype(np.int64)
        mark[tok[ptr[x] : ptr[x + 1]]] = 0
        linked = found[100 * both >= percent * (n[found] + n[x] - both)]
        if len(linked):
            old = np.unique(np.append(label[linked], label[x]))
            label[np.isin(label, old)] = old[0]
            members[:] = np.bincount(label, minlength=k)

    big = -1  # none is the largest before the first pivot
    while True:
        passed = len(todo)
        for x in todo:
            if label[x] == big:
                continue
            done[x] = True
            join(x)
            big = label[np.argmax(members[label])]
        # A merge may leave sets that were passed over outside the component that is the largest now.
        todo = todo[~done[todo]]
        if len(todo) == passed or len(np.unique(label[todo])) <= 1:
            return label


def _join_clusters(percent: int):
    def run(t: pa.Table) -> pa.Table:
        give_back()
        t = t.sort_by([("cluster", "ascending"), ("node", "ascending")])
        cluster, node, n = (t.column(c).to_numpy() for c in ("cluster", "node", "n"))
        sets = [np.frombuffer(s, np.uint64) for s in t.column("shingles").to_pylist()]
        a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        cut = np.concatenate([[0], np.flatnonzero(cluster[1:] != cluster[:-1]) + 1, [len(cluster)]])
        for lo, hi in zip(cut[:-1], cut[1:], strict=True):
            label = verify(n[lo:hi], sets[lo:hi], percent)
            other = np.flatnonzero(label != np.arange(hi - lo))
            a.append(node[lo:hi][other])
            b.append(node[lo:hi][label[other]])
        return pa.table({"a": pa.array(np.concatenate(a)), "b": pa.array(np.concatenate(b))})

    return run


def _candidate_edges(active: DataFrame) -> DataFrame:
    ties = materialise(active.select("node", "shingles", "prefix").mapInArrow(_stars, "kind int, a long, b long"))
    # One node for each task that holds the shingle: as many as there are tasks at most.
    across = ties.filter("kind = 1").groupBy("a").agg(F.collect_set("b").alias("_s"), F.min("b").alias("b")).filter(F.size("_s") > 1).select(F.explode("_s").alias("a"), "b")
    return ties.filter("kind = 0").select("a", "b").union(across)


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id, node, component for each row of df: node tells equal sets, component linked ones.

    Words are what stands between ASCII white space, A-Z lower-cased; a row's set is its different `words`-word
    shingles, with fewer words the whole sequence as one. component_id is the smallest id reachable by links. Null or
    blank text has an empty set (node 0), links with nothing and gets its own id. Rows that repeat an id are documents
    each. Null ids take part and give null unless a linked row has an id. Other columns are not read. Shingles and
    sets are compared by 64-bit hashes."""
    spark = df.sparkSession
    rows_in = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    buckets = max(64, 2 * shuffle_count(spark), rows_in.select("doc_id").count() // BUCKET_ROWS)
    counted = materialise(rows_in.mapInArrow(_scan(buckets, words), _PACKED).groupBy("bucket").applyInArrow(_count_nodes(buckets), _PACKED))
    active = materialise(counted.filter(f"kind <> {_ROWS}").groupBy("bucket").applyInArrow(_order_shingles(percent), "node long, n long, shingles binary, prefix int"))

    def unpack(batches):
        for b in batches:
            for i, n, node in zip(b.column("a").to_pylist(), b.column("b").to_pylist(), b.column("c").to_pylist(), strict=True):
                n = unplanes(n, np.int64)
                ids = pa.array(unplanes(i, np.int64)) if i else pa.nulls(len(n), pa.int64())
                yield pa.RecordBatch.from_arrays([ids, pa.array(n), pa.array(unplanes(node, np.int64))], names=["doc_id", "n_shingles", "node"])

    docs = materialise(counted.filter(f"kind = {_ROWS}").select("a", "b", "c").mapInArrow(unpack, "doc_id long, n_shingles long, node long"))
    links = _links(active, percent)
    comp = connected_components(links)
    # Nodes with several rows, or linked: their smallest id, then their component's.
    nodes = docs.filter("node <> 0").groupBy("node").agg(F.min("doc_id").alias("least"), F.count("*").alias("copies"))
    tagged = materialise(nodes.join(comp.withColumnRenamed("id", "node"), "node", "left").filter("comp is not null or copies > 1").withColumn("comp", F.coalesce("comp", "node")))
    least = tagged.groupBy("comp").agg(F.min("least").alias("component_id"), F.count("*").alias("_n"))
    n = tagged.count()
    known = materialise(heavy_split_join(tagged, least, ["comp"], "_n", n).select("node", "copies", "component_id", "comp"))
    total = docs.count()
    out = heavy_split_join(docs, known, ["node"], "copies", total, "left")
    return out.select("doc_id", "n_shingles", F.when((F.col("node") == 0) | F.col("component_id").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), "node", F.coalesce("comp", "node").alias("component"))


def _links(active: DataFrame, percent: int) -> DataFrame:
    """Spanning edges (a, b) of the links between nodes."""
    cluster = connected_components(_candidate_edges(active))
    rows = materialise(active.join(cluster.withColumnRenamed("id", "node").withColumnRenamed("comp", "cluster"), "node").select("cluster", "node", "n", "shingles"))
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("_n"), F.sum(F.octet_length("shingles") / 8).alias("_s"))
    sizes = materialise(sizes.withColumn("_blocks", F.greatest(F.ceil(F.col("_n") / BLOCK_NODES), F.ceil(F.col("_s") / BLOCK_SHINGLES)).cast("int")))
    totals = sizes.agg(F.sum("_n"), F.sum("_s")).first()
    total, groups = totals[0] or 0, max(2 * shuffle_count(active.sparkSession), int((totals[1] or 0) // BLOCK_SHINGLES))
    dealt = heavy_split_join(rows, sizes, ["cluster"], "_n", total)
    few = dealt.filter("_blocks = 1").select(F.pmod(F.xxhash64("cluster"), F.lit(groups)).alias("g"), F.lit(0).alias("i"), F.lit(0).alias("j"), "cluster", "node", "n", "shingles")
    block = F.pmod(F.xxhash64("node"), F.col("_blocks")).cast("int")
    many = dealt.filter("_blocks > 1").withColumn("_b", block).withColumn("_o", F.explode(F.array_except(F.sequence(F.lit(0), F.col("_blocks") - 1), F.array("_b"))))
    many = many.select(F.col("cluster").alias("g"), F.least("_b", "_o").alias("i"), F.greatest("_b", "_o").alias("j"), "cluster", "node", "n", "shingles")
    links = few.union(many).groupBy("g", "i", "j").applyInArrow(lambda t: _join_clusters(percent)(t), "a long, b long")
    return materialise(links)


def op2_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents")).drop("node", "component")
