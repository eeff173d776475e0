"""Two exact vector searches over blocks: quantised tiles with error bounds, and bounds from segment statistics.

Queries and candidates are dealt into blocks of a bounded number of rows, and each pair of blocks is a task of its own:
a task holds one block of queries and one of candidates, whatever the size of the table. It goes through the candidates
in tiles and keeps a heap of the best k for each query, so later tiles are pruned by what earlier ones found; a window
merges the lists of the blocks. Rows with equal ids and vectors are one row with a count until then."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import table

#: Candidates and queries of a task; candidates and queries of a tile.
BLOCK_ROWS, QUERY_BLOCK, TILE_ROWS, QUERY_ROWS = 4096, 1024, 1024, 256


def _usable(df: DataFrame, id_col: str, vec_col: str, zero_ok: bool) -> DataFrame:
    """vec_id, v, m: different rows with an id, a non-empty vector and finite components only; m rows are equal."""
    v = F.col(vec_col)
    kind = df.schema[vec_col].dataType
    if not (isinstance(kind, T.ArrayType) and isinstance(kind.elementType, (T.FloatType, T.DoubleType))):
        v = v.cast("array<double>")
    fine = F.col(id_col).isNotNull() & v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    if not zero_ok:
        fine = fine & F.exists(v, lambda x: x != 0)
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).filter(fine)
    return rows.groupBy("vec_id", "v").agg(F.count("*").alias("m"))


def _blocked(df: DataFrame, id_col: str, vec_col: str, every: int, zero_ok: bool):
    """(q_block, c_block, is_query, vec_id, v, m): each candidate once for each block of queries, and the other way round."""
    rows = _usable(df, id_col, vec_col, zero_ok)
    asked = F.pmod(F.col(id_col).cast("long"), F.lit(every)) == 0
    n, n_asked = df.select(F.count(F.col(id_col)), F.count(F.when(asked, 1))).first()
    c_blocks, q_blocks = max(1, -(-n // BLOCK_ROWS)), max(1, -(-n_asked // QUERY_BLOCK))
    deal = lambda seed, k: F.pmod(F.xxhash64("vec_id", "v", F.lit(seed)), F.lit(k)).cast("int")
    all_of = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    cand = rows.select(all_of(q_blocks).alias("q_block"), deal(1, c_blocks).alias("c_block"), F.lit(0).alias("is_query"), "vec_id", "v", "m")
    ask = rows.filter(F.pmod("vec_id", F.lit(every)) == 0).select(deal(2, q_blocks).alias("q_block"), all_of(c_blocks).alias("c_block"), F.lit(1).alias("is_query"), "vec_id", "v", "m")
    return cand.unionByName(ask)


def _arrays(t: pa.Table, prepare):
    """For each dimension that occurs: ids, vectors and counts of candidates and of queries, both in an order of their own."""
    vec, ids, ask, m = t.column("v").combine_chunks(), t.column("vec_id").to_numpy(), t.column("is_query").to_numpy(), t.column("m").to_numpy()
    if isinstance(vec, pa.ChunkedArray):
        vec = vec.chunk(0)
    start = vec.offsets.to_numpy()
    flat = vec.values.to_numpy(zero_copy_only=False).astype(np.float64)
    size = np.diff(start)
    for d in np.unique(size):
        own = np.flatnonzero(size == d)
        x = flat[start[own][:, None] + np.arange(d)]
        own = own[np.lexsort((*x.T[::-1], ids[own]))]
        x = prepare(flat[start[own][:, None] + np.arange(d)])
        q = ask[own] == 1
        yield (ids[own][~q], x[~q], m[own][~q]), (ids[own][q], x[q], m[own][q])


class Best:
    """The k largest (score, smallest id first among equals) of one query so far; the heap's root is the worst kept."""

    def __init__(self, k: int):
        self.k, self.heap = k, []

    def floor(self) -> float:
        """Whatever scores less can't be among the k any more."""
        return self.heap[0][0] if len(self.heap) == self.k else -np.inf

    def add(self, scores: np.ndarray, ids: np.ndarray, copies: np.ndarray) -> None:
        for i in np.lexsort((ids, -scores))[: self.k].tolist():
            item = (scores[i].item() if hasattr(scores[i], "item") else scores[i], -int(ids[i]))
            for _ in range(min(self.k, int(copies[i]))):
                if len(self.heap) < self.k:
                    heapq.heappush(self.heap, item)
                elif item > self.heap[0]:
                    heapq.heapreplace(self.heap, item)
                else:
                    break

    def rows(self):
        return sorted(self.heap, reverse=True)


def _merge(df: DataFrame, k: int, kind: str) -> DataFrame:
    w = Window.partitionBy("query_id", "query_row").orderBy(F.desc("score"), "vec_id")
    top = df.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    # A query that stands in m equal rows gets its list m times.
    top = top.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("m").cast("int"))))
    return top.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("score").cast(kind).alias("score"))


def _search(df, id_col, vec_col, every, k, zero_ok, tile, score_type, prepare):
    schema = f"query_id long, query_row long, m long, vec_id long, score {score_type}"
    kind = {"double": pa.float64(), "long": pa.int64()}[score_type]

    def run(key, t):
        out: list = [[], [], [], [], []]
        row = key[0].as_py() << 32  # queries with equal ids and different vectors keep apart
        for (cid, c, cm), (qid, q, qm) in _arrays(t, prepare):
            for lo in range(0, len(qid), QUERY_ROWS):
                hi = min(len(qid), lo + QUERY_ROWS)
                best = [Best(k) for _ in range(lo, hi)]
                for at in range(0, len(cid), TILE_ROWS):
                    part = slice(at, at + TILE_ROWS)
                    tile(qid[lo:hi], q[lo:hi], cid[part], c[part], cm[part], best)
                for i, b in enumerate(best):
                    for score, neg in b.rows():
                        for col, x in zip(out, (int(qid[lo + i]), row + lo + i, int(qm[lo + i]), -neg, score), strict=True):
                            col.append(x)
            row += len(qid)
        return pa.table({n: pa.array(a, x) for n, a, x in zip(("query_id", "query_row", "m", "vec_id", "score"), out, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), kind), strict=True)})

    return _merge(_blocked(df, id_col, vec_col, every, zero_ok).groupBy("q_block", "c_block").applyInArrow(run, schema), k, score_type)


def _dot(a, b):
    """Row by row in the order of the components, so equal pairs give equal bits wherever they stand."""
    return np.cumsum(a * b, axis=1)[:, -1] if a.shape[1] else np.zeros(len(a))


def _near_one(m: np.ndarray) -> np.ndarray:
    """Rows scaled by powers of two so that their largest component is about 1: squares stay finite, no bit of a cosine changes."""
    _, exponent = np.frexp(np.abs(m).max(axis=1, keepdims=True))
    return np.ldexp(m, -exponent)


def quantise(m: np.ndarray):
    """Unit rows as int8 codes: codes, step, norm of what was restored, norm of the error."""
    u = m / np.linalg.norm(m, axis=1, keepdims=True)
    step = np.abs(u).max(axis=1, keepdims=True) / 127
    codes = np.rint(u / step).astype(np.int8)
    back = codes * step
    return codes, step[:, 0], np.linalg.norm(back, axis=1), np.linalg.norm(u - back, axis=1)


def _cosine_tile(qid, q, cid, c, copies, best):
    """Products of int8 codes bound the cosine from both sides; only pairs that can be among the k best are computed in double."""
    qc, qs, qn, qe = quantise(q)
    cc, cs, _, ce = quantise(c)
    wide = np.float32 if q.shape[1] * 127 * 127 < 2**24 else np.float64  # integer products stay exact in it
    near = (qc.astype(wide) @ cc.astype(wide).T).astype(np.float64) * qs[:, None] * cs[None, :]
    slack = qe[:, None] + qn[:, None] * ce[None, :] + 1e-9
    cq, cnorm = _dot(q, q), _dot(c, c)
    for i, b in enumerate(best):
        other = cid != qid[i]
        low = np.where(other, near[i] - slack[i], -np.inf)
        kth = np.partition(low, len(low) - b.k)[len(low) - b.k] if len(low) > b.k else -np.inf
        own = np.flatnonzero(other & (near[i] + slack[i] >= max(kth, b.floor())))
        if len(own):
            b.add(_dot(np.broadcast_to(q[i], (len(own), q.shape[1])), c[own]) / (np.sqrt(cq[i]) * np.sqrt(cnorm[own])), cid[own], copies[own])


def nearest_by_cosine(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", every: int = 50, k: int = 5) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose id is divisible by `every`, its k nearest other ids by cosine.

    Null, empty or zero vectors and those with null, NaN or infinite components take no part, nor do null ids;
    vectors of different lengths are never compared. Rows with the query's own id are not candidates; rows that
    repeat an id are candidates each, and a query id that stands in several rows gets a list for each. Ties go to the
    smaller id. Empty table: no rows. Other columns are not read. The search is exact (recall 1): bounds only spare work."""
    return _search(df, id_col, vec_col, every, k, False, _cosine_tile, "double", _near_one)


def segment_stats(m: np.ndarray, parts: int):
    """For each of `parts` segments the sum, scaled so that products of these and of the deviations bound inner products."""
    edges = np.linspace(0, m.shape[1], parts + 1).astype(int)
    mean = np.stack([m[:, a:b].mean(axis=1) * np.sqrt(b - a) for a, b in zip(edges[:-1], edges[1:], strict=True)], axis=1)
    dev = np.stack([m[:, a:b].std(axis=1) * np.sqrt(b - a) for a, b in zip(edges[:-1], edges[1:], strict=True)], axis=1)
    return mean, dev


_LONG = 2**63 - 1


def _products(c: np.ndarray, q: np.ndarray, limit: float) -> np.ndarray:
    """Exact inner products of rows of whole numbers with q; those past 64 bits stop at the largest (smallest) long."""
    if limit < 2**53:
        return (c @ q).astype(np.int64)
    if limit < 2**62:
        return (c.astype(np.int64) * q.astype(np.int64)).sum(axis=1)
    whole = [int(x) for x in q]
    return np.array([max(-_LONG - 1, min(_LONG, sum(int(x) * y for x, y in zip(r, whole, strict=True)))) for r in c], np.int64)


def _product_tile(qid, q, cid, c, copies, best):
    """Segment means and deviations bound each squared distance from below, so the inner product from above; coarse to fine."""
    d = q.shape[1]
    levels = [p for p in (4, 16) if p < d] or [1]
    limit = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * d
    other = cid[None, :] != qid[:, None]
    floor = np.array([b.floor() for b in best], np.float64)
    alive = other.copy()
    if limit < 2**62:
        qq, cc = np.einsum("ij,ij->i", q, q), np.einsum("ij,ij->i", c, c)
        k = best[0].k
        for p in levels:
            (qm, qd), (cm, cd) = segment_stats(q, p), segment_stats(c, p)
            inner = np.hstack([qm, qd]) @ np.hstack([cm, cd]).T
            lower = qq[:, None] + cc[None, :] - 2 * inner  # of the squared distance
            upper = (qq[:, None] + cc[None, :] - lower) / 2
            upper += 1e-9 * (1 + np.abs(upper) + np.sqrt(qq[:, None] * cc[None, :]))
            if p == levels[0] and len(cid) > k:
                # The k most promising by the coarse bound give a first threshold where the heap has none yet.
                first = np.argpartition(-np.where(other, upper, -np.inf), k - 1, axis=1)[:, :k]
                for i in np.flatnonzero(floor == -np.inf):
                    own = first[i][other[i, first[i]]]
                    if len(own) == k:
                        floor[i] = _products(c[own], q[i], limit).min()
            alive &= upper >= floor[:, None]
    for i, b in enumerate(best):
        own = np.flatnonzero(alive[i])
        if len(own):
            b.add(_products(c[own], q[i], limit), cid[own], copies[own])


def _levels64(m: np.ndarray) -> np.ndarray:
    """Whole numbers, held as double: floor(64 x) of a double is one."""
    with np.errstate(over="ignore"):
        return np.clip(np.floor(64.0 * m), -np.finfo(np.float64).max, np.finfo(np.float64).max)


def top_products(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", every: int = 20, k: int = 20) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose id is divisible by `every`, the k largest inner products with
    other ids, of components floor(64 x). Null or empty vectors, those with null, NaN or infinite components and null
    ids take no part; zero vectors do. Vectors of different lengths are never compared. Repeated ids and ties as in
    nearest_by_cosine. Products past 64 bits count as the largest (smallest) long. Empty table: no rows. Other columns
    are not read. Exact: bounds only spare work."""
    return _search(df, id_col, vec_col, every, k, True, _product_tile, "long", _levels64)


def op6_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest_by_cosine(table(spark, sf_dir, "embeddings"))


def op9_top_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_products(table(spark, sf_dir, "embeddings"))


_FINE = "embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0"
SQL6 = f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) e FROM embeddings WHERE {_FINE}),
n AS (SELECT vec_id, e, list_dot_product(e, e) q FROM v WHERE list_dot_product(e, e) > 0),
s AS (SELECT a.vec_id query_id, b.vec_id, list_dot_product(a.e, b.e) / (sqrt(a.q) * sqrt(b.q)) score FROM n a JOIN n b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INT) "rank" FROM s)
SELECT query_id, "rank", vec_id, score FROM r WHERE "rank" <= 5"""
SQL9 = f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * CAST(x AS DOUBLE))) e FROM embeddings WHERE {_FINE}),
s AS (SELECT a.vec_id query_id, b.vec_id, CAST(list_dot_product(a.e, b.e) AS BIGINT) score FROM v a JOIN v b ON a.vec_id % 20 = 0 AND a.vec_id <> b.vec_id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INT) "rank" FROM s)
SELECT query_id, "rank", vec_id, score FROM r WHERE "rank" <= 20"""
