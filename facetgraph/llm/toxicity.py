"""Toxicity: a cumulative-link ordinal regression on words, fitted on a bounded sample, applied to every document.

The regression takes any number of ordered grades. The given labels have two, so there it has one cut, and the expected
severity is the probability of being toxic."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh, materialise, table, word_hashes

#: Labelled rows that the fit may take, by the smallest hash of their id; words that the model may have; what a word needs.
SAMPLE_ROWS, MAX_FEATURES, MIN_CHI, MIN_ROWS = 20_000, 4096, 20.0, 5
REJECT_FROM = 0.5

_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True


def word_features(texts: pa.Array):
    """For each row its number and the sorted different 64-bit hashes of its lower-cased words; null text has none."""
    for lo, at, words in word_hashes(texts, _WORD):
        for i in range(len(at) - 1):
            yield lo + i, np.unique(words[at[i] : at[i + 1]])


@dataclass
class OrdinalModel:
    """P(grade > k) = 1 / (1 + exp(cut_k - w x)): one weight for each word, shared by all thresholds."""

    words: np.ndarray
    weights: np.ndarray
    cuts: np.ndarray

    def above(self, found: np.ndarray) -> np.ndarray:
        if not len(self.cuts):
            return np.zeros(0)
        at = np.searchsorted(self.words, found)
        at[at == len(self.words)] = 0
        x = self.weights[at[self.words[at] == found]].sum() if len(self.words) else 0.0
        return 1 / (1 + np.exp(np.clip(self.cuts - x, -500, 500)))


def fit_ordinal(docs: list[np.ndarray], grades: np.ndarray, words: np.ndarray, steps: int = 300, l2: float = 1e-4) -> OrdinalModel:
    """Weights and ordered cuts by Adam on the log-likelihood; docs: for each row the places of its words in `words`.

    Grades are whole numbers from 0 in order. Without rows, or with grade 0 only, the model has no cuts."""
    grades = np.asarray(grades, int)
    top, n = int(grades.max(initial=0)), len(docs)
    if not n or top == 0:
        return OrdinalModel(np.zeros(0, np.uint64), np.zeros(0), np.zeros(0))
    row = np.repeat(np.arange(n), [len(d) for d in docs])
    col = np.concatenate([np.asarray(d, np.int64) for d in docs])
    keep = words
    # Half a row on either side, so that one grade alone has finite cuts too.
    share = np.clip([(grades > k).mean() for k in range(top)], 0.5 / n, 1 - 0.5 / n)
    cuts = -np.log(share / (1 - share))
    w = np.zeros(len(keep))
    theta = np.concatenate([w, cuts[:1], np.log(np.maximum(np.diff(cuts), 1e-3))])
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    for t in range(1, steps + 1):
        w, gaps = theta[: len(keep)], np.exp(theta[len(keep) + 1 :])
        cuts = theta[len(keep)] + np.concatenate([[0], np.cumsum(gaps)])
        x = np.bincount(row, weights=w[col], minlength=n)
        up = sig(x[:, None] - cuts[None, :])  # P(grade > k)
        p = np.hstack([np.ones((n, 1)), up]) - np.hstack([up, np.zeros((n, 1))])
        slope = np.hstack([np.zeros((n, 1)), up * (1 - up), np.zeros((n, 1))])
        own = np.maximum(p[np.arange(n), grades], 1e-12)
        gx = (slope[np.arange(n), grades] - slope[np.arange(n), grades + 1]) / own
        gc = np.zeros(top)
        for k in range(top):  # cut k is the lower edge of grade k + 1 and the upper edge of grade k
            gc[k] = (slope[grades == k, k + 1] / own[grades == k]).sum() - (slope[grades == k + 1, k + 1] / own[grades == k + 1]).sum()
        back = np.cumsum(gc[::-1])[::-1]
        g = -np.concatenate([np.bincount(col, weights=gx[row], minlength=len(keep)), back[:1], back[1:] * gaps]) / n
        g[: len(keep)] += l2 * w
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta = theta - 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    w, gaps = theta[: len(keep)], np.exp(theta[len(keep) + 1 :])
    return OrdinalModel(words, w, theta[len(keep)] + np.concatenate([[0], np.cumsum(gaps)]))


def fit_from_tables(docs: DataFrame, labels: DataFrame, grade_col: str = "toxic", sample_rows: int = SAMPLE_ROWS, max_features: int = MAX_FEATURES) -> OrdinalModel:
    """A model of the ordered grades in labels(doc_id, grade_col), whole numbers from 0; labels of two values give one cut.

    Fitted on at most sample_rows labelled ids (one document and the highest grade for each). The words' counts are
    taken by Spark; the max_features words whose presence tells grade 0 from the others best (chi-square over MIN_CHI, in
    MIN_ROWS rows or more) and, for each row, which of them it holds come to the driver: sample_rows x max_features at
    most, however long the texts are. Null ids and grades don't count; negative grades are 0."""
    chosen = labels.filter(F.col("doc_id").isNotNull() & F.col(grade_col).isNotNull()).groupBy("doc_id").agg(F.greatest(F.max(grade_col), F.lit(0)).cast("long").alias("grade")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "grade")

    def run(batches):
        for b in batches:
            found = [f.view(np.int64) for _, f in word_features(b.column("text"))]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("grade"), pa.array(found, pa.list_(pa.int64()))], names=["doc_id", "grade", "words"])

    got = materialise(rows.mapInArrow(run, "doc_id long, grade long, words array<long>").groupBy("doc_id", "grade").agg(F.min("words").alias("words")))
    n, n1 = got.select(F.count("*"), F.coalesce(F.sum((F.col("grade") > 0).cast("long")), F.lit(0))).first()
    if not n1:
        return fit_ordinal([], np.zeros(0), np.zeros(0, np.uint64))
    count = got.select("grade", F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("df"), F.sum((F.col("grade") > 0).cast("long")).alias("d1"))
    want = F.col("df") * (n1 / n)
    chi = (F.col("d1") - want) ** 2 / F.greatest(want * (1 - n1 / n) * (1 - F.col("df") / n), F.lit(1e-9))
    best = count.withColumn("chi", chi).filter((F.col("chi") > MIN_CHI) & (F.col("df") >= MIN_ROWS)).orderBy(F.desc("chi"), "word").limit(max_features).select("word").toArrow()
    words = np.sort(best.column("word").to_numpy().view(np.uint64))

    def places(batches):
        for b in batches:
            out = []
            for w in b.column("words"):
                w = np.asarray(w.values, np.int64).view(np.uint64)
                at = np.searchsorted(words, w)
                at[at == len(words)] = 0
                out.append(at[words[at] == w] if len(words) else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("grade"), pa.array(out, pa.list_(pa.int64()))], names=["doc_id", "grade", "places"])

    sample = got.mapInArrow(places, "doc_id long, grade long, places array<long>").toArrow().sort_by("doc_id")
    return fit_ordinal([np.asarray(x.values, np.int64) for x in sample.column("places")], sample.column("grade").to_numpy(), words)


def score_toxicity(df: DataFrame, model: OrdinalModel, text_col: str = "text") -> DataFrame:
    """df with severity (the expected grade), grade (the most thresholds passed with probability 1/2), p_toxic and
    toxic (1 where p_toxic is REJECT_FROM or more) after it; columns of these names are replaced, others stay.

    Null or empty text has no words and gets the model's base rate. A model without cuts (no labels, or grade 0
    only) gives 0 everywhere. Repeated rows are scored each; an empty table gives an empty one."""
    base = df.drop("severity", "grade", "p_toxic", "toxic")
    (words_,) = fresh(base, "_words")
    texts = base.withColumn(words_, F.col(text_col).cast("string"))
    names = base.columns

    def run(batches):
        for b in batches:
            above = [model.above(f) for _, f in word_features(b.column(words_))]
            p = np.array([a[0] if len(a) else 0.0 for a in above])
            own = [b.column(i) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays([*own, pa.array([float(a.sum()) for a in above], pa.float64()), pa.array([int((a >= 0.5).sum()) for a in above], pa.int32()), pa.array(p, pa.float64()), pa.array((p >= REJECT_FROM).astype(np.int32))], names=[*names, "severity", "grade", "p_toxic", "toxic"])

    from pyspark.sql import types as T

    schema = T.StructType([*base.schema.fields, T.StructField("severity", T.DoubleType()), T.StructField("grade", T.IntegerType()), T.StructField("p_toxic", T.DoubleType()), T.StructField("toxic", T.IntegerType())])
    return texts.mapInArrow(run, schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit_from_tables(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs.select("doc_id", "text"), model).drop("text")
