"""Line dedup with DataFrame functions only: explode, hash, count documents, drop, reassemble."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, fresh, heavy_split_join, materialise, table

MIN_CHARS, MIN_DOCS = 40, 5
_WS = " \t\n\x0b\x0c\r"


def _keys(lines, min_chars: int):
    """For each line, two 64-bit hashes of its key as a struct, or null where the key is shorter than min_chars."""

    def one(line):
        key = F.btrim(line, F.lit(_WS))
        low = ascii_lower(key)
        return F.when(F.char_length(key) >= min_chars, F.struct(F.xxhash64(low).alias("h1"), F.xxhash64(F.lit(7), low).alias("h2")))

    return F.transform(lines, one)


def dedup_lines(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """df with text_col cut to its kept lines, and columns n_lines, n_dropped after it (clashing ones are replaced).

    A key (line stripped of ASCII white space, A-Z lower-cased) of min_chars code points or more that stands in
    min_docs different ids or more stays only in the largest id that holds it, there with all its lines.
    Null or empty text is one empty line and stays as an empty string. Rows with the same id are one document when
    documents are counted, and each keeps its own lines. A null id counts as one document, smaller than all others.
    Keys are compared by 128 bits of hash. Empty table: empty result; other columns stay as they are, whatever their names."""
    base = df.drop("n_lines", "n_dropped")
    doc_, text_, lines_, lost_, kept_ = fresh(base, "_doc", "_text", "_lines", "_lost", "_kept")
    doc = F.coalesce(F.col(id_col).cast("long"), F.lit(-(2**63)))
    lines = F.split(F.coalesce(F.col(text_col), F.lit("")), "\n", -1)
    row = [doc.alias(doc_), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias(text_)]  # rows of one id with different texts keep apart
    # The outer form has the same rows (a text has a line at least), and Spark adds no filter that cuts and hashes the lines twice.
    # Written once: hashes and places are a small share of the texts, which are then not cut into lines again.
    spots = materialise(base.select(*row, F.posexplode_outer(_keys(lines, min_chars)).alias("_pos", "_k")).filter("_k is not null").select(F.col(doc_).alias("_doc"), F.col(text_).alias("_text"), "_pos", "_k.h1", "_k.h2"))
    # Distinct (key, document) pairs first, so that a key in a third of all documents is counted in pieces.
    pairs = spots.select("_doc", "h1", "h2").distinct()
    shared = materialise(pairs.groupBy("h1", "h2").agg(F.count("*").alias("_n"), F.max("_doc").alias("_last")).filter(F.col("_n") >= min_docs))
    total = shared.agg(F.sum("_n")).first()[0] or 0
    lost = heavy_split_join(spots, shared, ["h1", "h2"], "_n", total).filter("_doc <> _last")
    per_doc = lost.groupBy(F.col("_doc").alias(doc_), F.col("_text").alias(text_)).agg(F.collect_set("_pos").alias(lost_))
    out = base.select("*", *row, lines.alias(lines_)).join(per_doc.hint("shuffle_hash"), [doc_, text_], "left")
    stay = F.array_except(F.sequence(F.lit(0), F.size(lines_) - 1), F.col(lost_))
    kept = F.when(F.col(lost_).isNull(), F.col(lines_)).otherwise(F.transform(stay, lambda p: F.col(lines_)[p]))
    out = out.withColumn(kept_, kept)
    cols = [F.array_join(kept_, "\n").alias(text_col) if c == text_col else F.col(f"`{c}`") for c in base.columns]
    return out.select(*cols, F.size(lines_).cast("long").alias("n_lines"), (F.size(lines_) - F.size(kept_)).cast("long").alias("n_dropped"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def kept_lines_sql(docs: str, other: str = "") -> str:
    """CTE body text of the kept lines of table docs(doc_id, text): n_lines, n_dropped, kept."""
    key = r"translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
ln AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) pos FROM {docs}),
lk AS (SELECT *, {key} k FROM ln),
sh AS (SELECT k, max(doc_id) last FROM lk WHERE length(k) >= {MIN_CHARS} GROUP BY k HAVING count(DISTINCT doc_id) >= {MIN_DOCS}),
fl AS (SELECT lk.*, (sh.k IS NOT NULL AND lk.doc_id <> sh.last) gone FROM lk LEFT JOIN sh ON lk.k = sh.k),
kept_lines AS (SELECT doc_id, CAST(count(*) AS BIGINT) n_lines, CAST(count(*) FILTER (gone) AS BIGINT) n_dropped,
  coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '') kept FROM fl GROUP BY doc_id)"""


SQL = f"WITH {kept_lines_sql('documents')} SELECT doc_id, n_lines, n_dropped, sha256(kept) kept_sha256 FROM kept_lines"
