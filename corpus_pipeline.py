"""A corpus pipeline of five operators: toxicity, line dedup, n-gram Jaccard join, mixing to weights, packing.

Each stage takes documents (doc_id, text, lang, source, n_chars and any more columns) and, but for the last, returns them
with the same columns. An empty table gives an empty one; null texts count as empty ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from facetgraph.llm.common import HEAVY_SHARE, drop_scratch, fresh, materialise, scratch, table
from facetgraph.llm.line_dedup import dedup_lines
from facetgraph.llm.mixing import mix_sources, rows_of_block
from facetgraph.llm.near_dup import near_duplicates
from facetgraph.llm.packing import pack_pieces, tokenized_pieces
from facetgraph.llm.toxicity import fit_from_tables, score_toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal model doesn't reject; fitted on the labels of sf_dir. Without labels all stay. Repeated
    rows are judged each; null ids, null and empty texts are judged like others, by the base rate if there are no words."""
    model = fit_from_tables(docs, table(spark, sf_dir, "labels"))
    (text,) = fresh(docs, "_text")
    names = [F.col(f"`{c}`") for c in docs.columns]
    # Columns that the scores would replace go through as a struct.
    whole = docs.select(F.struct(*names).alias("doc"), F.col("text").alias(text))
    return score_toxicity(whole, model, text).filter("toxic = 0").select("doc.*")


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that many share; n_chars follows the text. Repeated rows count as one document
    and each keeps its lines; a null text becomes an empty one."""
    (own,) = fresh(docs, "_doc")
    whole = docs.select("doc_id", "text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(own))
    changed = {"text": F.col("text"), "n_chars": F.char_length("text").cast("long")}
    kept = dedup_lines(whole)
    return kept.select(*[changed.get(c, F.col(own)[c]).alias(c) for c in docs.columns])


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each component, once, however often its row is repeated; documents without
    words have components of their own. Where one id stands for texts that aren't linked, each of its texts stays.
    Documents without an id can't be told apart and stay."""
    near = near_duplicates(docs).filter("doc_id = component_id")
    n, key, other, rows = fresh(docs, "_n", "_key", "_id", "_rows")
    stay = materialise(near.groupBy(F.col("doc_id").alias(other)).agg(F.count_distinct("component").alias(n), F.count("*").alias(rows)))
    names, same = [F.col(f"`{c}`") for c in docs.columns], F.col("doc_id").cast("long") == F.col(other)
    # Ids of more than 1 / HEAVY_SHARE of the rows, so fewer than HEAVY_SHARE of them, are joined by broadcast and their
    # rows combined before they are shuffled; the others have few rows each and are combined where they were joined.
    bound = max(1, docs.count() // HEAVY_SHARE)
    heavy = F.broadcast(stay.filter(F.col(rows) > bound).withColumnRenamed(n, key).select(other, key))
    hit = docs.filter("doc_id is not null").join(heavy, same, "left")
    text = F.when(F.col(n) > 1, F.col("text")).alias(n)
    often = hit.filter(F.col(key).isNotNull()).select(*names, F.col(key).alias(n)).select(*names, text)
    others = hit.filter(F.col(key).isNull()).select(*names).join(stay.filter(F.col(rows) <= bound).hint("shuffle_hash"), same).select(*names, text)
    once = [part.dropDuplicates(["doc_id", n]).select(*names) for part in (often, others)]
    return once[0].unionByName(once[1]).unionByName(docs.filter("doc_id is null").select(*names))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with mix_order, the number that each has in the mix (with gaps after short blocks). A null source is
    a source of its own; repeated rows and null ids get a place each."""
    rows = rows_of_block(docs.count())
    order = F.col("slot") * rows + F.col("place")
    (own,) = fresh(docs, "_doc")
    whole = docs.select("doc_id", "source", F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != "mix_order"]).alias(own))
    return mix_sources(whole, block_rows=rows).select(f"{own}.*", order.alias("mix_order"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences and their places; in the order of sequence_id the sequences follow the mix. A null or
    empty text is one piece with the end id alone."""
    return pack_pieces(tokenized_pieces(docs, keep=("mix_order",)), order="mix_order").drop("mix_order")


STAGES = [("toxicity", drop_toxic), ("line_dedup", drop_lines), ("ngram_jaccard", drop_near_duplicates), ("mixing", mix), ("packing", pack)]
#: A fitted model, components and packing are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The packed pieces; what a stage wrote for itself goes when the next table is written."""
    docs, start = table(spark, sf_dir, "documents"), scratch()
    for _, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir))
        drop_scratch(start, keep=docs)
    return docs
