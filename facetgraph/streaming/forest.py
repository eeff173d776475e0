"""The forest of queries kept while pages arrive in batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.discovery import recover_offline


def stream_forest(pages: DataFrame, base: str, **options) -> DataFrame:
    """entity_id, attr, value known when the stream of links (src, dst, anchor, block, heading) has ended.

    Each batch appends its links under its own number, so a repeated batch replaces itself, and writes the pairs found
    from all links so far to forest/batch=number. Clusters may join when pages arrive, so the forest is found anew."""
    spark = pages.sparkSession

    def step(links: DataFrame, number: int) -> None:
        links.distinct().write.mode("overwrite").parquet(f"{base}/links/batch={number:06d}")
        known = spark.read.schema(pages.schema).option("recursiveFileLookup", True).parquet(f"{base}/links").distinct()
        recover_offline(known, **options)["recovered"].write.mode("overwrite").parquet(f"{base}/forest/batch={number:06d}")

    stream = pages.writeStream.foreachBatch(step).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start()
    stream.awaitTermination()
    found = spark.read.parquet(f"{base}/forest")
    last = found.agg(F.max("batch").alias("batch"))
    return found.join(F.broadcast(last), "batch").select("entity_id", "attr", "value")
