"""Candidates by banded minimum hashes, verified exactly; pages with identical link sets are compared once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def identical_sets(sets: DataFrame) -> DataFrame:
    """src, rep: rep is the smallest page with the same set of links (size, xor and sum of hashes); sets(src, dst) is distinct."""
    h = F.xxhash64("dst")
    f = sets.groupBy("src").agg(F.count("*").alias("n"), F.bit_xor(h).alias("fx"), F.sum(F.pmod(h, F.lit(1 << 40))).alias("fs"))
    rep = f.groupBy("n", "fx", "fs").agg(F.min("src").alias("rep"))
    return f.join(rep, ["n", "fx", "fs"]).select("src", "rep")


def minhash_pairs(sets: DataFrame, tau: float, bands: int = 16, rows: int = 3) -> DataFrame:
    """x, y (x < y), both, j between representatives of identical sets that share a band and have Jaccard tau or more.

    A pair with Jaccard j is met with probability 1 - (1 - j^rows)^bands (j = .6, 16 bands of 3: .98); what is
    returned is exact."""
    reps = identical_sets(sets).filter("src = rep").select("src")
    own = sets.join(reps, "src", "left_semi")
    least = [F.min(F.xxhash64("dst", F.lit(i))).alias(f"m{i}") for i in range(bands * rows)]
    sig = own.groupBy("src").agg(F.count("*").alias("n"), *least)
    keys = F.array(*[F.xxhash64(F.lit(b), *[f"m{b * rows + r}" for r in range(rows)]) for b in range(bands)])
    band = sig.select("src", "n", F.explode(keys).alias("key"))
    x = band.select(F.col("src").alias("x"), F.col("n").alias("nx"), "key")
    y = band.select(F.col("src").alias("y"), F.col("n").alias("ny"), "key")
    cand = x.join(y, "key").filter((F.col("x") < F.col("y")) & (F.least("nx", "ny") >= tau * F.greatest("nx", "ny"))).select("x", "y", "nx", "ny").distinct()
    met = cand.join(own.select(F.col("src").alias("x"), "dst"), "x").join(own.select(F.col("src").alias("y"), "dst"), ["y", "dst"])
    both = met.groupBy("x", "y", "nx", "ny").agg(F.count("*").alias("both"))
    return both.withColumn("j", F.col("both") / (F.col("nx") + F.col("ny") - F.col("both"))).filter(F.col("j") >= tau).select("x", "y", "both", "j")
