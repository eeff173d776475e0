"""Mixing sources to target weights: Pfair scheduling of source blocks, earliest deadline first."""

from __future__ import annotations

import heapq
import math
from array import array
from fractions import Fraction
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import fresh, materialise, table

#: Rows of a block at least; blocks of the whole mix at most; blocks of a source in one row of the plan; rows of a run.
BLOCK_ROWS, MAX_BLOCKS, PLAN_BLOCKS, RUN_ROWS = 16, 1 << 20, 1024, 65_536


def rows_of_block(rows: int) -> int:
    """The rows of a block for so many rows: the plan has MAX_BLOCKS blocks at most, and one for each source, at any size.
    What the method promises, less than one block from the ideal, holds for blocks of any size."""
    return max(BLOCK_ROWS, -(-rows // MAX_BLOCKS))


def schedule_period(units: list[int]) -> list[int]:
    """Source of each slot of one period of sum(units) slots, source s with units[s] of them.

    Block i of source s may be placed from slot floor(i / w) on and before slot ceil((i + 1) / w), w its share. Among
    released blocks the earliest deadline goes first. After t slots a source has between w t - 1 and w t + 1 blocks,
    both excluded; a period ends with every share exact, so the next one repeats it."""
    total = sum(units)
    waiting = [(0, s, 0) for s, u in enumerate(units) if u]  # release, source, block
    heapq.heapify(waiting)
    ready: list[tuple[int, int, int]] = []
    out = []
    for t in range(total):
        while waiting and waiting[0][0] <= t:
            _, s, i = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(i + 1) * total // units[s]), s, i))
        _, s, i = heapq.heappop(ready)
        out.append(s)
        if i + 1 < units[s]:
            heapq.heappush(waiting, ((i + 1) * total // units[s], s, i + 1))
    return out


def whole_weights(weights: dict) -> dict:
    """The same weights as whole numbers: each is taken exactly as it is, and all by their least common denominator."""
    exact = {s: Fraction(w) for s, w in weights.items()}
    if min(exact.values()) <= 0:
        raise ValueError("weights must be positive")
    by = math.lcm(*(w.denominator for w in exact.values()))
    return {s: int(w * by) for s, w in exact.items()}


def plan_slots(blocks: dict, weights: dict) -> dict:
    """Source -> array with the slot of each of its blocks, for whole weights; the slots are 0 to sum(blocks) - 1.

    The ideal serves all unfinished sources at once, by their weights; when one has no blocks more, the others' shares
    grow in proportion. By the level v, each source has had min(weight v, blocks) and the slots t(v) are their sum.
    Block i of a source is released at slot floor(t(i / weight)) and due at ceil(t((i + 1) / weight)); among released
    blocks the earliest deadline goes first. So each source is less than one block from the ideal after every slot."""
    live = sorted((s for s, n in blocks.items() if n), key=lambda s: (Fraction(blocks[s], weights[s]), s))
    ends = [Fraction(blocks[s], weights[s]) for s in live]
    # Once the first k sources are used up: the blocks that they had, and the weight of the others.
    had = [0, *accumulate(blocks[s] for s in live)]
    left = [sum(weights[s] for s in live)]
    for s in live:
        left.append(left[-1] - weights[s])
    stage = [0] * len(live)  # sources used up at the level of each source's next block

    def due(k: int, i: int) -> tuple[int, int]:
        """Floor and ceiling of t(i / weight) for the k-th source."""
        w, j = weights[live[k]], stage[k]
        while j < k and i * ends[j].denominator >= ends[j].numerator * w:
            j += 1
        stage[k] = j
        low, rest = divmod(left[j] * i, w)
        return had[j] + low, had[j] + low + (rest > 0)

    waiting = [(0, k, 0, due(k, 1)) for k in range(len(live))]  # release, source, block, (next release, deadline)
    ready: list[tuple] = []
    out = {s: array("q") for s in live}
    for t in range(sum(blocks.values())):
        while waiting and waiting[0][0] <= t:
            _, k, i, (following, deadline) = heapq.heappop(waiting)
            heapq.heappush(ready, (deadline, k, i, following))
        _, k, i, following = heapq.heappop(ready)
        out[live[k]].append(t)
        if i + 1 < blocks[live[k]]:
            heapq.heappush(waiting, (following, k, i + 1, due(k, i + 2)))
    return out


def _source_key(c: Column) -> Column:
    return F.coalesce(F.concat(F.lit("s"), c.cast("string")), F.lit("n"))


def mix_sources(df: DataFrame, weights: dict | None = None, source_col: str = "source", id_col: str = "doc_id", block_rows: int | None = None) -> DataFrame:
    """df with block (number of its source's block), slot and place (in the block); reading by (slot, place) is the mix.

    Every row stays: when a source is used up, the others go on at their shares of the rest. Within a source rows
    stand in the order of md5(id), then id, then all columns' hash, a fixed shuffle. weights maps source to weight (null is a source of
    its own, key None); left out, or a source that it lacks: the square root of the source's rows. block_rows: rows of
    a block, left out as rows_of_block says. Null ids come last; equal rows get neighbouring places. Empty table: empty
    result. Clashing columns block, slot, place are replaced, others stay as they are, whatever their names."""
    spark = df.sparkSession
    base = df.drop("block", "slot", "place")
    source, mark, run, n_, before, i_, rank, part, block, key, key_part, slots_ = fresh(base, "_source", "_mark", "_run", "_n", "_before", "_i", "_rank", "_part", "block", "_key", "_key_part", "_slots")
    total = base.select(source_col).count()
    # Leading hexadecimal digits split each source into runs in the order of the mark, so a hot source is ranked in pieces.
    digits = 3
    while total >> (4 * digits) > RUN_ROWS:
        digits += 1
    marked = F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("\x7f")))
    rows = base.select("*", _source_key(F.col(source_col)).alias(source), marked.alias(mark)).withColumn(run, F.substring(mark, 1, digits))
    runs = materialise(rows.groupBy(source, run).agg(F.count("*").alias(n_)))
    counts = {r[0]: r[1] for r in runs.groupBy(source).agg(F.sum(n_)).collect()}  # a row for each source, as in weights
    if not counts:
        zero = F.lit(0).cast("long")
        return base.select("*", zero.alias("block"), zero.alias("slot"), zero.alias("place"))
    block_rows = block_rows or rows_of_block(total)
    named = {"n" if s is None else f"s{s}": w for s, w in (weights or {}).items()}
    slots = plan_slots({s: -(-n // block_rows) for s, n in counts.items()}, whole_weights({s: named.get(s, n**0.5) for s, n in counts.items()}))
    runs_of = [(s, i, pa.array(x[i : i + PLAN_BLOCKS], pa.int64())) for s, x in slots.items() for i in range(0, len(x), PLAN_BLOCKS)]
    cut = pa.array([0, *accumulate(len(x) for _, _, x in runs_of)], pa.int32())
    plan = spark.createDataFrame(pa.table({key: pa.array([s for s, _, _ in runs_of]), key_part: pa.array([i // PLAN_BLOCKS for _, i, _ in runs_of], pa.int64()), slots_: pa.ListArray.from_arrays(cut, pa.concat_arrays([x for _, _, x in runs_of]))}))
    offsets = runs.select(source, run, (F.sum(n_).over(Window.partitionBy(source).orderBy(run)) - F.col(n_)).alias(before))  # rows of a run apart, one for each run
    within = Window.partitionBy(source, run).orderBy(mark, F.col(id_col).asc_nulls_last(), F.xxhash64(*[F.col(f"`{c}`").cast("string") for c in base.columns]))
    ranked = rows.withColumn(i_, F.row_number().over(within)).join(offsets, [source, run])
    ranked = ranked.withColumn(rank, F.col(before) + F.col(i_) - 1).withColumn(block, F.expr(f"{rank} div {block_rows}")).withColumn(part, F.expr(f"{block} div {PLAN_BLOCKS}"))
    # At most MAX_BLOCKS and one for each source, 8 bytes each.
    out = ranked.join(F.broadcast(plan), (F.col(source) == F.col(key)) & (F.col(part) == F.col(key_part)))
    slot = F.get(slots_, (F.col(block) % PLAN_BLOCKS).cast("int"))
    return out.select(*[F.col(f"`{c}`") for c in base.columns], F.col(block).cast("long").alias("block"), slot.cast("long").alias("slot"), (F.col(rank) % block_rows).cast("long").alias("place"))


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents").select("doc_id", "source"))
