"""Mixing sources to target weights by Sainte-Laguë apportionment of equal-token blocks.

1. Sizes in words, and their sum and row count for each source (one aggregate; one row a source reaches the driver, as the
   weights themselves do).
2. Targets: the sources share the total by weight; a target above ``max_repeats`` times its source's size stops there and the excess is
   shared again by weight.
3. The total is a house of blocks of ``block_words`` words (fewer where the smallest target would have under ``MIN_BLOCKS``); the highest
   quotients target / 1, 3, 5, ... get the blocks.  ``sainte_lague`` finds the same seats by their divisor, so its cost
   does not depend on the number of blocks.
4. A source's rows are dealt by a hash over shards of about ``SHARD_ROWS`` rows (``MAX_SHARDS`` at most, beyond which shards grow), and its
   blocks are apportioned to its shards by their words in the same way, no shard above ``max_repeats`` times its words.
5. In a shard the rows stand in seeded order on a ring of words.  Whole rounds are taken first; what is left is a run of blocks
   from a seeded start.  A row's ``taken`` is the rounds times its size plus what of it lies in the run: no row exceeds ``max_repeats``
   times its size, and a shard's taken words are its quota exactly.  The work in a shard is one sort of numbers.

Texts are read once and never shuffled.  The same rows, weights and seed give the same mix, however the rows are partitioned.

Edge cases: null texts and texts without words have size 0 and are never taken; null is a source of its own, after all others; sources with
no words get target 0; repeated rows are rows of their own; an empty table gives an empty mix; other columns pass ``apply_mix`` unchanged.
"""

from __future__ import annotations

import heapq
import zlib

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, by_row, documents, sendable, stored

BLOCK_WORDS, MIN_BLOCKS, SHARD_ROWS, MAX_SHARDS, MAX_SOURCES = 64, 64, 1024, 4096, 1_000_000
CYCLE = (5.0, 2.0, 1.0)


def sainte_lague(votes: list[float], seats: int, most: list[int] | None = None) -> list[int]:
    """Seats by highest quotients votes / (2k + 1), none above ``most``; ties go to the first.  Exact for any house size."""
    most = most or [seats] * len(votes)
    live = [i for i, v in enumerate(votes) if v > 0 and most[i] > 0]
    got = [0] * len(votes)
    if not live or seats <= 0:
        return got

    def under(divisor: float) -> list[int]:
        return [min(most[i], int(votes[i] / divisor + 0.5)) for i in live]

    low, high = min(votes[i] for i in live) / (seats + 1) / 2, 4 * sum(votes[i] for i in live) + 1.0
    for _ in range(200):
        mid = (low * high) ** 0.5
        if not low < mid < high:
            break
        low, high = (mid, high) if sum(under(mid)) > seats else (low, mid)
    for i, s in zip(live, under(high), strict=True):
        got[i] = s
    left = seats - sum(got)
    best = [(-votes[i] / (2 * got[i] + 1), i) for i in live if got[i] < most[i]]
    heapq.heapify(best)
    while left > 0 and best:
        _, i = heapq.heappop(best)
        got[i] += 1
        left -= 1
        if got[i] < most[i]:
            heapq.heappush(best, (-votes[i] / (2 * got[i] + 1), i))
    return got


def targets(sizes: list[int], weights: list[float], max_repeats: float = 3.0) -> list[float]:
    """Shares of the whole by weight, none above ``max_repeats`` sizes; the excess goes to the others by weight."""
    total, full = float(sum(sizes)), set()
    while True:
        spare = total - sum(max_repeats * sizes[i] for i in full)
        heavy = sum(w for i, w in enumerate(weights) if i not in full)
        out = [max_repeats * s if i in full else spare * w / (heavy or 1.0) for i, (s, w) in enumerate(zip(sizes, weights, strict=True))]
        over = {i for i, t in enumerate(out) if i not in full and t > max_repeats * sizes[i]}
        if not over:
            return out
        full |= over


def cycle_weights(names: list) -> dict:
    """5, 2, 1 and again, over the names by code point, null last."""
    order = sorted(x for x in names if x is not None) + [None] * (None in names)
    return {x: CYCLE[k % len(CYCLE)] for k, x in enumerate(order)}


def mix_sources(docs: DataFrame, weights=None, seed: int = 7, max_repeats: int = 3, block_words: int = BLOCK_WORDS, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``id, source, size, source_size, target, taken`` for each row.

    ``weights``: a function from the list of source names to a dict of weights (default: ``cycle_weights``).
    """
    spark = docs.sparkSession
    size = F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long")
    sized = stored(docs.select(F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), size.alias("size")), "mix-sizes")
    found = sized.groupBy("source").agg(F.sum("size").alias("words"), F.count("*").alias("rows")).limit(MAX_SOURCES + 1).collect()
    if len(found) > MAX_SOURCES:
        raise ValueError(f"weights are given for {MAX_SOURCES} sources at most; group them first")
    names = sorted((r["source"] for r in found if r["source"] is not None)) + [None] * any(r["source"] is None for r in found)
    by_name = {r["source"]: r for r in found}
    share = (weights or cycle_weights)(names)
    words = [by_name[x]["words"] for x in names]
    aims = targets(words, [share.get(x, 0.0) for x in names], max_repeats) if sum(words) else [0.0] * len(names)
    least = min((a for a in aims if a > 0), default=0)
    block = max(1, min(block_words, int(least // MIN_BLOCKS)))
    quotas = sainte_lague(aims, round(sum(aims) / block), [-(-max_repeats * w // block) for w in words])
    plan = [(x, k, words[k], float(aims[k]), int(quotas[k]), max(1, min(MAX_SHARDS, -(-by_name[x]["rows"] // SHARD_ROWS)))) for k, x in enumerate(names)]
    plan = spark.createDataFrame(plan, "name string, sidx int, source_size long, target double, quota long, shards int")
    plan = F.broadcast(plan) if len(names) <= 20_000 else plan

    order = F.xxhash64(F.lit(seed), F.col("id"))
    dealt = sized.join(plan, F.col("source").eqNullSafe(F.col("name"))).withColumn("shard", F.pmod(F.xxhash64(F.lit(seed + 1), F.col("id")), F.col("shards"))).withColumn("order", order)
    cells = dealt.groupBy("sidx", "shard", "quota").agg(F.sum("size").alias("words"))

    def to_shards(cell: pd.DataFrame) -> pd.DataFrame:
        cell = cell.sort_values("shard").reset_index(drop=True)
        held = [int(x) for x in cell["words"]]
        seats = sainte_lague([float(x) for x in held], int(cell["quota"].iloc[0]), [-(-max_repeats * x // block) for x in held])
        run = [min(q * block, max_repeats * x) for q, x in zip(seats, held, strict=True)]
        start = [zlib.crc32(f"{seed}:{s}:{k}".encode()) % -(-max(1, x) // block) * block for s, k, x in zip(cell["sidx"], cell["shard"], held, strict=True)]
        return pd.DataFrame({"c_sidx": cell["sidx"], "c_shard": cell["shard"], "held": held, "run": run, "start": start})

    quotas_by_shard = cells.groupBy("sidx").applyInPandas(to_shards, "c_sidx int, c_shard long, held long, run long, start long")
    ring = Window.partitionBy("sidx", "shard").orderBy("order", "id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = dealt.withColumn("to", F.sum("size").over(ring)).withColumn("from", F.col("to") - F.col("size"))
    placed = placed.join(quotas_by_shard, (F.col("sidx") == F.col("c_sidx")) & (F.col("shard") == F.col("c_shard")))
    held = F.greatest(F.lit(1), F.col("held"))
    rounds, rest = F.expr("run div greatest(1, held)"), F.col("run") % held
    end = F.col("start") + rest

    def inside(a, b):
        return F.greatest(F.lit(0).cast("long"), F.least(F.col("to"), b) - F.greatest(F.col("from"), a))

    taken = rounds * F.col("size") + inside(F.col("start"), F.least(end, held)) + inside(F.lit(0).cast("long"), end - held)
    return placed.select(F.col("id").alias(id_col), F.col("source").alias(source_col), "size", "source_size", "target", taken.cast("long").alias("taken"))


def apply_mix(docs: DataFrame, id_col: str = "doc_id", **how) -> DataFrame:
    """``docs`` with each row as many times as the mix takes it, cut ends of a run rounded to whole rows; all columns stay.  Rows are told apart even where
    they share an id or have none."""

    def work(rows: DataFrame, key: str) -> DataFrame:
        taken = mix_sources(rows, id_col=key, **how).filter("taken > 0")
        times = taken.select(F.col(key).alias("__id"), F.round(F.col("taken") / F.col("size")).cast("int").alias("__times")).filter("`__times` > 0")
        times = stored(times, "mix-times")
        kept = rows.join(F.broadcast(times) if sendable(times, "__id") else times, rows[key] == F.col("__id"))
        return kept.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*(rows[c] for c in rows.columns))

    return by_row(docs, id_col, work)


def op1_mix_sources(spark, sf_dir):
    return mix_sources(documents(spark, sf_dir)).drop("source")
