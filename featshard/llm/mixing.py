"""Operator 5: interleaving sources at target weights by proportionate-fair scheduling."""

from __future__ import annotations

import heapq
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from featshard.llm.common import rank_in_group


ADDED = ("mix_block", "mix_slot", "mix_position")


def pfair_slots(blocks: dict, weights: dict) -> list:
    """The source of each slot. Block j of a source of weight w (of a total W) is released at
    floor(j*W/w) and due at ceil((j+1)*W/w); each slot goes to the released block with the
    earliest deadline, so that each source is always within one block of its share. When a
    source has no blocks left, a new phase starts with the shares of those that remain."""
    left = {s: n for s, n in blocks.items() if n > 0}
    out: list = []
    while left:
        total = sum(Fraction(weights[s]) for s in left)
        share = {s: Fraction(weights[s]) / total for s in left}
        waiting = [(0, str(s), s, 0) for s in left]
        heapq.heapify(waiting)
        ready: list = []
        now, done = 0, {s: 0 for s in left}
        while True:
            while waiting and waiting[0][0] <= now:
                _, key, s, j = heapq.heappop(waiting)
                due = -((-(j + 1) * share[s].denominator) // share[s].numerator)
                heapq.heappush(ready, (due, key, s, j))
            now += 1
            if not ready:  # cannot happen with shares that add up to one
                continue
            _, key, s, j = heapq.heappop(ready)
            out.append(s)
            done[s] += 1
            if done[s] == left[s]:
                break
            heapq.heappush(waiting, (((j + 1) * share[s].denominator) // share[s].numerator, key, s, j + 1))
        left = {s: n - done[s] for s, n in left.items() if n > done[s]}
    return out


def default_weights(sizes: dict, temperature: float = 0.5) -> dict:
    """Shares in proportion to size ** temperature, as fractions of a million."""
    return {s: Fraction(max(1, round(1e6 * (n / max(sizes.values())) ** temperature)), 10**6) for s, n in sizes.items()}


def mix_sources(spark: SparkSession, docs: DataFrame, weights: dict | None = None, most_blocks: int = 65536, source: str = "source") -> DataFrame:
    """``docs`` with ``mix_block`` (0-based within the source), ``mix_slot`` (the block's place in
    the schedule) and ``mix_position`` (the row's place: unique, from 0, no gaps).

    Every row is placed once: rows of a source are shuffled by a hash of doc_id, cut into blocks of
    ceil(rows / most_blocks) rows, and the blocks are interleaved by ``pfair_slots``. Only row
    counts per source and at most most_blocks + number of sources slots reach the driver. Weights
    missing for a source: default weights (size ** 0.5). A null source is a source of its own;
    repeated rows are kept; an empty table stays empty. A source that holds a third of all rows
    is ranked in parallel hash buckets. Columns of docs with the names of the added ones are replaced."""
    sizes = {r[0]: r[1] for r in docs.groupBy(source).count().collect()}
    rows = sum(sizes.values())
    per_block = max(1, -(-rows // most_blocks))
    chosen = default_weights(sizes) if sizes else {}
    chosen.update({s: Fraction(w).limit_denominator(10**9) for s, w in (weights or {}).items()})
    slots = pfair_slots({s: -(-n // per_block) for s, n in sizes.items()}, chosen)
    number = {s: i for i, s in enumerate(sizes)}
    left, met, table, position = dict(sizes), dict.fromkeys(sizes, 0), [], 0
    for slot, s in enumerate(slots):
        n = min(per_block, left[s])
        table.append((number[s], met[s], slot, position))
        left[s] -= n
        met[s] += 1
        position += n
    places = spark.createDataFrame(
        pd.DataFrame(np.array(table, dtype=np.int64).reshape(-1, 4), columns=["_s", "_k", "mix_slot", "mix_position0"]),
        "_s long, _k long, mix_slot long, mix_position0 long",
    )
    names = spark.createDataFrame([(s, i) for s, i in number.items()], T.StructType([T.StructField("_source", docs.schema[source].dataType), T.StructField("_number", T.LongType())]))
    own = [c for c in docs.columns if c not in ADDED]
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in own]).alias("row"), F.col(source).alias("src"), F.xxhash64(F.lit(11), "doc_id", source).alias("hash"))
    ranked = rank_in_group(packed, ["src"], "hash", max(1, -(-rows // 20_000)), "rank")
    cut = ranked.withColumn("mix_block", F.floor(F.col("rank") / F.lit(per_block)).cast("long"))
    placed = cut.join(F.broadcast(names), F.col("src").eqNullSafe(F.col("_source"))).join(F.broadcast(places), (F.col("_number") == F.col("_s")) & (F.col("mix_block") == F.col("_k")))
    return placed.select(*[F.col("row").getField(c).alias(c) for c in own], "mix_block", "mix_slot", (F.col("mix_position0") + F.col("rank") % F.lit(per_block)).alias("mix_position"))


def mixed_order(docs: DataFrame) -> DataFrame:
    """Rows in the order of the mix: files written from the result hold it."""
    return docs.repartitionByRange("mix_position").sortWithinPartitions("mix_position")
