"""Row-to-column conversion: from rows of cells to compressed worksets, one for each (block, shard); large ones
are cut into pieces of rows, so that memory does not depend on the size of a block."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from featshard.layout.schemes import part_of, with_part
from featshard.sources.fixtures import Fixture

#: Rows of a piece of a workset, and cells of a piece of all shards' worksets (plus those of one row), at most.
PIECE_ROWS, PIECE_CELLS = 4096, 65_536

#: ``first`` is the place in the block of the piece's first row.
WORKSET = "part_id int, block_id int, first int, n_rows int, indptr array<int>, indices array<bigint>, vals array<double>, labels array<double>"


def _filled(fx: Fixture) -> DataFrame:
    """Every row at least once, those without features with a null feature."""
    return fx.rows.join(fx.cells.drop("y"), ["block_id", "offset"], "left").select("block_id", "offset", "y", "feature_id", "x")


def block_dispatch(fx: Fixture, shards: int, scheme: str = "round_robin", piece_rows: int = PIECE_ROWS, piece_cells: int = PIECE_CELLS) -> DataFrame:
    """Worksets by blocks: each block is cut into ``shards`` CSR records (also empty ones, so that offsets
    and labels line up on all shards), or as many for each piece of a large block; only blocks * shards
    worksets are sent. A task holds one piece at a time, and pieces of a block are dealt to several tasks."""
    rows = with_part(_filled(fx), shards, scheme, fx.m).withColumn("piece", F.floor(F.col("offset") / F.lit(piece_rows)))
    rows = rows.repartition("block_id", "piece").sortWithinPartitions("block_id", "offset", "feature_id")
    full = StructType.fromDDL(WORKSET)
    arrow = to_arrow_schema(full)

    def cut(block, offset, y, part, feature, x):
        start = np.flatnonzero(np.r_[True, offset[1:] != offset[:-1]])
        n, labels = len(start), y[start]
        row = np.repeat(np.arange(n), np.diff(np.r_[start, len(offset)]))
        out = []
        for k in range(shards):
            at = np.flatnonzero(part == k)
            indptr = np.searchsorted(row[at], np.arange(n + 1)).astype(np.int32)
            out.append((k, int(block[0]), int(offset[0]), n, indptr, feature[at], x[at], labels))
        return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out), arrow)], schema=arrow)

    def ends(block, offset):
        """Where pieces that are complete end: at the next block or piece_rows, or at a row after piece_cells cells."""
        begins = np.flatnonzero((block[1:] != block[:-1]) | (offset[1:] != offset[:-1])) + 1
        piece = offset // piece_rows
        forced = begins[(block[begins] != block[begins - 1]) | (piece[begins] != piece[begins - 1])]
        at = 0
        while True:
            later = [*forced[(i := np.searchsorted(forced, at, "right")) : i + 1], *begins[(i := np.searchsorted(begins, at + piece_cells)) : i + 1]]
            if not later:
                return
            at = min(later)
            yield at

    def run(batches):
        held = None
        for b in batches:
            cols = [b.column(i).to_numpy(zero_copy_only=False) for i in range(3)]
            cols += [b.column(3).fill_null(-1).to_numpy(zero_copy_only=False), b.column(4).fill_null(-1).to_numpy(zero_copy_only=False), b.column(5).fill_null(0.0).to_numpy(zero_copy_only=False)]
            held = cols if held is None else [np.concatenate(p) for p in zip(held, cols)]
            done = 0
            for e in ends(held[0], held[1]):
                yield cut(*(c[done:e] for c in held))
                done = e
            held = [c[done:] for c in held]
        if held is not None and len(held[0]):
            yield cut(*held)

    made = rows.select("block_id", "offset", "y", "part_id", "feature_id", "x").mapInArrow(run, full)
    return made.repartition(shards, "part_id").sortWithinPartitions("part_id", "block_id", "first")


def naive_dispatch(fx: Fixture, shards: int) -> DataFrame:
    """Row by row: one small record for every (row, shard), shards * rows records in all."""
    own = _filled(fx).withColumn("part_id", part_of("feature_id", shards))
    packed = own.groupBy("block_id", "offset").agg(
        F.first("y").alias("y"), F.sort_array(F.collect_list(F.when(F.col("feature_id").isNotNull(), F.struct("part_id", "feature_id", "x")))).alias("feats")
    )
    each = packed.withColumn("part_id", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))
    slim = each.select("part_id", "block_id", "offset", "y", F.filter("feats", lambda f: f["part_id"] == F.col("part_id")).alias("feats"))
    return slim.repartition(shards, "part_id")


def bulk_convert(fx: Fixture, shards: int) -> DataFrame:
    """Everything in memory at once: cells exploded, kept, and dealt again by shard."""
    cells = fx.cells.withColumn("part_id", part_of("feature_id", shards)).persist()
    return cells.repartition(shards, "part_id").persist()


def load_rows(fx: Fixture, workers: int, repartition: bool = False) -> DataFrame:
    """Row loading, plain or with a global reshuffle."""
    return fx.cells.repartition(workers, "block_id") if repartition else fx.cells


def decode(worksets: DataFrame) -> DataFrame:
    """(part_id, block_id, offset, feature_id, x) of the worksets' cells."""
    at = worksets.withColumn("row", F.explode(F.sequence(F.lit(0), F.col("n_rows") - 1)))
    lo, hi = F.get("indptr", F.col("row")), F.get("indptr", F.col("row") + 1)
    cells = F.explode(F.arrays_zip(F.slice("indices", lo + 1, hi - lo).alias("feature_id"), F.slice("vals", lo + 1, hi - lo).alias("x")))
    cut = at.select("part_id", "block_id", (F.col("first") + F.col("row")).alias("offset"), cells.alias("c"))
    return cut.select("part_id", "block_id", "offset", F.col("c.feature_id").alias("feature_id"), F.col("c.x").alias("x"))


def lookup(worksets: DataFrame, blocks: DataFrame) -> DataFrame:
    """Worksets of the drawn blocks (distinct block ids: at most a batch)."""
    return worksets.join(F.broadcast(blocks.select("block_id").distinct()), "block_id", "left_semi")
