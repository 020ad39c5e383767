"""The converted training set: worksets at rest, dealt by shard, from which every training run reads."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from featshard.layout.dispatch import block_dispatch, decode
from featshard.session import ensure_checkpoint_dir
from featshard.sources.fixtures import Fixture


@dataclass
class Store:
    """``worksets`` is a table bucketed by part_id, sorted by block_id in each bucket: a scan keeps every shard
    in a partition of its own and skips row groups of blocks not asked for. A record is a piece of a workset, which
    begins at row ``first`` of its block. ``sizes`` (block_id, n_rows) is the manifest."""

    worksets: DataFrame
    sizes: DataFrame
    shards: int
    blocks: int
    scheme: str
    m: int | None

    def rows(self) -> DataFrame:
        """(block_id, offset, y) of every row."""
        first = self.worksets.where("part_id = 0").select("block_id", "first", F.posexplode("labels").alias("row", "y"))
        return first.select("block_id", (F.col("first") + F.col("row")).alias("offset"), "y")

    def cells(self) -> DataFrame:
        """(part_id, block_id, offset, feature_id, x) of all cells, where they lie."""
        return decode(self.worksets)

    def slices(self, draws: DataFrame) -> DataFrame:
        """(part_id, t, point_no, feature_id, x, y) of the drawn rows, where they lie. ``draws`` (t, point_no,
        block_id, offset) holds a window of batches; they are sent to the shards by block, and a workset is
        read only if its block was drawn."""
        hits = draws.groupBy("block_id").agg(F.collect_list(F.struct("t", "point_no", "offset")).alias("hits"))
        own = F.filter("hits", lambda h: (h["offset"] >= F.col("first")) & (h["offset"] < F.col("first") + F.col("n_rows")))
        met = self.worksets.join(F.broadcast(hits), "block_id").withColumn("h", F.explode(own))
        at = F.col("h.offset") - F.col("first")
        lo, hi = F.get("indptr", at), F.get("indptr", at + 1)
        cell = F.explode(F.arrays_zip(F.slice("indices", lo + 1, hi - lo).alias("feature_id"), F.slice("vals", lo + 1, hi - lo).alias("x")))
        cut = met.select("part_id", "h.t", "h.point_no", F.get("labels", at).alias("y"), cell.alias("c"))
        return cut.select("part_id", "t", "point_no", F.col("c.feature_id").alias("feature_id"), F.col("c.x").alias("x"), "y")

    def full(self) -> DataFrame:
        """(part_id, t, point_no, feature_id, x, y) of all rows as one batch (t = 0), points numbered from 0."""
        w = Window.orderBy("block_id").rowsBetween(Window.unboundedPreceding, -1)  # one row per block
        starts = self.sizes.select(F.col("block_id").alias("b"), F.coalesce(F.sum("n_rows").over(w), F.lit(0)).alias("before"))
        met = self.worksets.join(F.broadcast(starts), F.col("block_id") == F.col("b")).withColumn("row", F.explode(F.sequence(F.lit(0), F.col("n_rows") - 1)))
        lo, hi = F.get("indptr", F.col("row")), F.get("indptr", F.col("row") + 1)
        cell = F.explode(F.arrays_zip(F.slice("indices", lo + 1, hi - lo).alias("feature_id"), F.slice("vals", lo + 1, hi - lo).alias("x")))
        cut = met.select("part_id", (F.col("before") + F.col("first") + F.col("row")).alias("point_no"), F.get("labels", F.col("row")).alias("y"), cell.alias("c"))
        return cut.select("part_id", F.lit(0).alias("t"), "point_no", F.col("c.feature_id").alias("feature_id"), F.col("c.x").alias("x"), "y")


def write_store(spark: SparkSession, fx: Fixture, shards: int, scheme: str = "round_robin") -> Store:
    """Converts ``fx`` once (block dispatch) and writes the worksets to the shared folder."""
    name = f"worksets_{uuid.uuid4().hex}"
    path = f"{ensure_checkpoint_dir(spark).rstrip('/')}/{name}"
    made = block_dispatch(fx, shards, scheme)
    # a scan decodes a row group at a time: small ones, looked at after every few records
    small = {"parquet.block.size": 4 << 20, "parquet.page.size.row.check.min": 4, "path": path}
    made.write.bucketBy(shards, "part_id").sortBy("block_id").options(**small).format("parquet").saveAsTable(name)
    return read_store(spark, name, shards, fx.blocks, scheme, fx.m)


def read_store(spark: SparkSession, name: str, shards: int, blocks: int, scheme: str = "round_robin", m: int | None = None) -> Store:
    """A store written before, by its table's name."""
    worksets = spark.table(name)
    sizes = worksets.where("part_id = 0").groupBy("block_id").agg(F.sum("n_rows").alias("n_rows"))
    return Store(worksets, sizes, shards, blocks, scheme, m)


def store_of(spark: SparkSession, fx: Fixture, shards: int, scheme: str = "round_robin") -> Store:
    """The fixture's store for so many shards, converted when first asked for."""
    key = (spark.sparkContext.applicationId, shards, scheme)
    if key not in fx.stores:
        fx.stores[key] = write_store(spark, fx, shards, scheme)
    return fx.stores[key]
