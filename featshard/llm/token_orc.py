"""Operator 2: token ids in ORC, with integer run lengths, row indexes and Bloom filters."""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from featshard.llm.common import stage
from featshard.llm.encoders import encoder

SCHEMA = "doc_id long, tokens array<int>"


def write_tokens(docs: DataFrame, out: str, path: str, end_id: int = 1, text: str = "text", partitions: int | None = None) -> None:
    """Tokenises whole texts (null: empty) and writes (doc_id, tokens + end id) to ``out``.

    Rows are range-partitioned and sorted by doc_id (nulls first), so file, stripe and row-group
    statistics are disjoint ranges: a lookup by doc_id prunes files and stripes by min/max, then
    row groups by Bloom filter. ORC stores ids with run-length encoding v2; stripes are
    independent units of a parallel read. Repeated doc_ids are kept, in any order among
    themselves; an empty table makes no rows; other columns are ignored."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"))
    dealt = slim.repartitionByRange(partitions, "doc_id") if partitions else slim.repartitionByRange("doc_id")

    end = np.array([end_id], dtype="<i4").tobytes()
    full = StructType.fromDDL(SCHEMA)
    arrow = to_arrow_schema(full)

    def run(batches):
        e = encoder(path)
        for whole in batches:
            for i in range(0, len(whole), 1000):
                b = whole.slice(i, 1000)
                packed = [e.packed(t.as_py()) + end for t in b.column(1)]
                at = np.cumsum([0, *map(len, packed)], dtype=np.int32) // 4
                ids = pa.Array.from_buffers(pa.int32(), int(at[-1]), [None, pa.py_buffer(b"".join(packed))])
                yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(pa.array(at, pa.int32()), ids, type=arrow.field(1).type)], schema=arrow)

    made = dealt.sortWithinPartitions("doc_id").mapInArrow(run, full)
    (
        made.write.option("orc.bloom.filter.columns", "doc_id")
        .option("orc.bloom.filter.fpp", "0.01")
        .option("orc.row.index.stride", "2000")
        .option("orc.stripe.size", str(16 << 20))
        .option("orc.compress", "LZ4")
        .orc(out)
    )


def read_tokens(spark: SparkSession, out: str) -> DataFrame:
    """doc_id, tokens; filters on doc_id are pushed into the ORC reader."""
    return spark.read.schema(SCHEMA).orc(out)


def token_digest(spark: SparkSession, out: str) -> DataFrame:
    """From the files: doc_id, start, n_tokens, ids_crc32. ``start`` counts all ids before the
    document in doc_id order: sums per file (few rows) give each file's start, a window inside
    the file gives the rest."""
    full = StructType.fromDDL("doc_id long, file string, n_tokens long, ids_crc32 long")
    arrow = to_arrow_schema(full)

    def run(batches):
        for b in batches:
            ids = b.column(2)
            at = ids.offsets.to_numpy()
            flat = ids.values.to_numpy(zero_copy_only=False).astype("<u4", copy=False)
            crc = [zlib.crc32(memoryview(flat[i:j])) for i, j in zip(at, at[1:])]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.diff(at), pa.int64()), pa.array(crc, pa.int64())], schema=arrow)

    read = read_tokens(spark, out).select("doc_id", F.input_file_name().alias("file"), "tokens").mapInArrow(run, full)
    read = stage(spark, read, "digest")
    order = [F.col("doc_id").asc_nulls_first(), F.col("ids_crc32")]
    files = read.groupBy("file").agg(F.sum("n_tokens").alias("_sum"), F.min(F.struct(F.col("doc_id").isNotNull(), "doc_id")).alias("_low"), F.max(F.struct(F.col("doc_id").isNotNull(), "doc_id")).alias("_high"))
    before = Window.orderBy("_low", "_high").rowsBetween(Window.unboundedPreceding, -1)
    starts = files.select(F.col("file").alias("_file"), F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("file").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return (
        read.withColumn("_inside", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
        .join(starts, F.col("file") == F.col("_file"))
        .select("doc_id", (F.col("_before") + F.col("_inside")).alias("start"), "n_tokens", "ids_crc32")
    )


def lookup(spark: SparkSession, out: str, doc_ids: list[int]) -> DataFrame:
    """Tokens of a few documents, by metadata pruning."""
    return read_tokens(spark, out).where(F.col("doc_id").isin([int(x) for x in doc_ids]))
