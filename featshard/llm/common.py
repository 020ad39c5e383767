"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from featshard.session import ship_package

_own_dirs: dict[str, str] = {}


def prepare(spark: SparkSession) -> SparkSession:
    """Gives executors this package, and Python workers Arrow batches of 2,000 rows, so that what a task
    holds of long texts stays small. Both can be done in a running session."""
    ship_package(spark)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2000")
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return prepare(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session, or
    (only where that is unset, as in tests) a folder of our own, removed at exit."""
    conf = spark.sparkContext.getConf()
    base = conf.get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dirs:
        made = tempfile.mkdtemp(prefix="featshard-")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
        _own_dirs[app] = f"file://{made}"
    return _own_dirs[app]


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stage(spark: SparkSession, df: DataFrame, name: str, compression: str = "snappy", options: dict[str, str] | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and outlives executors."""
    path = new_path(spark, name)
    df.write.options(**options or {}).parquet(path, compression=compression)
    return spark.read.schema(df.schema).parquet(path)


def stage_by(spark: SparkSession, df: DataFrame, name: str, key: str) -> DataFrame:
    """``stage`` as a table in buckets of ``key``, as many as a shuffle has partitions: joins by the key leave it where
    it lies."""
    path = new_path(spark, name)
    table = f"staged_{path.rsplit('-', 1)[1]}"
    df.write.bucketBy(int(spark.conf.get("spark.sql.shuffle.partitions")), key).option("path", path).format("parquet").saveAsTable(table)
    return spark.table(table)


def rank_in_group(df: DataFrame, group: list[str], order: str, buckets: int, out: str) -> DataFrame:
    """Adds the 0-based rank of each row in its group, in the order of the BIGINT hash column
    ``order``, without ever bringing a whole group into one task: the hash range is cut into
    ``buckets``, small per-bucket counts give each bucket's first rank, and only rows of one
    (group, bucket) are numbered together.  Equal hashes are numbered arbitrarily, so ``order``
    should be made of a key of the row; null groups form one group."""
    b = F.floor((F.col(order).cast("double") / F.lit(2.0**64) + F.lit(0.5)) * F.lit(float(buckets)))
    cut = df.withColumn("_bucket", F.least(b.cast("long"), F.lit(buckets - 1)))
    sizes = cut.groupBy(*group, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    w = Window.partitionBy(*group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    first = sizes.select(
        *[F.col(g).alias(f"_g_{g}") for g in group],
        F.col("_bucket").alias("_b"),
        F.coalesce(F.sum("_n").over(w), F.lit(0)).alias("_first"),
    )
    on = F.col("_bucket") == F.col("_b")
    for g in group:
        on = on & F.col(g).eqNullSafe(F.col(f"_g_{g}"))
    number = F.row_number().over(Window.partitionBy(*group, "_bucket").orderBy(order))
    return (
        cut.withColumn("_number", number)
        .join(first, on)
        .withColumn(out, F.col("_first") + F.col("_number") - 1)
        .drop("_bucket", "_number", "_b", "_first", *[f"_g_{g}" for g in group])
    )


def in_file_order(df: DataFrame, out: str) -> DataFrame:
    """A table read from Parquet files, with each row's place (from 0, no gaps) in the order of the files'
    names and of the rows in them: the order in which a sorted table was written. The rows of each file are
    counted from what the files hold about themselves and the counts joined."""
    at = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    sizes = at.groupBy("_file").agg(F.count(F.lit(1)).alias("_n"))
    earlier = Window.orderBy("_file").rowsBetween(Window.unboundedPreceding, -1)  # one row per file
    first = sizes.select(F.col("_file").alias("_f"), F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_first"))
    return at.join(first, F.col("_file") == F.col("_f")).select(*df.columns, (F.col("_first") + F.col("_row")).cast("long").alias(out))


def map_texts(docs: DataFrame, text: str, fn, schema: str) -> DataFrame:
    """One row per row of ``docs``: its doc_id (as BIGINT, untouched by Python) and the columns of
    ``schema``, which ``fn`` makes as lists from a list of texts (None for null)."""
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    full = StructType.fromDDL(f"doc_id long, {schema}")
    arrow = to_arrow_schema(full)

    def run(batches):
        for b in batches:
            made = fn(b.column(1).to_pylist())
            cols = [pa.array(made[f.name], type=f.type) for f in list(arrow)[1:]]
            yield pa.RecordBatch.from_arrays([b.column(0), *cols], schema=arrow)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, full)
