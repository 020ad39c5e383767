"""Training sets made from the given tables: cells in coordinate form.

``Fixture.rows`` has (block_id, offset, y), one row per point; ``Fixture.cells`` has (block_id, offset,
feature_id, x, y), colliding features of a point summed.  Row keys are (block, place in the block): the
only exchange is by block, and grouping by (block, offset, feature) reuses it."""

from __future__ import annotations

import functools
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from featshard.functions.portable import hash32
from featshard.sources.tables import table

#: Fewest blocks of a table, and rows of a block: tables of more than BLOCKS * BLOCK_ROWS rows get more blocks.
BLOCKS, BLOCK_ROWS = 16, 65_536


def blocks_of(table: DataFrame, blocks: int | None, least: int = BLOCKS) -> int:
    """``blocks``, or so many that a block holds about BLOCK_ROWS rows (the count comes from file footers)."""
    return blocks or max(least, -(-table.count() // BLOCK_ROWS))


@dataclass
class Fixture:
    rows: DataFrame
    cells: DataFrame
    blocks: int = BLOCKS
    keyed: DataFrame | None = None
    expand: Callable[[DataFrame], DataFrame] | None = None
    m: int | None = None
    stores: dict = field(default_factory=dict)

    def with_intercept(self) -> "Fixture":
        """Every row with one more feature, number m, whose value is 1."""
        if self.m is None:
            raise ValueError("the number of features is not known")
        one = lambda rows: rows.select("block_id", "offset", F.lit(self.m).cast("bigint").alias("feature_id"), F.lit(1.0).alias("x"), "y")
        made = self.expand
        expand = (lambda keyed: made(keyed).unionByName(one(keyed))) if made else None
        return replace(self, cells=self.cells.unionByName(one(self.rows)), expand=expand, m=self.m + 1, stores={})

    def cells_for(self, draws: DataFrame) -> DataFrame:
        """Cells of the drawn rows alone (draws: a bounded number of block_id, offset): rows are picked
        before their features are made, not after."""
        if self.expand is None:
            return self.cells
        keys = draws.select("block_id", "offset").distinct()
        return self.expand(self.keyed.join(F.broadcast(keys), ["block_id", "offset"], "left_semi"))


def key_rows(df: DataFrame, key: str, order: list[str], blocks: int = BLOCKS) -> DataFrame:
    """Adds block_id and offset: deterministic, without a global sort."""
    keyed = df.withColumn("block_id", F.pmod(F.col(key), F.lit(blocks)).cast("int"))
    w = Window.partitionBy("block_id").orderBy(*order)
    return keyed.withColumn("offset", (F.row_number().over(w) - 1).cast("int"))


def key_rows_narrow(df: DataFrame, key: str, blocks: int = BLOCKS) -> DataFrame:
    """``key_rows`` in the order of ``key`` alone, for wide rows: only keys are sorted by block. Rows are dealt by
    key and stay there, so grouping them by the key and more needs no exchange."""
    counts = df.groupBy(key).agg(F.count(F.lit(1)).alias("n")).withColumn("block_id", F.pmod(F.col(key), F.lit(blocks)).cast("int"))
    before = Window.partitionBy("block_id").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(key, F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    copy = F.row_number().over(Window.partitionBy(key).orderBy(key)) - 1  # rows of one key in any order
    offset = (F.coalesce("start", F.lit(0)) + copy).cast("int")  # rows without a key have a block of their own
    return df.join(starts, key, "left").select(*df.columns, F.pmod(F.col(key), F.lit(blocks)).cast("int").alias("block_id"), offset.alias("offset"))


_made: dict = {}


def remembered(make):
    """One fixture for the same arguments in a session, so that its conversions are shared."""

    @functools.wraps(make)
    def run(spark: SparkSession, sf_dir: str, *args, **options) -> Fixture:
        key = (spark.sparkContext.applicationId, make.__name__, sf_dir, args, tuple(sorted(options.items())))
        if key not in _made:
            _made[key] = make(spark, sf_dir, *args, **options)
        return _made[key]

    return run


def _fixture(points: DataFrame, blocks: int, m: int) -> Fixture:
    """points: block_id, offset, y, feats array<struct<feature_id, x>>."""

    def expand(points: DataFrame) -> DataFrame:
        cells = points.select("block_id", "offset", "y", F.explode("feats").alias("f")).groupBy("block_id", "offset", F.col("f.feature_id").alias("feature_id"))
        return cells.agg(F.sum("f.x").alias("x"), F.first("y").alias("y")).select("block_id", "offset", "feature_id", "x", "y")

    return Fixture(points.select("block_id", "offset", "y"), expand(points), blocks, points, expand, m)


def _struct(feature, x):
    return F.struct(feature.cast("bigint").alias("feature_id"), x.cast("double").alias("x"))


@remembered
def docs(spark: SparkSession, sf_dir: str, m: int = 1024, bigrams: bool = False, target: str = "en", blocks: int | None = None) -> Fixture:
    """Distinct tokens (and adjacent pairs), hashed; rows scaled by 1/sqrt(number of distinct terms).
    target 'en': +1/-1; 'lang': class 0..3 in order of the language code."""
    blocks = blocks_of(table(spark, sf_dir, "documents"), blocks)
    keyed = key_rows_narrow(table(spark, sf_dir, "documents").select("doc_id", "text", "lang"), "doc_id", blocks)
    tokens = F.filter(F.split(F.lower("text"), "[^a-z0-9]+"), lambda t: t != "")

    def terms(tok):
        if not bigrams:
            return F.array_distinct(tok)
        pairs = F.filter(F.transform(tok, lambda t, i: F.concat_ws(" ", t, F.get(tok, i + 1))), lambda t: t.contains(" "))
        return F.array_distinct(F.concat(tok, pairs))

    y = F.when(F.col("lang") == "en", 1.0).otherwise(-1.0)
    if target == "lang":
        y = F.when(F.col("lang") == "de", 0.0).when(F.col("lang") == "en", 1.0).when(F.col("lang") == "es", 2.0).otherwise(3.0)
    keyed = keyed.select("doc_id", "block_id", "offset", y.alias("y"), "text")

    def expand(points: DataFrame) -> DataFrame:
        # A lambda over a one-element array binds the tokens once; a plain column would be inlined.
        cut = points.select("doc_id", "block_id", "offset", "y", F.get(F.transform(F.array(tokens), terms), F.lit(0)).alias("tok"))
        each = cut.select("doc_id", "block_id", "offset", "y", F.size("tok").cast("double").alias("n"), F.explode("tok").alias("t"))
        each = each.select("doc_id", "block_id", "offset", "y", F.pmod(hash32(F.col("t")), F.lit(m)).alias("feature_id"), (F.lit(1.0) / F.sqrt("n")).alias("x"))
        cells = each.groupBy("doc_id", "block_id", "offset", "feature_id").agg(F.sum("x").alias("x"), F.first("y").alias("y"))
        return cells.select("block_id", "offset", "feature_id", "x", "y")

    return Fixture(keyed.select("block_id", "offset", "y"), expand(keyed), blocks, keyed, expand, m)


LINEITEM = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
#: Categorical columns of the star join that become hashed one-hot features.
STAR = ["l_returnflag", "l_linestatus", "l_linenumber", "o_orderpriority", "o_orderstatus", "c_mktsegment", "c_nationkey", "s_nationkey", "p_brand", "p_type", "p_size", "ship_month"]


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with the columns of its dimensions; Spark picks the joins by size."""
    t = lambda n: table(spark, sf_dir, n)
    line = t("lineitem").withColumn("ship_month", F.month("l_shipdate"))
    return (
        line.join(t("orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer").select("c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(t("part").select("p_partkey", "p_brand", "p_type", "p_size"), F.col("l_partkey") == F.col("p_partkey"))
    )


def _named(name: str, m: int):
    return F.pmod(hash32(F.concat(F.lit(f"{name}="), F.col(name).cast("string"))), F.lit(m))


@remembered
def orders(spark: SparkSession, sf_dir: str, m: int = 4096, blocks: int | None = None) -> Fixture:
    """Hashed one-hots of the star join; planted label."""
    blocks = blocks_of(table(spark, sf_dir, "lineitem"), blocks)
    keyed = key_rows(star(spark, sf_dir), "l_orderkey", LINEITEM, blocks)
    y = F.when((F.col("l_returnflag") == "R") | F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), 1.0).otherwise(-1.0)
    feats = F.array(*[_struct(_named(c, m), F.lit(1.0)) for c in STAR])
    return _fixture(keyed.select("block_id", "offset", y.alias("y"), feats.alias("feats")), blocks, m)


WIDTH_CATEGORIES = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_shipdate_day", "l_qty_class", "l_disc_class"]


@remembered
def width(spark: SparkSession, sf_dir: str, m: int, blocks: int | None = None) -> Fixture:
    """4 scaled numbers and 9 hashed categories of lineitem: at most 13 non-zeros whatever m is."""
    line = (
        table(spark, sf_dir, "lineitem")
        .withColumn("l_shipdate_day", F.date_format("l_shipdate", "yyyy-MM-dd"))
        .withColumn("l_qty_class", (F.col("l_quantity") / 10).cast("int"))
        .withColumn("l_disc_class", F.round(F.col("l_discount") * 100).cast("int"))
    )
    blocks = blocks_of(table(spark, sf_dir, "lineitem"), blocks)
    keyed = key_rows(line, "l_orderkey", LINEITEM, blocks)
    y = F.when((F.col("l_returnflag") == "R") | (F.col("l_linestatus") == "O"), 1.0).otherwise(-1.0)
    numbers = [("l_quantity", 50.0), ("l_extendedprice", 100000.0), ("l_discount", 0.1), ("l_tax", 0.1)]
    feats = [_struct(F.pmod(hash32(F.lit(n)), F.lit(m)), F.col(n) / F.lit(s)) for n, s in numbers]
    feats += [_struct(_named(c, m), F.lit(1.0)) for c in WIDTH_CATEGORIES]
    return _fixture(keyed.select("block_id", "offset", y.alias("y"), F.array(*feats).alias("feats")), blocks, m)


@remembered
def xor(spark: SparkSession, sf_dir: str, blocks: int | None = None) -> Fixture:
    """Two binary indicators as four one-hots; +1 iff exactly one holds."""
    blocks = blocks_of(table(spark, sf_dir, "lineitem"), blocks)
    keyed = key_rows(table(spark, sf_dir, "lineitem"), "l_orderkey", LINEITEM, blocks)
    a, b = (F.col("l_quantity") > 25).cast("int"), (F.col("l_discount") > F.lit(0.05)).cast("int")
    feats = F.array(_struct(a, F.lit(1.0)), _struct(b + 2, F.lit(1.0)))
    return _fixture(keyed.select("block_id", "offset", F.when(a != b, 1.0).otherwise(-1.0).alias("y"), feats.alias("feats")), blocks, 4)


@remembered
def charge(spark: SparkSession, sf_dir: str, blocks: int | None = None) -> Fixture:
    """Intercept and fixed-scale numbers; real target price * (1 - discount) * (1 + tax) / 1e5."""
    blocks = blocks_of(table(spark, sf_dir, "lineitem"), blocks)
    keyed = key_rows(table(spark, sf_dir, "lineitem"), "l_orderkey", LINEITEM, blocks)
    c = F.col
    feats = [F.lit(1.0), c("l_quantity") / F.lit(50.0), c("l_extendedprice") / F.lit(100000.0), c("l_discount") * F.lit(10.0), c("l_tax") * F.lit(10.0)]
    y = c("l_extendedprice") * (F.lit(1.0) - c("l_discount")) * (F.lit(1.0) + c("l_tax")) / F.lit(100000.0)
    return _fixture(keyed.select("block_id", "offset", y.alias("y"), F.array(*[_struct(F.lit(i), x) for i, x in enumerate(feats)]).alias("feats")), blocks, 5)


@remembered
def embed(spark: SparkSession, sf_dir: str, blocks: int | None = None) -> Fixture:
    blocks = blocks_of(table(spark, sf_dir, "embeddings"), blocks, 8)
    keyed = key_rows(table(spark, sf_dir, "embeddings"), "vec_id", ["vec_id"], blocks)
    feats = F.transform("embedding", lambda x, i: _struct(i, x))
    return _fixture(keyed.select("block_id", "offset", F.col("label").cast("double").alias("y"), feats.alias("feats")), blocks, 64)


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


@remembered
def events(spark: SparkSession, sf_dir: str, m: int = 256, blocks: int | None = None) -> Fixture:
    """Hour, day of week and the k of props as hashed one-hots, and log1p(value)."""
    named = table(spark, sf_dir, "events").select(
        "event_id", "event_type", "value", F.hour("ts").alias("hour"), F.dayofweek("ts").alias("dow"), F.get_json_object("props", "$.k").alias("k")
    )
    blocks = blocks_of(table(spark, sf_dir, "events"), blocks)
    keyed = key_rows(named, "event_id", ["event_id"], blocks)
    y = F.lit(0.0)
    for i, name in enumerate(EVENT_TYPES):
        y = F.when(F.col("event_type") == name, float(i)).otherwise(y)
    feats = [_struct(_named(c, m), F.lit(1.0)) for c in ("hour", "dow", "k")] + [_struct(F.pmod(hash32(F.lit("value")), F.lit(m)), F.log1p("value"))]
    return _fixture(keyed.select("block_id", "offset", y.alias("y"), F.array(*feats).alias("feats")), blocks, m)
