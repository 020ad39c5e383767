"""Operator 4: order MinHash fingerprints, in DataFrame functions alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Low bits of a packed number that hold a position in the text; the rest is a hash.
_POSITION_BITS = 26
SKETCHES = 64
#: Most ranges of doc_id; their bounds are a literal of so many numbers.
MOST_BUCKETS = 65_536


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` evaluated once per row."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _packed(h: Column, position: Column) -> Column:
    return F.shiftleft(F.shiftright(h, _POSITION_BITS), _POSITION_BITS).bitwiseOR(position.cast("long"))


def _position(x: Column) -> Column:
    return x.bitwiseAND(F.lit((1 << _POSITION_BITS) - 1))


def _hash(x: Column) -> Column:
    return F.shiftright(x, _POSITION_BITS)


def kmer_hashes(text: Column) -> Column:
    """Hashes of the word pairs of a text in order (a single word alone; none without words)."""
    words = F.filter(F.split(F.coalesce(text, F.lit("")), r"[\x20\x09-\x0D]+"), lambda w: w != "")

    def pairs(w: Column) -> Column:
        each = F.transform(w, lambda x, i: F.xxhash64(x, F.get(w, i + 1)))
        return F.slice(each, F.lit(1), F.greatest(F.size(w) - 1, F.lit(1)))

    return _let(words, pairs)


def numbered_kmers(text: Column) -> Column:
    """Hashes of all (word pair, occurrence number) of a text, sorted and packed with positions.

    Sorting (hash, position) brings the occurrences of a pair together in text order; the place
    in its run is an occurrence's number."""
    sorted_ = F.sort_array(F.transform(kmer_hashes(text), _packed))

    def numbered(s: Column) -> Column:
        starts = F.filter(
            F.transform(s, lambda x, i: F.when(_hash(F.coalesce(F.get(s, i - 1), x + (1 << _POSITION_BITS))) != _hash(x), i).otherwise(F.lit(-1))),
            lambda i: i >= 0,
        )

        def runs(st: Column) -> Column:
            def run(a: Column, r: Column) -> Column:
                length = F.coalesce(F.get(st, r + 1), F.size(s)) - a
                return F.transform(F.slice(s, a + 1, length), lambda x, o: _packed(F.xxhash64(_hash(x), o), _position(x)))

            return F.flatten(F.transform(st, run))

        return _let(starts, runs)

    return F.sort_array(_let(sorted_, numbered))


def signature(text: Column, sketches: int = SKETCHES) -> Column:
    """One 32-bit number per sketch (a power of two of them): the two elements that a sketch's own hash
    makes smallest among all of the text's, put back into text order and hashed as a pair.

    The hashes of the sketches are one hash turned on a ring: sketch i counts from i / sketches of the ring
    on, so its two smallest elements are the first two behind that point, and each sketch by itself
    is a fair draw from the whole text, of any length. An element is a first or second one for some
    sketch only if it is among the first two of its arc, so two per arc are kept, and each of these gives
    the sketches between the element before it and itself their number. A text with a single element
    gets its hash in all sketches, one without words 0."""
    bits = 64 - (sketches.bit_length() - 1)
    arc = lambda x: F.shiftright(x, bits) + F.lit(sketches // 2)

    def drawn(e: Column) -> Column:
        return F.filter(e, lambda x, i: (i < 2) | (arc(F.get(e, i - 2)) != arc(x)))

    def numbers(c: Column) -> Column:
        def number(x: Column, y: Column) -> Column:
            return F.when(_position(x) < _position(y), F.xxhash64(_hash(x), _hash(y))).otherwise(F.xxhash64(_hash(y), _hash(x))).bitwiseAND(F.lit(0xFFFFFFFF))

        first = number(c[0], F.coalesce(F.get(c, F.lit(1)), c[0]))

        def share(x: Column, i: Column) -> Column:
            before = F.when(i == 0, F.lit(-1)).otherwise(arc(F.get(c, i - 1)))
            return F.array_repeat(number(x, F.coalesce(F.get(c, i + 1), c[0])), (arc(x) - before).cast("int"))

        rest = F.array_repeat(first, (F.lit(sketches - 1) - arc(F.element_at(c, -1))).cast("int"))
        empty = F.array_repeat(F.lit(0).cast("long"), sketches)
        return F.when(F.size(c) == 0, empty).otherwise(F.concat(F.flatten(F.transform(c, share)), rest))

    return _let(_let(numbered_kmers(text), drawn), numbers)


def fingerprint(sig: Column) -> Column:
    return F.array_join(F.transform(sig, lambda x: F.lpad(F.lower(F.hex(x)), 8, "0")), "")


def likeness(a: Column, b: Column, sketches: int = SKETCHES) -> Column:
    """Share of sketches that agree, from 0 to 1: falls with edits, and with changes of order."""
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda same: same)) / F.lit(float(sketches))


def _ranges(docs: DataFrame, per_bucket: int) -> list[int]:
    """Lower bounds of ranges of doc_id that hold about ``per_bucket`` rows each, from Spark's own range
    partitioning of the ids."""
    ids = docs.select("doc_id").where("doc_id is not null")
    buckets = min(max(1, -(-ids.count() // per_bucket)), MOST_BUCKETS)
    dealt = ids.repartitionByRange(buckets, "doc_id").groupBy(F.spark_partition_id().alias("p")).agg(F.min("doc_id").alias("low"))
    return sorted(r["low"] for r in dealt.collect())


def _range_of(key: Column, bounds: list[int]) -> Column:
    """The number of the last bound that is not above ``key`` (-1 for null), by halving."""
    if not bounds:
        return F.lit(-1)
    steps = [1 << i for i in range(len(bounds).bit_length() - 1, -1, -1)]
    low = F.expr(f"array({','.join(f'{b}L' if b > -(1 << 63) else str(b) for b in bounds)})")
    found = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda at, s: F.when(F.get(low, at + s) <= key, at + s).otherwise(at))
    return F.when(key.isNull(), F.lit(-1)).otherwise(found)


def with_next(docs: DataFrame, per_bucket: int = 2000) -> DataFrame:
    """``docs`` (doc_id, text without nulls, sig) with next_text and next_sig of the next row in descending
    doc_id order (after the last: the first; null ids last; repeated ids in order of text).

    Ranges of doc_id with about equally many rows are the buckets of the one shuffle; a bucket's last row takes
    the first row of the next bucket, which is found from the buckets' numbers and joined."""
    dealt = docs.withColumn("_bucket", _range_of(F.col("doc_id"), _ranges(docs, per_bucket)))
    tops = dealt.groupBy("_bucket").agg(F.max("doc_id").alias("_top"))  # at most MOST_BUCKETS + 1 rows
    numbers = tops.select(F.col("_bucket").alias("_b"))
    down = Window.orderBy(F.col("_b").desc())
    ends = Window.orderBy(F.col("_b").desc()).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    follows = numbers.select("_b", F.coalesce(F.lead("_b").over(down), F.first("_b").over(ends)).alias("_next"))
    heads = (
        dealt.select(F.col("_bucket").alias("_h"), F.col("doc_id").alias("_id"), "text")
        .join(F.broadcast(tops), F.col("_id").eqNullSafe(F.col("_top")) & (F.col("_h") == F.col("_bucket")), "inner")
        .groupBy("_h")
        .agg(F.min("text").alias("_head"))
    )
    after = follows.join(heads, F.col("_next") == F.col("_h")).select("_b", "_head")
    order = Window.partitionBy("_bucket").orderBy(F.col("doc_id").desc_nulls_last(), "text")
    led = dealt.withColumn("_next_text", F.lead("text").over(order)).withColumn("_next_sig", F.lead("sig").over(order))
    return led.join(after, F.col("_bucket") == F.col("_b")).select(
        *docs.columns,
        F.coalesce("_next_text", "_head").alias("next_text"),
        F.coalesce("_next_sig", signature(F.col("_head"))).alias("next_sig"),
    )


def fingerprints(docs: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, text, sig (array of numbers), fingerprint of every row; no shuffle. Null text: as
    empty. Equal texts have equal fingerprints."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text")).withColumn("sig", signature(F.col("text"))).withColumn("fingerprint", fingerprint(F.col("sig")))


def edit_likeness(spark: SparkSession, docs: DataFrame, text: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited form (second half replaced by the start of the
    next document), and how alike they are."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    both = with_next(slim.withColumn("sig", signature(F.col("text"))))
    half = F.floor(F.char_length("text") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), F.char_length("text") - half), F.substring("next_text", F.lit(1), half))
    made = both.withColumn("_edited", edited).withColumn("_edited_sig", signature(F.col("_edited")))
    return made.select(
        "doc_id",
        F.char_length("text").cast("long").alias("n_chars"),
        F.sha2(F.col("_edited").cast("binary"), 256).alias("edited_sha256"),
        fingerprint(F.col("sig")).alias("fingerprint"),
        fingerprint(F.col("_edited_sig")).alias("edited_fingerprint"),
        likeness(F.col("sig"), F.col("_edited_sig")).alias("near_edited"),
        likeness(F.col("sig"), F.col("next_sig")).alias("near_next"),
    )
