"""Operator 10: packing documents into sequences, large items first by matching."""

from __future__ import annotations

import bisect
import zlib
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.llm.common import rank_in_group, stage
from featshard.llm.encoders import encoder


def cut_pieces(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: full ones behind a first one that may be shorter."""
    first = n % capacity or min(n, capacity)
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


class _Gaps:
    """Open sequences by free room: for each room a stack of runs [first, last) of sequence numbers."""

    def __init__(self):
        self.runs: dict[int, list[tuple[int, int]]] = defaultdict(list)
        self.rooms: list[int] = []

    def put(self, room: int, first: int, last: int) -> None:
        if last > first:
            if room not in self.runs or not self.runs[room]:
                bisect.insort(self.rooms, room)
            self.runs[room].append((first, last))

    def take(self, room: int, most: int) -> tuple[int, int]:
        first, last = self.runs[room].pop()
        cut = min(last, first + most)
        if cut < last:
            self.runs[room].append((cut, last))
        elif not self.runs[room]:
            self.rooms.remove(room)
        return first, cut

    def tightest(self, length: int) -> int | None:
        i = bisect.bisect_left(self.rooms, length)
        return self.rooms[i] if i < len(self.rooms) else None


def plan_packing(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """From how many pieces there are of each length: rows (length, first rank, last rank, first
    sequence, offset) — pieces of that length with ranks [first, last) go to consecutive sequences,
    all at that offset — and the number of sequences.

    Work and result depend on the number of distinct lengths, not on the number of pieces. Pieces
    above a third of the capacity go at most two to a sequence: the longest left opens a sequence
    and takes the longest partner that fits (greedy matching); smaller ones fill the tightest gap
    left (best fit, longest first) before a new sequence is opened."""
    plan: list[tuple[int, int, int, int, int]] = []
    used: dict[int, int] = defaultdict(int)
    left = {n: c for n, c in counts.items() if c > 0}
    gaps, sequences = _Gaps(), 0

    def place(length: int, number: int, sequence: int, offset: int) -> None:
        if not number:
            return
        plan.append((length, used[length], used[length] + number, sequence, offset))
        used[length] += number
        left[length] -= number

    large = sorted(n for n in left if 3 * n > capacity)
    while large:
        long = large[-1]
        if not left[long]:
            large.pop()
            continue
        i = bisect.bisect_right(large, capacity - long) - 1
        while i >= 0 and not left[large[i]]:
            i -= 1
        if i < 0:
            n = left[long]
            place(long, n, sequences, 0)
            gaps.put(capacity - long, sequences, sequences + n)
        elif large[i] == long:
            n, odd = divmod(left[long], 2)
            place(long, n, sequences, 0)
            place(long, n, sequences, long)
            gaps.put(capacity - 2 * long, sequences, sequences + n)
            if odd:  # the last one looks for a shorter partner
                sequences += n
                j = i - 1
                while j >= 0 and not left[large[j]]:
                    j -= 1
                n = 1
                place(long, 1, sequences, 0)
                if j >= 0:
                    place(large[j], 1, sequences, long)
                gaps.put(capacity - long - (large[j] if j >= 0 else 0), sequences, sequences + 1)
        else:
            n = min(left[long], left[large[i]])
            place(long, n, sequences, 0)
            place(large[i], n, sequences, long)
            gaps.put(capacity - long - large[i], sequences, sequences + n)
        sequences += n
    for n in sorted((n for n in left if 3 * n <= capacity and n > 0), reverse=True):
        while left[n]:
            room = gaps.tightest(n)
            if room is None:
                each = capacity // n
                full, rest = divmod(left[n], each)
                for k in range(each if full else 0):
                    place(n, full, sequences, k * n)
                gaps.put(capacity - each * n, sequences, sequences + full)
                sequences += full
                for k in range(rest):
                    place(n, 1, sequences, k * n)
                if rest:
                    gaps.put(capacity - rest * n, sequences, sequences + 1)
                    sequences += 1
            else:
                first, last = gaps.take(room, left[n])
                place(n, last - first, first, capacity - room)
                gaps.put(room - n, first, last)
    return plan, sequences


def token_pieces(docs: DataFrame, path: str, capacity: int = 2048, end_id: int = 0, text: str = "text", order: str | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece of every whole text (null: empty)
    with its end id (and ``order``, a BIGINT column of docs); one pass, no shuffle. Ids themselves are
    not carried: ``encoder(path).ids`` gives them again, and token files (operator 2) hold them."""
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    full = StructType.fromDDL("doc_id long, piece int, start long, length long, ids_crc32 long" + (f", {order} long" if order else ""))
    arrow = to_arrow_schema(full)
    end = np.array([end_id], dtype="<i4").tobytes()

    def run(batches):
        e = encoder(path)
        for b in batches:
            at, rows = [], []
            for i, t in enumerate(b.column(1)):
                packed = memoryview(e.packed(t.as_py()) + end)
                for k, (s, n) in enumerate(cut_pieces(len(packed) // 4, capacity)):
                    at.append(i)
                    rows.append((k, s, n, zlib.crc32(packed[4 * s : 4 * (s + n)])))
            at = pa.array(at, pa.int64())
            cols = zip(*rows) if rows else [[]] * 4
            made = [pa.array(list(c), f.type) for c, f in zip(cols, list(arrow)[1:5])]
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), *made, *(c.take(at) for c in b.columns[2:])], schema=arrow)

    carried = [F.col(order).cast("long").alias(order)] if order else []
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"), *carried).mapInArrow(run, full)


def pack(spark: SparkSession, pieces: DataFrame, capacity: int = 2048) -> DataFrame:
    """``pieces`` with sequence_id and offset. The driver plans on the histogram of lengths (at most
    ``capacity`` numbers, whatever the size of the corpus); pieces learn their rank among those of
    their length in parallel hash buckets and look their place up in the plan. Packing is thus
    global: no partition has a remainder of its own. Repeated documents are packed as often as
    they occur; an empty table makes no sequences."""
    made = stage(spark, pieces, "pieces")
    counts = {r[0]: r[1] for r in made.groupBy("length").count().collect()}
    plan, _ = plan_packing(counts, capacity)
    rows = sum(counts.values())
    at = np.array(sorted(plan), dtype=np.int64).reshape(-1, 5)
    keys = [(int(a), int(b)) for a, b in at[:, :2]]
    ranked = rank_in_group(made.withColumn("_hash", F.xxhash64(F.lit(7), "doc_id", "piece", "ids_crc32")), ["length"], "_hash", max(1, -(-rows // 200_000)), "_rank")
    shared = spark.sparkContext.broadcast((keys, at))

    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import LongType, StructField, StructType

    full = StructType([*pieces.schema.fields, StructField("sequence_id", LongType()), StructField("offset", LongType())])
    arrow = to_arrow_schema(full)
    size = len(pieces.columns)

    def run(batches):
        keys, at = shared.value
        lengths, firsts = at[:, 0], at[:, 1]
        low = {int(n): i for i, n in reversed(list(enumerate(lengths)))}
        high = {int(n): i + 1 for i, n in enumerate(lengths)}
        for b in batches:
            length = b.column(size).to_numpy()
            rank = b.column(size + 1).to_numpy()
            row = np.empty(len(length), dtype=np.int64)
            for n in np.unique(length):
                mask = length == n
                lo, hi = low[int(n)], high[int(n)]
                row[mask] = lo + np.searchsorted(firsts[lo:hi], rank[mask], side="right") - 1
            seq = at[row, 3] + rank - at[row, 1] if len(row) else row
            off = at[row, 4] if len(row) else row
            yield pa.RecordBatch.from_arrays([*b.columns[:size], pa.array(seq, pa.int64()), pa.array(off, pa.int64())], schema=arrow)

    return ranked.select(*pieces.columns, F.col("length").alias("_length"), "_rank").mapInArrow(run, full)


def number_by(packed: DataFrame, order: str) -> DataFrame:
    """``packed`` with sequences numbered by ``order`` (a row's place from 0) of their first piece, and
    without that column: whoever reads sequences by number meets first pieces in that order. Numbers are
    the place times 2^20 plus the piece, so a document may have 2^20 pieces, and leave gaps."""
    key = F.shiftleft(F.col(order), 20) + F.col("piece")
    heads = packed.where("offset = 0").select(F.col("sequence_id").alias("_old"), key.alias("_new"))
    rest = [c for c in packed.columns if c not in (order, "sequence_id", "offset")]
    return packed.join(heads, F.col("sequence_id") == F.col("_old")).select(*rest, F.col("_new").alias("sequence_id"), "offset")
