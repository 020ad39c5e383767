"""Operator 1: near-duplicate classes by MinHash with tensored banding.

Two small collections of part keys (each part: a few minhashes) are combined, every part of the
first with every part of the second, into parts**2 table keys from 2 * parts * width minhashes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from featshard.llm.common import stage

_M1, _M2, _M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xBF58476D1CE4E5B9))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M3
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, width: int = 3) -> np.ndarray:
    """Sorted 64-bit hashes of a text's distinct shingles of ``width`` words (A-Z lower-cased, words
    cut at ASCII white space); with fewer words the whole sequence as one; without words none."""
    import xxhash

    if not text:
        return np.empty(0, np.uint64)
    words = text.encode("utf-8", "surrogatepass").lower().split()
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))
    if not len(h):
        return h
    n = min(width, len(h))
    s = np.full(len(h) - n + 1, n, dtype=np.uint64)
    for k in range(n):
        s = _mix(s * _M1 + h[k : len(h) - n + 1 + k] * _M2 + np.uint64(k))
    return np.unique(s)


def minhashes(shingles: np.ndarray, count: int) -> np.ndarray:
    """``count`` 31-bit minhashes: minima of an odd multiple of the shingle hashes."""
    multipliers = _mix(np.arange(1, count + 1, dtype=np.uint64) * _M1) | np.uint64(1)
    out = np.empty(count, dtype=np.int32)
    for i, m in enumerate(multipliers):
        out[i] = np.int32((shingles * m).min() >> np.uint64(33))
    return out


def part_keys(sig: np.ndarray, parts: int, width: int) -> np.ndarray:
    """The two collections' part keys, shape (rows, 2, parts)."""
    x = sig.reshape(len(sig), 2, parts, width).astype(np.uint64)
    key = np.zeros(x.shape[:3], dtype=np.uint64)
    for k in range(width):
        key = _mix(key * _M1 + x[..., k] + np.uint64(k + 1))
    return key


def tensored_keys(sig: np.ndarray, parts: int, width: int) -> np.ndarray:
    """All table keys, shape (rows, parts**2); the table number is mixed into its keys."""
    p = part_keys(sig, parts, width)
    key = p[:, 0, :, None] * _M2 + p[:, 1, None, :]
    number = np.arange(parts * parts, dtype=np.uint64).reshape(1, parts, parts)
    return _mix(key + number * _M1).reshape(len(sig), parts * parts).view(np.int64)


def sketch(docs: DataFrame, text: str, shingle: int, count: int) -> DataFrame:
    """doc_id, n_shingles, set_a, set_b (two hashes of the whole set), sig."""
    import xxhash

    full = StructType.fromDDL("doc_id long, n_shingles long, set_a long, set_b long, sig array<int>")
    arrow = to_arrow_schema(full)

    def run(batches):
        for b in (whole.slice(i, 1000) for whole in batches for i in range(0, len(whole), 1000)):
            n, sa, sb, sig = [], [], [], []
            for t in b.column(1):
                s = shingle_set(t.as_py(), shingle)
                n.append(len(s))
                raw = s.tobytes()
                sa.append(xxhash.xxh3_64_intdigest(raw, 1) - 2**63)
                sb.append(xxhash.xxh3_64_intdigest(raw, 2) - 2**63)
                sig.append(minhashes(s, count) if len(s) else None)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, f.type) for x, f in zip((n, sa, sb, sig), list(arrow)[1:]))], schema=arrow)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, full)


def bucket_rows(reps: DataFrame, parts: int, width: int) -> DataFrame:
    """(key, table, id) of every representative in every table."""
    full = StructType.fromDDL("key long, tab short, id long")
    arrow = to_arrow_schema(full)

    def run(batches):
        for b in batches:
            for i in range(0, len(b), 2000):
                c = b.slice(i, 2000)
                sig = c.column(1).flatten().to_numpy().reshape(len(c), -1)
                keys = tensored_keys(sig, parts, width)
                ids = c.column(0).to_numpy()
                tables = keys.shape[1]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(keys.ravel()), pa.array(np.tile(np.arange(tables, dtype=np.int16), len(c))), pa.array(np.repeat(ids, tables))], schema=arrow
                )

    return reps.select("id", "sig").mapInArrow(run, full)


_BITMAP_BITS = 1 << 22


def _shingles_of(docs: DataFrame, text: str, ids: DataFrame, shingle: int) -> DataFrame:
    """(sid, shingles) of the texts whose doc_id is among ``ids``. A bitmap of fixed size (512 KB)
    of hashed ids goes to the scan, so that other texts are neither cut into shingles nor shuffled."""
    at = F.pmod(F.xxhash64("sid"), F.lit(_BITMAP_BITS))
    words = (
        ids.select(at.alias("at")).selectExpr("cast(shiftright(at, 5) as int) as w", "shiftleft(1L, cast(at % 32 as int)) as bit")
        .groupBy("w")
        .agg(F.bit_or("bit").alias("bits"))
        .collect()
    )
    bitmap = np.zeros(_BITMAP_BITS // 32, dtype=np.int64)
    for w, bits in words:
        bitmap[w] = bits
    shared = docs.sparkSession.sparkContext.broadcast(bitmap)
    full = StructType.fromDDL("sid long, shingles array<long>")
    arrow = to_arrow_schema(full)

    def run(batches):
        bitmap = shared.value
        for b in batches:
            at = b.column(2).to_numpy()
            keep = np.flatnonzero((bitmap[at >> 5] >> (at & 31)) & 1)
            for i in range(0, len(keep), 500):
                c = b.take(pa.array(keep[i : i + 500]))
                sets = [shingle_set(t, shingle).view(np.int64) for t in c.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([c.column(0), pa.array(sets, arrow.field(1).type)], schema=arrow)

    slim = docs.select(F.col("doc_id").cast("long").alias("sid"), F.col(text).alias("text")).where("sid is not null")
    made = slim.select("sid", "text", at.alias("at")).mapInArrow(run, full)
    return made.join(ids, "sid", "left_semi").dropDuplicates(["sid"])


def _confirmed(docs: DataFrame, text: str, pairs: DataFrame, shingle: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets meet 100 * intersection >= percent * union."""
    ids = pairs.select(F.col("a").alias("sid")).distinct().union(pairs.select(F.col("b").alias("sid")).distinct()).distinct()
    sets = stage(docs.sparkSession, _shingles_of(docs, text, ids, shingle), "sets")
    both = pairs.join(sets.select(F.col("sid").alias("b"), F.col("shingles").alias("sb")), "b").join(sets.select(F.col("sid").alias("a"), F.col("shingles").alias("sa")), "a")
    met = F.size(F.array_intersect("sa", "sb"))
    return both.where(F.lit(100) * met >= F.lit(percent) * (F.size("sa") + F.size("sb") - met)).select("a", "b")


def components(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """(node, label): the smallest node reachable, for every node of ``edges`` (a, b).

    Every node points to its least neighbour (or itself), pointers are followed four steps, and the
    edges are drawn anew between the nodes pointed to, until none is left. The smallest node of a
    component always points to itself, so it is what remains. A round is written to the shared folder;
    edges shrink from round to round."""
    left = stage(spark, edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct(), "edges")
    labels = None
    while True:
        ends = left.select(F.col("b").alias("node"), F.col("a").alias("to")).union(left.select("a", "a"))
        to = ends.groupBy("node").agg(F.min("to").alias("to"))
        for _ in range(2):
            hop = to.select(F.col("node").alias("via"), F.col("to").alias("far"))
            to = stage(spark, to.join(hop, to["to"] == hop["via"]).select("node", F.col("far").alias("to")), "hops")
        if labels is None:
            labels = to.select("node", F.col("to").alias("label"))
        else:
            step = to.withColumnRenamed("node", "from")
            labels = stage(spark, labels.join(step, labels.label == step["from"], "left").select("node", F.coalesce("to", "label").alias("label")), "labels")
        x, y = to.select(F.col("node").alias("a"), F.col("to").alias("x")), to.select(F.col("node").alias("b"), F.col("to").alias("y"))
        moved = left.join(x, "a").join(y, "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
        left = stage(spark, moved, "edges")
        if not left.limit(1).count():
            return labels


def _mixed(known: DataFrame) -> DataFrame:
    """The rows (cluster, node, label) of clusters with several labels, with the cluster's most frequent
    label, its size and how many of its rows have another label."""
    sizes = known.groupBy("cluster", "label").agg(F.count(F.lit(1)).alias("n"))
    most = sizes.groupBy("cluster").agg(F.max(F.struct("n", "label")).alias("most"), F.sum("n").alias("all"))
    main = most.where("most.n < all").select("cluster", F.col("most.label").alias("main"), "all", (F.col("all") - F.col("most.n")).alias("rest"))
    return known.join(main, "cluster")


def _block_pairs(held: DataFrame, value: str, block: int) -> DataFrame:
    """The rows of ``_mixed`` with a column ``value``, dealt so that each row outside the main label meets
    every row of its cluster in one (cluster, p, q), of about ``block`` rows on either side."""
    cut = lambda c: F.ceil(F.col(c) / F.lit(float(block))).cast("int")
    left_of, right_of = F.pmod(F.hash("node"), cut("rest")), F.pmod(F.hash("node", F.lit(1)), cut("all"))
    to = lambda c: F.explode(F.sequence(F.lit(0), cut(c) - 1))
    cols = ["node", "label", (F.col("label") == F.col("main")).alias("main"), value]
    left = held.where("label <> main").select("cluster", left_of.alias("p"), to("all").alias("q"), F.lit(True).alias("left"), *cols)
    right = held.select("cluster", to("rest").alias("p"), right_of.alias("q"), F.lit(False).alias("left"), *cols)
    return left.unionByName(right).repartition("cluster", "p", "q").sortWithinPartitions("cluster", "p", "q")


def _compared(dealt: DataFrame, compare) -> DataFrame:
    """(a, b) that ``compare`` finds in each (cluster, p, q) of ``_block_pairs``, given as rows with the
    last column as an array."""
    full = StructType.fromDDL("a long, b long")
    arrow = to_arrow_schema(full)

    def table(out):
        a, b = zip(*out) if out else ((), ())
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], schema=arrow)

    def run(batches):
        group, at = [], None
        for b in batches:
            head = [b.column(i).to_pylist() for i in range(7)]
            for i, key in enumerate(zip(*head[:3])):
                if key != at and group:
                    yield table(compare(group))
                    group = []
                at = key
                group.append((*(h[i] for h in head), b.column(7)[i].values.to_numpy()))
        if group:
            yield table(compare(group))

    return dealt.mapInArrow(run, full)


def _sides(group):
    """Left and right rows of a group, and all its rows' nodes, labels, main marks and values."""
    side, node, label, in_main, values = ([x[i] for x in group] for i in range(3, 8))
    side = np.array(side)
    return np.flatnonzero(side), np.flatnonzero(~side), np.array(node), np.array(label), np.array(in_main), values


def _bucket_links(spark: SparkSession, buckets: DataFrame, clusters: DataFrame, reps: DataFrame, least_equal: int, block: int) -> DataFrame:
    """Candidates (a, b) that join all clusters (node, cluster) in which members of one bucket agree in
    ``least_equal`` minhashes.

    Every two members of a bucket from different clusters are compared on signatures, in pairs of blocks. A
    pair of blocks gives only as many candidates as join its clusters. Buckets of up to three members have
    had all pairs compared with a head; of buckets with the same members one is enough."""
    h = F.xxhash64(F.lit(13), "id")
    same = buckets.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(h).alias("x"), F.sum(h.cast("decimal(38,0)")).alias("s")).where("n > 3")
    one = same.groupBy("n", "x", "s").agg(F.min("key").alias("key")).select("key")
    held = buckets.join(one, "key").join(clusters, F.col("id") == F.col("node"), "left")
    known = held.select(F.col("key").alias("cluster"), F.col("id").alias("node"), F.coalesce(F.col("cluster"), F.col("id")).alias("label"))
    rows = stage(spark, _mixed(known), "unsettled")
    dealt = _block_pairs(rows.join(reps.select(F.col("id").alias("node"), "sig"), "node"), "sig", block)

    def compare(group):
        left, right, node, label, in_main, sig = _sides(group)
        if not len(left) or not len(right):
            return []
        sig, parent, out = np.stack(sig), {int(x): int(x) for x in label}, []

        def root(x):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for x in left:
            near = right[(label[right] != label[x]) & (in_main[right] | (node[right] < node[x]))]
            near = near[(sig[near] == sig[x]).sum(axis=1) >= least_equal]
            for y in near[np.unique(label[near], return_index=True)[1]]:
                a, b = root(int(label[x])), root(int(label[y]))
                if a != b:
                    parent[a] = b
                    out.append((int(min(node[x], node[y])), int(max(node[x], node[y]))))
        return out

    return _compared(dealt, compare).distinct()


def _cluster_links(docs: DataFrame, text: str, clusters: DataFrame, labels: DataFrame, shingle: int, percent: int, count: int, least_equal: int, block: int) -> DataFrame:
    """Links (a, b) between members of one cluster (node, cluster) that have different labels (node, label).

    Members outside the cluster's most frequent label are compared with all members of other labels,
    on full sets, in pairs of blocks of about ``block`` members, so that no task holds a cluster. For each
    member and label one link is enough: a label is connected already."""
    known = clusters.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    rows = stage(docs.sparkSession, _mixed(known), "mixed")
    sets = _shingles_of(docs, text, rows.select(F.col("node").alias("sid")), shingle)
    dealt = _block_pairs(rows.join(sets, rows.node == sets.sid).drop("sid"), "shingles", block)

    def compare(group):
        left, right, node, label, in_main, sets = _sides(group)
        if not len(left) or not len(right):
            return []
        sets = [x.view(np.uint64) for x in sets]
        sig = np.stack([minhashes(x, count) for x in sets])
        size = np.array([len(x) for x in sets])
        out = []
        for x in left:
            near = right[(label[right] != label[x]) & (in_main[right] | (node[right] < node[x]))]
            near = near[100 * np.minimum(size[near], size[x]) >= percent * np.maximum(size[near], size[x])]
            equal = (sig[near] == sig[x]).sum(axis=1)
            order = np.argsort(-equal, kind="stable")
            met: set[int] = set()
            for y in near[order[equal[order] >= least_equal]]:
                if label[y] in met:
                    continue
                a, b = (sets[x], sets[y]) if size[x] <= size[y] else (sets[y], sets[x])
                at = np.minimum(np.searchsorted(b, a), len(b) - 1)
                both = int((b[at] == a).sum())
                if 100 * both >= percent * (size[x] + size[y] - both):
                    met.add(label[y])
                    out.append((int(node[y]), int(node[x])))
        return out

    return _compared(dealt, compare)


#: At most so many classes of equal sets are broadcast.
_LARGE_CLASSES = 4096


def _of_sets(rows: DataFrame, classes: DataFrame, value: str) -> DataFrame:
    """(doc_id, value): each row (doc_id, set_a, set_b) with its class's value. Classes (set_a, set_b, n,
    value) of more than one row in _LARGE_CLASSES, which are at most so many, are broadcast; rows of all others are
    joined by shuffle, where no key has more rows than that."""
    total = classes.agg(F.sum("n")).first()[0] or 0
    keys = ["set_a", "set_b"]
    is_large = F.col("n") * _LARGE_CLASSES > F.lit(total)
    large = classes.where(is_large & (F.col("n") > 1)).select(*keys, F.col(value).alias("_of"))
    met = rows.join(F.broadcast(large), keys, "left")
    small = classes.where(~is_large | (F.col("n") <= 1)).select(*keys, value)
    rest = met.where("_of is null").drop("_of").join(small, keys).select("doc_id", value)
    return met.where("_of is not null").select("doc_id", F.col("_of").alias(value)).unionByName(rest)


#: A bit mask for each round: ids are taken in the order of id xor mask.
_ORDERS = (0, -1)


def _stars(buckets: DataFrame, mask: int) -> DataFrame:
    """(a, b), a < b: every member of a bucket with the bucket's head, its first member."""
    flip = F.lit(mask).cast("bigint")
    heads = buckets.groupBy("key").agg(F.min(F.col("id").bitwiseXOR(flip)).alias("x")).select("key", F.col("x").bitwiseXOR(flip).alias("head"))
    met = buckets.join(heads, "key").where("id <> head")
    return met.select(F.least("head", "id").alias("a"), F.greatest("head", "id").alias("b")).distinct()


def near_duplicates(
    spark: SparkSession, docs: DataFrame, text: str = "text", shingle: int = 3, percent: int = 85, parts: int = 8, width: int = 3, block: int = 256
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every document.

    1. Documents with equal shingle sets form classes; only the smallest id of a class goes on.
    2. Every representative is put into parts**2 tables; in each bucket all members are candidates
       of the bucket's head, its smallest id.
    3. Candidates that agree in at least 60 % of the minhashes are confirmed on their full shingle sets,
       and the links' components found. Buckets that still hold different components get their largest
       id as head in a second round.
    4. Candidates, confirmed or not, form clusters. Members of one bucket in different clusters are
       compared with each other on signatures, and those that agree in 60 % join their clusters.
    5. Members of a cluster that are still in different components are compared with each other on
       full sets, in pairs of blocks, and the components found again. Two members of a bucket that are
       not compared on full sets lie within one component or agree in less than 60 % of the minhashes.

    Documents without words: n_shingles 0, alone. Null doc_id: alone, component null, kept.
    Repeated doc_ids: rows with one id are in one component; of different texts under one id one
    stands for it in links. Empty table: no rows. At a similarity of 0.85 a pair misses all tables with
    probability 0.001, at 0.9 with 6e-5."""
    count = 2 * parts * width
    least_equal = (count * 6 + 9) // 10
    made = stage(spark, sketch(docs, text, shingle, count), "sketches")
    alive = made.where("n_shingles > 0 and doc_id is not null")
    classes = stage(spark, alive.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("n")), "classes")
    is_rep = (F.col("doc_id") == F.col("rep")) & (F.col("set_a") == F.col("sa")) & (F.col("set_b") == F.col("sb"))
    firsts = classes.select(F.col("set_a").alias("sa"), F.col("set_b").alias("sb"), "rep")
    reps = alive.join(firsts, is_rep).select(F.col("rep").alias("id"), "sig").dropDuplicates(["id"])
    reps = stage(spark, reps, "reps")
    rows = bucket_rows(reps, parts, width)
    shared = rows.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).where("lo <> hi").select("key")
    buckets = stage(spark, rows.join(shared, "key"), "buckets")
    sa, sb = (reps.select(F.col("id").alias(x), F.col("sig").alias(f"sig_{x}")) for x in "ab")
    equal = F.size(F.filter(F.zip_with("sig_a", "sig_b", lambda x, y: x == y), lambda s: s))
    likely = links = labels = None
    for mask in _ORDERS:
        stars = _stars(buckets, mask)
        if likely is not None:
            stars = stars.join(likely, ["a", "b"], "left_anti")
        new = stage(spark, stars.join(sb, "b").join(sa, "a").where(equal >= least_equal).select("a", "b"), "likely")
        likely = new if likely is None else likely.unionByName(new)
        more = stage(spark, _confirmed(docs, text, new, shingle, percent), "links")
        links = more if links is None else links.unionByName(more)
        labels = components(spark, links)
        known = buckets.join(labels, buckets.id == labels.node, "left").select("key", "tab", "id", F.coalesce("label", "id").alias("label"))
        mixed = known.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select("key")
        buckets = stage(spark, buckets.join(mixed, "key"), "buckets")
    clusters = components(spark, likely).withColumnRenamed("label", "cluster")
    more = stage(spark, _bucket_links(spark, buckets, clusters, reps, least_equal, block), "likely")
    if more.limit(1).count():
        clusters = components(spark, likely.unionByName(more)).withColumnRenamed("label", "cluster")
    last = stage(spark, _cluster_links(docs, text, clusters, labels, shingle, percent, count, least_equal, block), "links")
    same_id = _of_sets(alive.select("doc_id", "set_a", "set_b"), classes, "rep").groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).where("a <> b").select("a", "b")
    last = stage(spark, last.unionByName(same_id), "links")
    if last.limit(1).count():
        labels = components(spark, links.unionByName(last))
    classes = classes.join(labels, classes.rep == labels.node, "left").select("set_a", "set_b", "n", F.coalesce("label", "rep").alias("component_id"))
    found = _of_sets(alive.select("doc_id", "set_a", "set_b"), stage(spark, classes, "classes"), "component_id")
    found = found.groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    out = made.select("doc_id", "n_shingles").join(found, "doc_id", "left")
    component = F.coalesce("component_id", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
