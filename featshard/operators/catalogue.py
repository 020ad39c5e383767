"""The relational operators around training, one query each, with SQL for DuckDB."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from featshard.functions.portable import hash32, hash32_duck, softplus
from featshard.session import ensure_checkpoint_dir
from featshard.sources import formats
from featshard.sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def op(sql: str | None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


c, lit = F.col, F.lit


def r6(x):
    return F.round(x, 6) + lit(0.0)


# scans, projections, filters -------------------------------------------------


@op("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def scan_project(s, d):
    return table(s, d, "lineitem").where((c("l_quantity") > 45) & (c("l_returnflag") == "R")).select("l_orderkey", "l_quantity")


@op("SELECT o_orderkey, CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE -1 END AS y FROM orders WHERE o_totalprice BETWEEN 10000 AND 200000 AND o_orderpriority LIKE '%-%' AND o_orderstatus IS NOT NULL")
def filter_label_rule(s, d):
    t = table(s, d, "orders").where(c("o_totalprice").between(10000, 200000) & c("o_orderpriority").like("%-%") & c("o_orderstatus").isNotNull())
    return t.select("o_orderkey", F.when(c("o_orderpriority").isin("1-URGENT", "2-HIGH"), 1).otherwise(-1).alias("y"))


@op("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) + 0e0 AS net, round(l_quantity / 50, 6) + 0e0 AS q FROM lineitem")
def project_features(s, d):
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", (F.round(c("l_extendedprice") * (1 - c("l_discount")), 4) + lit(0.0)).alias("net"), r6(c("l_quantity") / 50).alias("q"))


# joins ------------------------------------------------------------------------


@op("SELECT n_name, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_star(s, d):
    t = table(s, d, "lineitem").join(table(s, d, "orders"), c("l_orderkey") == c("o_orderkey")).join(table(s, d, "customer"), c("o_custkey") == c("c_custkey"))
    return t.join(table(s, d, "nation"), c("c_nationkey") == c("n_nationkey")).groupBy("n_name").agg(F.count(lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@op("SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def join_left_labels(s, d):
    return table(s, d, "documents").select("doc_id").join(table(s, d, "labels"), "doc_id", "left")


@op("SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi_labelled(s, d):
    return table(s, d, "documents").select("doc_id", "lang").join(table(s, d, "labels"), "doc_id", "left_semi")


@op("SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti_unlabelled(s, d):
    return table(s, d, "documents").select("doc_id", "lang").join(table(s, d, "labels"), "doc_id", "left_anti")


_HINTED = "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


def _hinted(hint):
    def run(s, d):
        orders = table(s, d, "orders").select("o_orderkey", "o_orderpriority")
        t = table(s, d, "lineitem").select("l_orderkey").join(orders.hint(hint), c("l_orderkey") == c("o_orderkey"))
        return t.groupBy("o_orderpriority").agg(F.count(lit(1)).alias("n"))

    return run


for _name, _hint in (("join_broadcast", "broadcast"), ("join_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    QUERIES[_name], SQL[_name] = _hinted(_hint), _HINTED

_EDGES = [(0, 0.0, 50.0), (1, 50.0, 200.0), (2, 200.0, 1000.0), (3, 1000.0, 1e12)]
_EDGES_SQL = " UNION ALL ".join(f"SELECT {i} AS bucket, {a!r}::DOUBLE AS lo, {b!r}::DOUBLE AS hi" for i, a, b in _EDGES)


@op(f"SELECT bucket, count(*) AS n FROM events JOIN ({_EDGES_SQL}) e ON value >= lo AND value < hi GROUP BY bucket")
def join_range_bucket(s, d):
    edges = s.createDataFrame(_EDGES, "bucket int, lo double, hi double")
    return table(s, d, "events").join(F.broadcast(edges), (c("value") >= c("lo")) & (c("value") < c("hi"))).groupBy("bucket").agg(F.count(lit(1)).alias("n"))


@op("SELECT event_id, (SELECT max_by(e.event_id, (e.ts, e.event_id)) FROM events e WHERE e.user_id = p.user_id AND e.event_type = 'error' AND (e.ts, e.event_id) < (p.ts, p.event_id)) AS last_error FROM events p WHERE event_type = 'purchase'")
def join_asof_events(s, d):
    """Latest earlier error of the same user: one window over both kinds, no quadratic join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    t = table(s, d, "events").where(c("event_type").isin("purchase", "error"))
    t = t.withColumn("last_error", F.last(F.when(c("event_type") == "error", c("event_id")), ignorenulls=True).over(w))
    return t.where("event_type = 'purchase'").select("event_id", "last_error")


@op("SELECT DISTINCT p.event_id FROM events p JOIN events e ON p.user_id = e.user_id WHERE p.event_type = 'purchase' AND e.event_type = 'error' AND e.ts <= p.ts AND e.ts >= p.ts - INTERVAL 1 HOUR")
def join_interval_events(s, d):
    """A purchase within an hour after an error of its user, by a range window instead of a join."""
    at = F.unix_micros(c("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-3_600_000_000, 0)
    t = table(s, d, "events").where(c("event_type").isin("purchase", "error")).withColumn("at", at)
    t = t.withColumn("errors", F.sum(F.when(c("event_type") == "error", 1).otherwise(0)).over(w))
    return t.where("event_type = 'purchase' and errors > 0").select("event_id")


@op("SELECT a.n_nationkey AS left_key, b.n_nationkey AS right_key, a.n_regionkey AS region FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_self_pairs(s, d):
    n = table(s, d, "nation")
    a, b = n.alias("a"), n.alias("b")
    return a.join(b, (c("a.n_regionkey") == c("b.n_regionkey")) & (c("a.n_nationkey") < c("b.n_nationkey"))).select(c("a.n_nationkey").alias("left_key"), c("b.n_nationkey").alias("right_key"), c("a.n_regionkey").alias("region"))


# aggregations --------------------------------------------------------------------


@op("SELECT p_brand, count(*) AS n, min(p_size) AS lo, max(p_size) AS hi, round(avg(p_retailprice), 4) AS mean FROM part GROUP BY p_brand")
def agg_feature_stats(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(F.count(lit(1)).alias("n"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"), F.round(F.avg("p_retailprice"), 4).alias("mean"))


@op("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
def agg_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@op(None)
def agg_approx_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


@op("SELECT event_type, round(var_samp(value), 4) AS variance, round(stddev_pop(value), 4) AS deviation, round(corr(value, event_id), 6) + 0e0 AS correlation FROM events GROUP BY event_type")
def agg_moments(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.round(F.var_samp("value"), 4).alias("variance"), F.round(F.stddev_pop("value"), 4).alias("deviation"), r6(F.corr("value", "event_id")).alias("correlation"))


@op("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY event_type")
def agg_median(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", lit(0.5)), 6).alias("median"), F.round(F.percentile("value", lit(0.9)), 6).alias("p90"))


_SETS = "SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY "


def _summed(g):
    return g.agg(F.count(lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@op(_SETS + "ROLLUP (o_orderstatus, o_orderpriority)")
def agg_rollup(s, d):
    return _summed(table(s, d, "orders").rollup("o_orderstatus", "o_orderpriority"))


@op(_SETS + "CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(s, d):
    return _summed(table(s, d, "orders").cube("o_orderstatus", "o_orderpriority"))


@op(_SETS + "GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(s, d):
    both = [[c("o_orderstatus")], [c("o_orderpriority")], []]
    return _summed(table(s, d, "orders").groupingSets(both, "o_orderstatus", "o_orderpriority"))


@op("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
def agg_pivot(s, d):
    return table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).agg(F.count(lit(1))).na.fill(0)


# windows -----------------------------------------------------------------------------


@op("SELECT c_custkey, rank() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS place, dense_rank() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS dense FROM customer")
def win_rank(s, d):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"))
    return table(s, d, "customer").select("c_custkey", F.rank().over(w).cast("bigint").alias("place"), F.dense_rank().over(w).cast("bigint").alias("dense"))


@op("SELECT c_custkey, ntile(10) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS decile FROM customer")
def win_ntile(s, d):
    return table(s, d, "customer").select("c_custkey", F.ntile(10).over(Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).cast("bigint").alias("decile"))


@op("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@op("SELECT block_id, n_rows, coalesce(sum(n_rows) OVER (ORDER BY block_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS first_row FROM (SELECT (doc_id % 16)::INT AS block_id, count(*) AS n_rows FROM documents GROUP BY 1)")
def win_running(s, d):
    m = table(s, d, "documents").groupBy((c("doc_id") % 16).cast("int").alias("block_id")).agg(F.count(lit(1)).alias("n_rows"))
    w = Window.orderBy("block_id").rowsBetween(Window.unboundedPreceding, -1)  # the manifest is small
    return m.select("block_id", "n_rows", F.coalesce(F.sum("n_rows").over(w), lit(0)).alias("first_row"))


@op("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS mean5 FROM events")
def win_moving_avg(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return table(s, d, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("mean5"))


@op("SELECT DISTINCT user_id, first_value(event_type) OVER w AS first_type, last_value(event_type) OVER w AS last_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(s, d):
    key = F.struct("ts", "event_id")
    return table(s, d, "events").groupBy("user_id").agg(F.min_by("event_type", key).alias("first_type"), F.max_by("event_type", key).alias("last_type"))


# sort, limit, top-k --------------------------------------------------------------------


@op("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")
def topk_weights(s, d):
    return table(s, d, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").limit(20)


@op("SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def topk_per_group(s, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(s, d, "part").withColumn("n", F.row_number().over(w)).where("n <= 3").select("p_brand", "p_partkey")


@op("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 50 OFFSET 10")
def sort_limit(s, d):
    return table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy("o_totalprice", "o_orderkey").offset(10).limit(50)


# set operations ---------------------------------------------------------------------------


def _keys(s, d, flag):
    return table(s, d, "lineitem").where(c("l_returnflag") == flag).select("l_partkey")


_A, _B = "SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'", "SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R'"


@op(f"{_A} UNION {_B}")
def set_union(s, d):
    return _keys(s, d, "A").union(_keys(s, d, "R")).distinct()


@op(f"{_A} INTERSECT {_B}")
def set_intersect(s, d):
    return _keys(s, d, "A").intersect(_keys(s, d, "R"))


@op(f"{_A} EXCEPT {_B}")
def set_except(s, d):
    return _keys(s, d, "A").subtract(_keys(s, d, "R"))


@op(f"{_A} UNION ALL {_B}")
def set_union_all(s, d):
    return _keys(s, d, "A").unionByName(_keys(s, d, "R"))


# text, dates, numbers -------------------------------------------------------------------------


def _tokens(x):
    return F.filter(F.split(F.lower(x), "[^a-z0-9]+"), lambda t: t != "")


_TOK = "unnest(list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda t: t <> ''))"


@op(f"SELECT token, {hash32_duck('token')} % 1024 AS bucket, count(*) AS n FROM (SELECT {_TOK} AS token FROM documents) GROUP BY token")
def str_tokens(s, d):
    t = table(s, d, "documents").select(F.explode(_tokens(c("text"))).alias("token")).groupBy("token").agg(F.count(lit(1)).alias("n"))
    return t.select("token", F.pmod(hash32(c("token")), lit(1024)).alias("bucket"), "n")


@op("SELECT pair, count(*) AS n FROM (SELECT unnest(list_transform(range(1, len(tok)), lambda i: tok[i] || ' ' || tok[i + 1])) AS pair FROM (SELECT list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda t: t <> '') AS tok FROM benchmark)) GROUP BY pair")
def str_bigrams(s, d):
    t = table(s, d, "benchmark").select("item_id", F.posexplode(_tokens(c("text"))).alias("i", "a"))
    t = t.withColumn("b", F.lead("a").over(Window.partitionBy("item_id").orderBy("i"))).where("b is not null")
    return t.groupBy(F.concat_ws(" ", "a", "b").alias("pair")).agg(F.count(lit(1)).alias("n"))


@op("SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages")
def str_url_host(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"))


@op("SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g'))::INT AS text_chars FROM pages")
def str_html_text(s, d):
    return table(s, d, "pages").select("page_id", F.char_length(F.regexp_replace("html", "<[^>]*>", "")).alias("text_chars"))


@op("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, dayofweek(o_orderdate)::INT + 1 AS dow, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start FROM orders")
def date_features(s, d):
    o = c("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.dayofweek(o).alias("dow"), F.datediff(o, F.to_date(lit("1992-01-01"))).alias("days"), F.date_format(F.trunc(o, "month"), "yyyy-MM-dd").alias("month_start"))


@op(f"SELECT event_id, round({softplus('(value - 50e0)')}, 6) + 0e0 AS z FROM events")
def math_softplus(s, d):
    return table(s, d, "events").select("event_id", F.expr(f"round({softplus('(value - 50e0)')}, 6) + 0e0").alias("z"))


@op("SELECT event_id, round(1e0 / (1e0 + exp(-(value - 50e0) / 10e0)), 6) AS z FROM events")
def math_sigmoid(s, d):
    return table(s, d, "events").select("event_id", F.expr("round(1e0 / (1e0 + exp(-(value - 50e0) / 10e0)), 6)").alias("z"))


@op("SELECT vec_id, round(exp(a - m) / (exp(a - m) + exp(b - m) + exp(c - m)), 6) AS p FROM (SELECT vec_id, a, b, c, greatest(a, b, c) AS m FROM (SELECT vec_id, embedding[1]::DOUBLE AS a, embedding[2]::DOUBLE AS b, embedding[3]::DOUBLE AS c FROM embeddings))")
def math_softmax(s, d):
    x = table(s, d, "embeddings").select("vec_id", *[F.get("embedding", lit(i)).cast("double").alias(n) for i, n in enumerate("abc")])
    x = x.withColumn("m", F.greatest("a", "b", "c"))
    e = [F.exp(c(n) - c("m")) for n in "abc"]
    return x.select("vec_id", F.round(e[0] / (e[0] + e[1] + e[2]), 6).alias("p"))


@op("SELECT c_custkey, round((c_acctbal - (SELECT avg(c_acctbal) FROM customer)) / (SELECT stddev_pop(c_acctbal) FROM customer), 6) + 0e0 AS z FROM customer")
def scale_zscore(s, d):
    t = table(s, d, "customer")
    m = t.agg(F.avg("c_acctbal").alias("mu"), F.stddev_pop("c_acctbal").alias("sd"))
    return t.crossJoin(F.broadcast(m)).select("c_custkey", r6((c("c_acctbal") - c("mu")) / c("sd")).alias("z"))


@op("SELECT p_partkey, round((p_retailprice - (SELECT min(p_retailprice) FROM part)) / (SELECT max(p_retailprice) - min(p_retailprice) FROM part), 6) + 0e0 AS z FROM part")
def scale_minmax(s, d):
    t = table(s, d, "part")
    m = t.agg(F.min("p_retailprice").alias("lo"), F.max("p_retailprice").alias("hi"))
    return t.crossJoin(F.broadcast(m)).select("p_partkey", r6((c("p_retailprice") - c("lo")) / (c("hi") - c("lo"))).alias("z"))


# arrays, maps, json -------------------------------------------------------------------------------


def _dot(a, b):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), lit(0.0), lambda s, x: s + x)


@op("SELECT vec_id, round(list_sum(list_transform(range(1, 65), lambda i: embedding[i]::DOUBLE * ((i % 3) - 1))), 6) + 0e0 AS dot FROM embeddings")
def arr_dot(s, d):
    w = F.transform(F.sequence(lit(1), lit(64)), lambda i: (i % 3) - 1)
    return table(s, d, "embeddings").select("vec_id", r6(_dot(c("embedding"), w)).alias("dot"))


@op("SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 6) AS norm FROM embeddings")
def arr_norm(s, d):
    return table(s, d, "embeddings").select("vec_id", F.round(F.sqrt(_dot(c("embedding"), c("embedding"))), 6).alias("norm"))


@op("SELECT vec_id, p::INT AS part_id, round(list_sum(list_transform(list_filter(range(64), lambda i: i % 4 = p), lambda i: embedding[i + 1]::DOUBLE)), 6) + 0e0 AS total FROM embeddings CROSS JOIN range(4) r(p)")
def arr_shard_slice(s, d):
    t = table(s, d, "embeddings").withColumn("part_id", F.explode(F.sequence(lit(0), lit(3))))
    own = F.filter("embedding", lambda x, i: i % 4 == c("part_id"))
    return t.select("vec_id", "part_id", r6(F.aggregate(own, lit(0.0), lambda a, x: a + x.cast("double"))).alias("total"))


@op("SELECT vec_id, i - 1 AS pos, round(embedding[i]::DOUBLE, 6) + 0e0 AS x FROM (SELECT *, unnest(range(1, 65)) AS i FROM embeddings)")
def arr_explode(s, d):
    return table(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("p", "x")).select("vec_id", c("p").cast("bigint").alias("pos"), r6(c("x").cast("double")).alias("x"))


@op("SELECT user_id, event_type AS k, count(*) AS v FROM events GROUP BY ALL")
def map_counts(s, d):
    t = table(s, d, "events").groupBy("user_id", "event_type").agg(F.count(lit(1)).alias("n"))
    m = t.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.explode("m").alias("k", "v"))


@op("SELECT event_id, (props->>'$.k')::INT AS k FROM events")
def json_props(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


# encoders ----------------------------------------------------------------------------------------


@op("SELECT o_orderkey, (o_orderstatus = 'F')::INT AS f, (o_orderstatus = 'O')::INT AS o, (o_orderstatus = 'P')::INT AS p FROM orders")
def enc_onehot(s, d):
    return table(s, d, "orders").select("o_orderkey", *[(c("o_orderstatus") == x).cast("int").alias(x.lower()) for x in "FOP"])


@op("SELECT p_brand, (row_number() OVER (ORDER BY count(*) DESC, p_brand) - 1)::INT AS idx FROM part GROUP BY p_brand")
def enc_index(s, d):
    t = table(s, d, "part").groupBy("p_brand").agg(F.count(lit(1)).alias("n"))
    return t.select("p_brand", (F.row_number().over(Window.orderBy(F.desc("n"), "p_brand")) - 1).alias("idx"))


@op("WITH q AS (SELECT quantile_cont(p_retailprice, [0.25, 0.5, 0.75]) AS e FROM part) SELECT p_partkey, ((p_retailprice > e[1])::INT + (p_retailprice > e[2])::INT + (p_retailprice > e[3])::INT) AS bucket FROM part CROSS JOIN q")
def enc_bucket(s, d):
    t = table(s, d, "part")
    q = t.agg(*[F.percentile("p_retailprice", lit(x)).alias(f"e{i}") for i, x in enumerate((0.25, 0.5, 0.75))])
    return t.crossJoin(F.broadcast(q)).select("p_partkey", sum(((c("p_retailprice") > c(f"e{i}")).cast("int") for i in range(3)), lit(0)).alias("bucket"))


_SIGN = "CASE WHEN (h // 1024) % 2 = 0 THEN 1 ELSE -1 END"


@op(f"SELECT doc_id, h % 1024 AS feature_id, sum({_SIGN})::BIGINT AS x FROM (SELECT doc_id, {hash32_duck('t')} AS h FROM (SELECT doc_id, {_TOK} AS t FROM documents)) GROUP BY ALL")
def enc_hashing(s, d):
    t = table(s, d, "documents").select("doc_id", F.explode(_tokens(c("text"))).alias("t")).withColumn("h", hash32(c("t")))
    sign = F.when(F.floor(c("h") / 1024) % 2 == 0, 1).otherwise(-1)
    return t.groupBy("doc_id", (c("h") % 1024).alias("feature_id")).agg(F.sum(sign).alias("x"))


@op(f"WITH t AS (SELECT item_id, t, count(*) AS tf FROM (SELECT item_id, {_TOK} AS t FROM benchmark) GROUP BY ALL), df AS (SELECT t, count(*) AS df FROM t GROUP BY t) SELECT item_id, t AS term, round(tf * ln((SELECT count(*) FROM benchmark)::DOUBLE / df), 6) + 0e0 AS w FROM t JOIN df USING (t)")
def enc_tfidf(s, d):
    b = table(s, d, "benchmark")
    tf = b.select("item_id", F.explode(_tokens(c("text"))).alias("term")).groupBy("item_id", "term").agg(F.count(lit(1)).alias("tf"))
    df = tf.groupBy("term").agg(F.count(lit(1)).alias("df"))
    n = b.agg(F.count(lit(1)).cast("double").alias("n"))
    return tf.join(df, "term").crossJoin(F.broadcast(n)).select("item_id", "term", r6(c("tf") * F.log(c("n") / c("df"))).alias("w"))


@op(f"SELECT l_returnflag || 'x' || l_linestatus AS crossed, {hash32_duck(chr(39) + 'cross=' + chr(39) + ' || l_returnflag || l_linestatus')} % 64 AS feature_id, count(*) AS n FROM lineitem GROUP BY ALL")
def enc_cross(s, d):
    t = table(s, d, "lineitem")
    key = F.pmod(hash32(F.concat(lit("cross="), c("l_returnflag"), c("l_linestatus"))), lit(64))
    return t.groupBy(F.concat(c("l_returnflag"), lit("x"), c("l_linestatus")).alias("crossed"), key.alias("feature_id")).agg(F.count(lit(1)).alias("n"))


# splits ---------------------------------------------------------------------------------------------

_DOCH = hash32_duck("doc_id::VARCHAR")


@op(f"SELECT doc_id, CASE WHEN {_DOCH} % 10 < 8 THEN 'train' ELSE 'test' END AS part FROM documents")
def split_hash(s, d):
    return table(s, d, "documents").select("doc_id", F.when(hash32(c("doc_id")) % 10 < 8, "train").otherwise("test").alias("part"))


@op(f"SELECT doc_id, ({_DOCH} % 5)::INT AS fold FROM documents")
def split_kfold(s, d):
    return table(s, d, "documents").select("doc_id", (hash32(c("doc_id")) % 5).cast("int").alias("fold"))


@op(f"SELECT doc_id, lang, CASE WHEN row_number() OVER (PARTITION BY lang ORDER BY {_DOCH}, doc_id) * 5 <= count(*) OVER (PARTITION BY lang) THEN 'test' ELSE 'train' END AS part FROM documents")
def split_stratified(s, d):
    w = Window.partitionBy("lang")
    t = table(s, d, "documents").select("doc_id", "lang")
    n = F.row_number().over(w.orderBy(hash32(c("doc_id")), "doc_id"))
    return t.select("doc_id", "lang", F.when(n * 5 <= F.count(lit(1)).over(w), "test").otherwise("train").alias("part"))


@op("SELECT lang, round((SELECT count(*) FROM documents)::DOUBLE / (4 * count(*)), 6) AS weight FROM documents GROUP BY lang")
def class_weights(s, d):
    t = table(s, d, "documents")
    n = t.agg(F.count(lit(1)).cast("double").alias("n"))
    return t.groupBy("lang").agg(F.count(lit(1)).alias("k")).crossJoin(F.broadcast(n)).select("lang", F.round(c("n") / (4 * c("k")), 6).alias("weight"))


# subqueries, SQL text ----------------------------------------------------------------------------------


def _sql(name: str, text: str, *tables: str):
    def run(s, d):
        for t in tables:
            table(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    QUERIES[name], SQL[name] = run, text


_sql("sub_scalar", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)", "customer")
_sql("sub_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')", "customer", "orders")
_sql("sub_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS customers FROM big GROUP BY n", "orders")
_STAT = "sum(l_quantity / 50e0 * 0.5e0 + l_discount * 2e0)"
_sql("sql_stats", f"SELECT l_orderkey, l_linenumber, round({_STAT}, 6) + 0e0 AS s0 FROM lineitem GROUP BY l_orderkey, l_linenumber", "lineitem")
_sql(
    "sql_gradient",
    "SELECT round(sum(k * l_quantity / 50e0), 4) + 0e0 AS g_quantity, round(sum(k * l_discount), 4) + 0e0 AS g_discount FROM (SELECT l_quantity, l_discount, -y / (1e0 + exp(y * (l_quantity / 100e0 + l_discount * 2e0))) AS k FROM (SELECT l_quantity, l_discount, CASE WHEN l_returnflag = 'R' THEN 1e0 ELSE -1e0 END AS y FROM lineitem) a) b",
    "lineitem",
)

# user functions -----------------------------------------------------------------------------------------


@op(SQL["arr_dot"])
def udf_dot(s, d):
    @F.pandas_udf("double")
    def dot(v: pd.Series) -> pd.Series:
        x = np.stack(v.to_numpy()).astype(float)
        return pd.Series(np.round(x @ (np.arange(1, 65) % 3 - 1), 6) + 0.0)

    return table(s, d, "embeddings").select("vec_id", dot("embedding").alias("dot"))


@op("SELECT label, i AS pos, round(sum(embedding[i + 1]::DOUBLE), 6) + 0e0 AS total FROM embeddings CROSS JOIN range(64) r(i) GROUP BY ALL")
def udaf_vector_sum(s, d):
    """Sums of vectors in partial blocks: groups are salted by partition before the final sum."""
    @F.pandas_udf("array<double>")
    def vector_sum(v: pd.Series) -> list:
        return np.stack(v.to_numpy()).astype(float).sum(0).tolist()

    part = table(s, d, "embeddings").groupBy("label", (c("vec_id") % 8).alias("salt")).agg(vector_sum("embedding").alias("v"))
    return part.select("label", F.posexplode("v").alias("p", "x")).groupBy("label", c("p").cast("bigint").alias("pos")).agg(r6(F.sum("x")).alias("total"))


@op("SELECT vec_id, k::INT AS slot, round(embedding[k * 16 + 1]::DOUBLE, 6) + 0e0 AS x FROM embeddings CROSS JOIN range(4) r(k)")
def udtf_csr_rows(s, d):
    @F.udtf(returnType="vec_id: bigint, slot: int, x: double")
    class Rows:
        def eval(self, vec_id: int, values: list):
            for k in range(4):
                yield vec_id, k, round(float(values[k * 16]), 6) + 0.0

    s.udtf.register("csr_rows", Rows)
    table(s, d, "embeddings").createOrReplaceTempView("embeddings")
    return s.sql("SELECT r.vec_id, r.slot, r.x FROM embeddings, LATERAL csr_rows(vec_id, embedding) r")


# sources and sinks ---------------------------------------------------------------------------------------


def _folder(s, name):
    import uuid

    return f"{ensure_checkpoint_dir(s).rstrip('/')}/{name}-{uuid.uuid4().hex}"


@op("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def src_csv_roundtrip(s, d):
    t, p = table(s, d, "nation"), _folder(s, "csv")
    t.write.option("header", True).csv(p)
    return s.read.schema(t.schema).option("header", True).csv(p)


@op("SELECT event_id, user_id, event_type, value FROM events")
def src_json_roundtrip(s, d):
    t, p = table(s, d, "events").select("event_id", "user_id", "event_type", "value"), _folder(s, "json")
    t.write.json(p)
    return s.read.schema(t.schema).json(p)


@op("SELECT p_partkey, p_size, p_retailprice FROM part")
def src_orc_roundtrip(s, d):
    t, p = table(s, d, "part").select("p_partkey", "p_size", "p_retailprice"), _folder(s, "orc")
    t.write.orc(p)
    return s.read.schema(t.schema).orc(p)


@op("SELECT label::DOUBLE AS y, count(*) AS n FROM embeddings CROSS JOIN range(64) r(i) WHERE embedding[i + 1] <> 0 GROUP BY label")
def src_libsvm_roundtrip(s, d):
    p = _folder(s, "libsvm")
    rows = table(s, d, "embeddings").select(c("label").cast("double").alias("y"), F.transform("embedding", lambda x, i: F.struct(i.cast("bigint").alias("feature_id"), x.cast("double").alias("x"))).alias("feats"))
    formats.write_libsvm(rows, p)
    back = formats.read_libsvm(s, p)
    return back.select("y", F.explode("feats").alias("f")).where("f.x <> 0").groupBy("y").agg(F.count(lit(1)).alias("n"))


@op("SELECT p_partkey AS feature_id, round(p_retailprice / 1000, 6) AS w0 FROM part")
def sink_model_roundtrip(s, d):
    p = _folder(s, "model")
    m = table(s, d, "part").select((c("p_partkey") % 4).cast("int").alias("part_id"), c("p_partkey").alias("feature_id"), F.round(c("p_retailprice") / 1000, 6).alias("w0"))
    formats.save_model(m, p)
    return formats.load_model(s, p, 1).select("feature_id", "w0")


def registry():
    from featshard.streaming import queries as streams

    return QUERIES | streams.QUERIES, SQL | streams.SQL
