"""Streams over events: files are read with availableNow and the sink's rows are returned."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from featshard.session import ensure_checkpoint_dir
from featshard.sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def op(sql: str | None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream; ts as TIMESTAMP, which watermarks need."""
    files = spark.readStream.schema(EVENTS).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parq*")
    return files.withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()))


def finished(spark: SparkSession, stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs the stream to its end into Parquet files (append) or a memory table (other modes)."""
    base = f"{ensure_checkpoint_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        run = stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{base}/state").option("path", f"{base}/out").trigger(availableNow=True).start()
        run.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    name = f"t{uuid.uuid4().hex}"
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _epoch(c):
    return F.floor(F.unix_micros(c) / 1_000_000).cast("bigint")


_HOURS = "CAST(floor(epoch(ts)) AS BIGINT)"


@op(f"SELECT {_HOURS} // 86400 * 86400 AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(s, d):
    w = event_stream(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return finished(s, w, "complete").select(_epoch(F.col("window.start")).alias("start"), "event_type", "n")


@op(f"SELECT ({_HOURS} // 43200 - k) * 43200 AS start, count(*) AS n FROM events CROSS JOIN range(2) r(k) GROUP BY ALL")
def stream_sliding(s, d):
    w = event_stream(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count(F.lit(1)).alias("n"))
    return finished(s, w, "complete").select(_epoch(F.col("window.start")).alias("start"), "n")


@op("""SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, g, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
    SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY ALL) GROUP BY user_id""")
def stream_session(s, d):
    w = event_stream(s, d).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return finished(s, w, "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))


@op("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(s, d):
    return finished(s, event_stream(s, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]))


@op("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(s, d):
    return finished(s, event_stream(s, d).join(table(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@op(None)
def stream_online_lr(s, d):
    """Online logistic regression: each micro-batch is one step of the statistic and update interface."""
    import numpy as np

    state = {"w": np.zeros(3), "t": 0}
    x = [F.lit(1.0), F.log1p("value"), (F.hour("ts") / 24.0)]
    y = F.when(F.col("event_type") == "purchase", 1.0).otherwise(-1.0)

    def step(batch: DataFrame, _: int) -> None:
        w = state["w"]
        margin = sum((e * float(v) for e, v in zip(x, w)), F.lit(0.0))
        k = -y / (F.lit(1.0) + F.exp(y * margin))
        g = batch.agg(*[F.avg(k * e).alias(f"g{i}") for i, e in enumerate(x)]).first()
        if g[0] is not None:
            state["t"] += 1
            state["w"] = w - 0.5 / state["t"] ** 0.5 * np.array(g)

    base = f"{ensure_checkpoint_dir(s).rstrip('/')}/stream-{uuid.uuid4().hex}"
    event_stream(s, d).writeStream.foreachBatch(step).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
    return s.createDataFrame([(i, float(v)) for i, v in enumerate(state["w"])], "feature_id int, w0 double")


@op("SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY user_id")
def stream_user_state(s, d):
    """Running count and sum of each user in state of its own, one row per user and micro-batch."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def run(key, frames, state):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    kept = event_stream(s, d).select("user_id", "value").groupBy("user_id").applyInPandasWithState(run, "user_id bigint, n bigint, total double", "n bigint, total double", "update", GroupStateTimeout.NoTimeout)
    rows = finished(s, kept, "update")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max_by("total", "n"), 4).alias("total"))
