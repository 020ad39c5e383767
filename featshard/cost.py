"""Analytic and measured costs, in numbers held or sent."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from featshard.sources.fixtures import Fixture

#: (workers, batch, width m, non-zeros per row, statistics per point)
CASES = ((4, 1000, 65536, 250, 1), (8, 1000, 1000000, 15, 1), (4, 100, 1024, 250, 1), (4, 1000, 1024, 9, 1), (8, 1000, 54686452, 11, 11), (8, 1000, 54686452, 11, 51))
_RHO = "(1e0 - nnz / m)"
#: Formulas over k, b, m, nnz, q, n (rows); rho is the share of zeros.
FORMULAS = {
    "m1": f"m * (1e0 - pow({_RHO}, b / k))",
    "m2": f"m * (1e0 - pow({_RHO}, b))",
    "data": "n + n * nnz",
}
COLUMNS = {
    "row_master_memory": "m * q + m2 * q",
    "row_worker_memory": "data / k + 2e0 * m1 * q",
    "col_master_memory": "b * q",
    "col_worker_memory": "data / k + 2e0 * b * q + m * q / k",
    "row_master_traffic": "2e0 * k * m1 * q",
    "row_worker_traffic": "2e0 * m1 * q",
    "dense_worker_traffic": "2e0 * m * q",
    "col_master_traffic": "2e0 * k * b * q",
    "col_worker_traffic": "2e0 * b * q",
}


def table_sql(rows: int = 1_000_000) -> str:
    """SQL that both engines run."""
    values = " UNION ALL ".join(f"SELECT {k}e0 AS k, {b}e0 AS b, {m}e0 AS m, {z}e0 AS nnz, {q}e0 AS q, {rows}e0 AS n" for k, b, m, z, q in CASES)
    inner = ", ".join(f"{e} AS {c}" for c, e in FORMULAS.items())
    outer = ", ".join(f"round({e}, 2) AS {c}" for c, e in COLUMNS.items())
    return f"SELECT k, b, m, nnz, q, {outer} FROM (SELECT *, {inner} FROM ({values}) v) w"


def crossover_sql() -> str:
    """For a grid of widths and batches: which scheme sends less per worker."""
    widths, batches = " UNION ALL ".join(f"SELECT {10 ** i}e0 AS m" for i in range(1, 10)), " UNION ALL ".join(f"SELECT {b}e0 AS b" for b in (10, 100, 1000, 10000))
    inner = "SELECT m, b, 2e0 * m * (1e0 - pow(1e0 - 13e0 / greatest(m, 14e0), b / 8e0)) AS row_traffic, 2e0 * b AS col_traffic"
    return f"SELECT m, b, round(row_traffic, 2) AS row_traffic, col_traffic, CASE WHEN col_traffic < row_traffic THEN 'column' ELSE 'row' END AS plan FROM ({inner} FROM ({widths}) x CROSS JOIN ({batches}) y) z"


def choose_plan(m: float, rho: float, batch: int, workers: int, width: int = 1) -> str:
    """'column' if the feature-sharded plan sends less per worker than sparse pulls would."""
    m1 = m * (1 - rho ** (batch / workers))
    return "column" if batch * width < m1 * width else "row"


def model_size_sql() -> str:
    return (
        "SELECT name, m * u AS parameters, m * u * 8 AS bytes FROM (SELECT 'lr' AS name, CAST(54686452 AS BIGINT) AS m, CAST(1 AS BIGINT) AS u "
        "UNION ALL SELECT 'mlr4', 54686452, 4 UNION ALL SELECT 'fm10', 54686452, 11 UNION ALL SELECT 'fm50', 54686452, 51) v"
    )


def measured_sparsity(fx: Fixture, draws: DataFrame, workers: int, m: int, batch: int) -> DataFrame:
    """(t, distinct_batch, distinct_worker, expected_m2, expected_m1): features that a batch (a worker's part of
    it) touches, and what uniform features would give."""
    hit = fx.cells.join(F.broadcast(draws), ["block_id", "offset"]).select("t", (F.col("block_id") % workers).alias("w"), "feature_id")
    both = hit.groupBy("t").agg(F.countDistinct("feature_id").alias("distinct_batch"))
    own = hit.groupBy("t", "w").agg(F.countDistinct("feature_id").alias("d")).groupBy("t").agg(F.round(F.avg("d"), 6).alias("distinct_worker"))
    mean = fx.cells.agg(F.count(F.lit(1)).alias("nnz")).crossJoin(fx.rows.agg(F.count(F.lit(1)).alias("n")))
    out = both.join(own, "t").crossJoin(F.broadcast(mean))
    rho = F.lit(1.0) - F.col("nnz") / F.col("n") / F.lit(float(m))
    exp = lambda b: F.round(F.lit(float(m)) * (F.lit(1.0) - F.pow(rho, F.lit(float(b)))), 6)
    return out.select("t", "distinct_batch", "distinct_worker", exp(batch).alias("expected_m2"), exp(batch / workers).alias("expected_m1"))


def measured_traffic(fx: Fixture, draws: DataFrame, workers: int) -> DataFrame:
    """(t, stats_up, stats_down, gradient_up): numbers a feature-sharded step sends (one partial statistic per
    shard and point that has a feature there, and the sums to every shard) and a row-sharded step
    sends (one gradient entry per worker and feature)."""
    hit = fx.cells.join(F.broadcast(draws), ["block_id", "offset"])
    up = hit.groupBy("t").agg(
        F.countDistinct(F.col("feature_id") % workers, "point_no").alias("stats_up"),
        (F.countDistinct("point_no") * workers).alias("stats_down"),
        F.countDistinct(F.col("block_id") % workers, "feature_id").alias("gradient_up"),
    )
    return up


def gradient_noise(fx: Fixture, draws: DataFrame, batch: int, seeds: int) -> DataFrame:
    """(batch, noise): summed variance over ``seeds`` batches of the logistic gradient at zero weights."""
    hit = fx.cells.join(F.broadcast(draws), ["block_id", "offset"])
    g = hit.groupBy("t", "feature_id").agg((F.sum(F.lit(-0.5) * F.col("y") * F.col("x")) / F.lit(float(batch))).alias("g"))
    per = g.groupBy("feature_id").agg((F.sum(F.col("g") * F.col("g")) / seeds - F.pow(F.sum("g") / seeds, 2)).alias("v"))
    return per.agg(F.lit(batch).alias("batch"), F.round(F.sum("v"), 6).alias("noise"))


def speedup(base: float, other: float) -> float:
    return base / other if other else float("inf")


def time_to_loss(curve: list[tuple[int, float]], target: float) -> int | None:
    """First iteration whose loss is at most ``target``."""
    return next((t for t, x in curve if x <= target), None)
