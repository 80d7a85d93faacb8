"""Skew of arrays and pairs of arrays, fits of cost to time, speed-ups: each a DataFrame of one or a few rows."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top_share(sizes: DataFrame, share: float = 0.05, n_chunks: int | None = None) -> DataFrame:
    """(top_share): the part of all cells that lies in the fullest `share` of the chunks. sizes: (chunk_id, n).

    The number of chunks is that of the occupied ones unless given; at least one chunk counts.
    """
    # Ranks over a table of chunks, not of cells.
    ranked = sizes.select("n", F.row_number().over(Window.orderBy(F.desc("n"), "chunk_id")).alias("r"))
    total = sizes.agg(F.sum("n").alias("total"), F.greatest(F.lit(1), F.floor((F.lit(n_chunks) if n_chunks else F.count("*")) * F.lit(share))).alias("most"))
    return ranked.crossJoin(F.broadcast(total)).agg((F.sum(F.when(F.col("r") <= F.col("most"), F.col("n")).otherwise(0)) / F.max("total")).alias("top_share"))


def pair_gap(totals: DataFrame) -> DataFrame:
    """(pairs, mean_gap, mean_size) over units that both sides have. totals: (unit, n_left, n_right)."""
    both = totals.where("n_left > 0 and n_right > 0")
    return both.agg(F.count("*").alias("pairs"), F.avg(F.abs(F.col("n_left") - F.col("n_right"))).alias("mean_gap"), F.avg((F.col("n_left") + F.col("n_right")) / 2).alias("mean_size"))


def imbalance(loads: DataFrame, column: str) -> DataFrame:
    """(imbalance): the busiest over the mean; 1 is even."""
    return loads.agg((F.max(column) / F.avg(column)).alias("imbalance"))


def skew_kind(totals: DataFrame) -> DataFrame:
    """(kind): 'uniform' if both sides' sizes vary by less than half their mean, else 'adversarial' if they vary together, else 'beneficial'."""
    sums = totals.agg(*(f(c).alias(n + c[2]) for c in ("n_left", "n_right") for n, f in (("s", F.stddev_pop), ("m", F.avg))), F.corr("n_left", "n_right").alias("c"))
    uniform = (F.col("sl") < 0.5 * F.col("ml")) & (F.col("sr") < 0.5 * F.col("mr"))
    return sums.select(F.when(uniform, "uniform").when(F.coalesce("c", F.lit(0.0)) > 0.5, "adversarial").otherwise("beneficial").alias("kind"))


def fit_linear(runs: DataFrame, cost: str = "cost", seconds: str = "seconds") -> DataFrame:
    return runs.agg(F.regr_slope(seconds, cost).alias("slope"), F.regr_intercept(seconds, cost).alias("intercept"), F.regr_r2(seconds, cost).alias("r2"))


def fit_power(runs: DataFrame, cost: str = "cost", seconds: str = "seconds") -> DataFrame:
    """seconds ~ exp(intercept) * cost ** slope."""
    return fit_linear(runs.select(F.log(cost).alias("cost"), F.log(seconds).alias("seconds")))


def pick_agrees(runs: DataFrame) -> DataFrame:
    """(selectivity, agrees): whether the cheapest plan was the fastest. runs: (selectivity, algo, cost, seconds)."""
    return runs.groupBy("selectivity").agg((F.min_by("algo", "cost") == F.min_by("algo", "seconds")).alias("agrees"))


def selectivity(n_left: int, n_right: int, n_out: int) -> float:
    return n_out / (n_left + n_right)


def speedup(runs: DataFrame, baseline: str = "baseline") -> DataFrame:
    """(planner, total_x, align_x, compare_x): the baseline's seconds over each planner's. runs: (planner, plan_s, align_s, compare_s)."""
    base = runs.where(F.col("planner") == baseline).select(F.col("plan_s").alias("bp"), F.col("align_s").alias("ba"), F.col("compare_s").alias("bc"))
    total = lambda *c: sum((F.col(x) for x in c[1:]), F.col(c[0]))
    return runs.crossJoin(F.broadcast(base)).select("planner", (total("bp", "ba", "bc") / total("plan_s", "align_s", "compare_s")).alias("total_x"), (F.col("ba") / F.col("align_s")).alias("align_x"), (F.col("bc") / F.col("compare_s")).alias("compare_x"))


def latency(run: Callable[[], DataFrame], reps: int = 3, clear: bool = True) -> float:
    """Mean seconds of running a query to the end without keeping its rows."""
    took = []
    for _ in range(reps):
        began = time.perf_counter()
        df = run()
        if clear:
            df.sparkSession.catalog.clearCache()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return statistics.mean(took)
