"""A total order over a whole table without a task that holds it: ranges of the first key, ranks inside them, offsets before them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.address import range_unit


def ranked(df: DataFrame, first: str, order: list[Column], name: str = "place", ranges: int | None = None, descending: bool = False) -> DataFrame:
    """df with the place of each row from 1. first: the number that order begins with (nulls stand before all others); descending if its order is.

    The bounds of the ranges are approximate quantiles, so every task sorts about as many rows; rows that are equal in the first key are one range.
    """
    spark = df.sparkSession
    n = ranges or int(spark.conf.get("spark.sql.shuffle.partitions"))
    shares = [i / n for i in range(1, n)]
    bounds = sorted(set(df.agg(F.percentile_approx(first, shares, 10_000).alias("b")).first()["b"] or [])) if shares else []
    own = F.coalesce(range_unit(F.col(first), bounds), F.lit(-1)) if bounds else F.lit(0).cast("bigint")
    marked = df.withColumn("_range", -own if descending else own)
    counts = marked.groupBy("_range").agg(F.count("*").alias("_n"))
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    offsets = counts.select("_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*order))
    return marked.withColumn("_at", inside).join(F.broadcast(offsets), "_range").withColumn(name, F.col("_at") + F.col("_before")).drop("_range", "_at", "_before")
