"""Data alignment: each slice goes to its unit's site, by the one shuffle of a join."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Assignments of up to so many units are broadcast (24 bytes each); longer ones are joined by shuffle.
MOST_BROADCAST = 4_000_000


def lanes(spark: SparkSession, k: int) -> int:
    """How many partitions a site has: its share of the larger of the cluster's cores and the session's shuffle partitions."""
    most = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return max(1, -(-most // k))


def assignment_frame(spark: SparkSession, home: np.ndarray, parts: np.ndarray | None = None, left_larger: np.ndarray | None = None, by_key: np.ndarray | None = None) -> DataFrame:
    """(unit, home, parts, left_larger, by_key, first): parts above 1 deal a unit over so many partitions of its site, both sides by their keys or the larger one by its cells.

    first: the number of parts of the site's units before this one, from which its own are counted: units and parts take the site's partitions in turn.
    """
    import pyarrow as pa

    n = len(home)
    parts = np.ones(n, np.int32) if parts is None else parts.astype(np.int32)
    larger = np.ones(n, bool) if left_larger is None else left_larger
    keyed = np.zeros(n, bool) if by_key is None else by_key
    order = np.argsort(home, kind="stable")
    before = np.cumsum(parts[order], dtype=np.int64) - parts[order]
    first = np.empty(n, np.int64)
    first[order] = before - before[np.searchsorted(home[order], home[order])]
    return spark.createDataFrame(pa.table({"unit": np.arange(n, dtype=np.int64), "home": home.astype(np.int32), "parts": parts, "left_larger": larger, "by_key": keyed, "first": first}))


def unit_sizes(spark: SparkSession, left: np.ndarray, right: np.ndarray) -> DataFrame:
    """(_unit, n): the cells of each unit's larger side."""
    import pyarrow as pa

    return spark.createDataFrame(pa.table({"_unit": np.arange(len(left), dtype=np.int64), "n": np.maximum(left, right).astype(np.int64)}))


def hot_parts(left: np.ndarray, right: np.ndarray, k: int, per_site: int) -> np.ndarray:
    """Into how many parts each unit is dealt: one, unless it holds over twice the mean of a partition; per_site at most."""
    size = left + right
    fair = max(float(size.sum()) / (k * per_site), 1.0)
    return np.where(size > 2 * fair, np.minimum(np.ceil(size / fair), per_site), 1).astype(np.int32)


def hot_frame(stats: DataFrame, assignment: DataFrame, k: int, per_site: int) -> DataFrame:
    """The same for an assignment that no driver holds."""
    units = stats.groupBy("unit").agg(F.sum("n_left").alias("l"), F.sum("n_right").alias("r"))
    fair = F.broadcast(stats.agg(F.greatest(F.lit(1.0), F.sum(F.col("n_left") + F.col("n_right")) / F.lit(k * per_site)).alias("fair")))
    size = F.col("l") + F.col("r")
    parts = F.when(size > 2 * F.col("fair"), F.least(F.ceil(size / F.col("fair")), F.lit(per_site))).otherwise(1).cast("int")
    return assignment.join(units, "unit").crossJoin(fair).select("unit", "home", parts.alias("parts"), (F.col("l") >= F.col("r")).alias("left_larger"), F.lit(False).alias("by_key"), F.col("unit").alias("first"))


def even_by_key(left: DataFrame, right: DataFrame, keys: tuple[Column, Column], parts: np.ndarray) -> np.ndarray:
    """Which units of several parts the hash of their keys cuts evenly: no part holds over twice its share of either side.

    One aggregation over the cells of these units, which are fewer than half the partitions.
    """
    import pyarrow as pa

    hot = np.flatnonzero(parts > 1)
    listed = F.broadcast(left.sparkSession.createDataFrame(pa.table({"_unit": hot.astype(np.int64), "_parts": parts[hot].astype(np.int32)})))
    sides = [df.select("_unit", key.alias("_key")).join(listed, "_unit").select("_unit", F.pmod("_key", F.col("_parts")).alias("_part"), F.lit(i).alias("_side")) for i, (df, key) in enumerate(zip((left, right), keys, strict=True))]
    sizes = sides[0].unionAll(sides[1]).groupBy("_unit", "_part", "_side").count().groupBy("_unit", "_side").agg(F.max("count").alias("most"), F.sum("count").alias("n"))
    even = parts > 1
    for r in sizes.collect():
        even[r["_unit"]] &= r["most"] * parts[r["_unit"]] <= 2 * r["n"]
    return even


def align(cells: DataFrame, assignment: DataFrame, k: int, units: int, per_site: int = 1, left: bool = True, split: bool = False, key: Column | None = None) -> DataFrame:
    """cells (with _unit) with `site`, in partitions of one site each: per_site of them to a site, by unit.

    Plain hash partitioning would put several sites in one partition and leave others empty: rows go by the site's number itself.
    With split, a unit of several parts that goes by key has both sides dealt over them by the key's hash; another has its larger
    side dealt by the cells' hash and its smaller side sent to each. So every pair of cells that match still meets in one place.
    A unit without a site would vanish here; the assignment must name every unit of both sides.
    """
    first = F.col("first" if "first" in assignment.columns else "unit").alias("_first")
    mapped = assignment.select(F.col("unit").alias("_unit"), F.col("home").alias("site"), first, *(["parts", "left_larger", "by_key"] if split else []))
    if units <= MOST_BROADCAST:
        mapped = F.broadcast(mapped)
    joined = cells.join(mapped, "_unit")
    if per_site == 1:
        return joined.drop("_first", "parts", "left_larger", "by_key").repartitionById(k, "site")
    place = F.col("_first")
    if split:
        dealt = F.col("left_larger") if left else ~F.col("left_larger")
        hashed = F.xxhash64(*map(F.col, cells.columns))
        if key is not None:
            dealt, hashed = dealt | F.col("by_key"), F.when(F.col("by_key"), key).otherwise(hashed)
        own = F.array(F.pmod(hashed, F.col("parts")).cast("int"))
        joined = joined.withColumn("_part", F.explode(F.when((F.col("parts") == 1) | dealt, own).otherwise(F.sequence(F.lit(0), F.col("parts") - 1))))
        place = place + F.col("_part")
    lane = (F.col("site") * per_site + F.pmod(place, F.lit(per_site))).cast("int")
    return joined.withColumn("site", lane).drop("_first", "parts", "left_larger", "by_key", "_part").repartitionById(k * per_site, "site")


def assemble(aligned: DataFrame, order: list[str]) -> DataFrame:
    """Cells of a site in the order in which a merge reads them. A partition has one site, which the sort therefore looks at last."""
    return aligned.sortWithinPartitions(*order, "site")
