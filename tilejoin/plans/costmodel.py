"""What an assignment of join units to sites costs: cells sent, received and compared."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class CostParams:
    """Prices a cell: merging m, hash build b and probe p, moving t, a nested comparison q."""

    m: float = 0.5
    b: float = 2.0
    p: float = 0.25
    t: float = 1.0
    q: float = 0.01


@dataclass
class SliceTable:
    """Cells of each unit on each site, left and right, as matrices of units by sites."""

    left: np.ndarray
    right: np.ndarray

    @cached_property
    def both(self) -> np.ndarray:
        return self.left + self.right

    @property
    def k(self) -> int:
        return self.left.shape[1]

    @staticmethod
    def of(stats: DataFrame, units: int, k: int, most: int = 10_000_000) -> "SliceTable":
        """From (unit, site, n_left, n_right). The driver holds units * k numbers: refused beyond `most`; assign in Spark then."""
        if units * k > most:
            raise ValueError(f"{units} units on {k} sites are too many for the driver: use the greedy planner as a DataFrame")
        table = stats.toArrow()
        out = SliceTable(*(np.zeros((units, k), np.int64) for _ in range(2)))
        unit, site = table.column("unit").to_numpy(), table.column("site").to_numpy()
        np.add.at(out.left, (unit, site), table.column("n_left").to_numpy())
        np.add.at(out.right, (unit, site), table.column("n_right").to_numpy())
        return out

    def unit_cost(self, params: CostParams, algo: str) -> np.ndarray:
        a, b = self.left.sum(axis=1), self.right.sum(axis=1)
        if algo == "merge":
            return params.m * (a + b)
        if algo == "nested":
            return params.q * a * b
        return params.b * np.minimum(a, b) + params.p * np.maximum(a, b)


@dataclass
class Loads:
    """Loads of each site under an assignment."""

    send: np.ndarray
    recv: np.ndarray
    compare: np.ndarray
    t: float

    @property
    def cost(self) -> float:
        return float(max(self.send.max(), self.recv.max()) * self.t + self.compare.max())

    def per_site(self) -> np.ndarray:
        return np.maximum(self.send, self.recv) * self.t + self.compare


def loads(table: SliceTable, home: np.ndarray, params: CostParams, algo: str) -> Loads:
    both, k, unit = table.both, table.k, np.arange(len(home))
    local = both[unit, home]
    send = both.sum(axis=0) - np.bincount(home, local, k)
    recv = np.bincount(home, both.sum(axis=1) - local, k)
    return Loads(send.astype(float), recv, np.bincount(home, table.unit_cost(params, algo), k), params.t)


def plan_cost(table: SliceTable, home: np.ndarray, params: CostParams, algo: str) -> float:
    return loads(table, home, params, algo).cost


def cells_moved(table: SliceTable, home: np.ndarray) -> int:
    both = table.both
    return int(both.sum() - both[np.arange(len(home)), home].sum())


def slice_delta(state: Loads, table: SliceTable, cost: np.ndarray, unit: int, source: int, to: int) -> Loads:
    """The loads after one unit moves: six numbers change."""
    row = table.both[unit]
    total = row.sum()
    out = Loads(state.send.copy(), state.recv.copy(), state.compare.copy(), state.t)
    out.send[source] += row[source]
    out.recv[source] -= total - row[source]
    out.compare[source] -= cost[unit]
    out.send[to] -= row[to]
    out.recv[to] += total - row[to]
    out.compare[to] += cost[unit]
    return out


# The same measures as DataFrames, for tables of units that no driver holds.


def unit_totals(stats: DataFrame) -> DataFrame:
    """(unit, total, small, large, left_is_small) of (unit, site, n_left, n_right)."""
    sums = stats.groupBy("unit").agg(F.sum("n_left").alias("a"), F.sum("n_right").alias("b"))
    return sums.select("unit", (F.col("a") + F.col("b")).alias("total"), F.least("a", "b").alias("small"), F.greatest("a", "b").alias("large"), (F.col("a") <= F.col("b")).alias("left_is_small"))


def unit_cost_column(params: CostParams, algo: str):
    if algo == "merge":
        return F.lit(params.m) * F.col("total")
    if algo == "nested":
        return F.lit(params.q) * F.col("small") * F.col("large")
    return F.lit(params.b) * F.col("small") + F.lit(params.p) * F.col("large")


def site_loads(stats: DataFrame, assignment: DataFrame, k: int, params: CostParams, algo: str) -> DataFrame:
    """(site, send, recv, compare) of all k sites; assignment: (unit, home)."""
    spark = stats.sparkSession
    slices = stats.select("unit", "site", (F.col("n_left") + F.col("n_right")).alias("n")).join(assignment, "unit")
    sent = slices.groupBy("site").agg(F.sum(F.when(F.col("site") != F.col("home"), F.col("n")).otherwise(0)).alias("send"))
    got = slices.groupBy(F.col("home").alias("site")).agg(F.sum(F.when(F.col("site") != F.col("home"), F.col("n")).otherwise(0)).alias("recv"))
    work = unit_totals(stats).join(assignment, "unit").groupBy(F.col("home").alias("site")).agg(F.sum(unit_cost_column(params, algo)).alias("compare"))
    every = spark.range(k).select(F.col("id").cast("int").alias("site"))
    joined = every.join(sent, "site", "left").join(got, "site", "left").join(work, "site", "left")
    return joined.select("site", F.coalesce("send", F.lit(0)).alias("send"), F.coalesce("recv", F.lit(0)).alias("recv"), F.coalesce("compare", F.lit(0.0)).alias("compare"))


def plan_report(stats: DataFrame, assignment: DataFrame, k: int, params: CostParams, algo: str) -> DataFrame:
    """One row (send_max, recv_max, compare_max, moved, cost)."""
    rows = site_loads(stats, assignment, k, params, algo)
    out = rows.agg(F.max("send").alias("send_max"), F.max("recv").alias("recv_max"), F.max("compare").alias("compare_max"), F.sum("recv").alias("moved"))
    return out.withColumn("cost", F.greatest("send_max", "recv_max") * F.lit(params.t) + F.col("compare_max"))


def site_costs(stats: DataFrame, assignment: DataFrame, k: int, params: CostParams, algo: str) -> DataFrame:
    """(site, cost): each site's own movement and comparison."""
    return site_loads(stats, assignment, k, params, algo).select("site", (F.greatest("send", "recv") * F.lit(params.t) + F.col("compare")).alias("cost"))


def check_assignment(assignment: DataFrame, units: DataFrame) -> None:
    """One site for each unit, and no unit without."""
    if not assignment.groupBy("unit").count().where("count > 1").isEmpty():
        raise ValueError("a unit has several sites")
    if not units.select("unit").join(assignment, "unit", "left_anti").isEmpty():
        raise ValueError("a unit has no site")


def calibrate(runs: list[dict]) -> CostParams:
    """Prices from runs with moved_max, align_s and, by algorithm, merge_n or build_n and probe_n, compare_s: least squares through 0, none negative."""

    def slope(x: list[list[float]], y: list[float]) -> list[float]:
        if not x:
            return []
        return [max(float(v), 0.0) for v in np.linalg.lstsq(np.array(x, float), np.array(y, float), rcond=None)[0]]

    t = slope([[r["moved_max"]] for r in runs], [r["align_s"] for r in runs])
    merges, hashes = [r for r in runs if "merge_n" in r], [r for r in runs if "build_n" in r]
    m = slope([[r["merge_n"]] for r in merges], [r["compare_s"] for r in merges])
    bp = slope([[r["build_n"], r["probe_n"]] for r in hashes], [r["compare_s"] for r in hashes])
    return CostParams(m=m[0] if m else 0.5, b=bp[0] if bp else 2.0, p=bp[1] if bp else 0.25, t=t[0] if t else 1.0)
