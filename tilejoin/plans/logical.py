"""Logical plans: how each input is reorganised, how cells are compared, how the result is reorganised; and what each costs."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product
from math import log2

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ALIGN = ("scan", "redim", "rechunk", "hash")
COMPARE = ("merge", "hash", "nested")
OUTPUT = ("scan", "redim", "sort")
#: What an operator hands on: ordered chunks, unordered chunks, buckets.
ORDERED = {"scan", "redim"}


@dataclass(frozen=True)
class Context:
    """What decides which plans are valid.

    left_ready, right_ready: stored in the join schema already; all_dims: the predicate covers all join dimensions and no more;
    target_dims: the result has dimensions; target_is_join: they are the join schema's; target_chunks: they share its intervals.
    """

    left_ready: bool
    right_ready: bool
    target_dims: bool
    target_is_join: bool
    target_chunks: bool
    all_dims: bool = True


@dataclass(frozen=True)
class Stats:
    """Cells and chunks of both inputs and of the result, and the number of sites."""

    n_left: int
    n_right: int
    n_out: float
    c_left: int
    c_right: int
    c_out: int
    k: int = 1


@dataclass(frozen=True)
class LogicalPlan:
    left: str
    right: str
    algo: str
    out: str
    align_cost: float = 0.0
    compare_cost: float = 0.0
    out_cost: float = 0.0

    @property
    def total(self) -> float:
        return self.align_cost + self.compare_cost + self.out_cost

    def describe(self, left: str = "A", right: str = "B", into: str = "J") -> str:
        def wrap(op: str, name: str) -> str:
            return name if op == "scan" else f"{op}({name}, {into})"

        inner = f"{self.algo}_join({wrap(self.left, left)}, {wrap(self.right, right)})"
        return inner if self.out == "scan" else f"{self.out}({inner})"


def sort_cost(n: float, c: int) -> float:
    return n * log2(max(n / max(c, 1), 1.0))


def align_cost(op: str, n: float, c: int, k: int = 1) -> float:
    """Cells handled: none for a scan, each once for chunks or buckets, and a sort of every chunk for a redimension; shared by k sites."""
    return {"scan": 0.0, "rechunk": n, "hash": n, "redim": n + sort_cost(n, c)}[op] / k


def compare_cost(algo: str, n_left: float, n_right: float, k: int = 1) -> float:
    return (n_left * n_right if algo == "nested" else n_left + n_right) / k


def out_cost(op: str, n: float, c: int, k: int = 1) -> float:
    return {"scan": 0.0, "sort": sort_cost(n, c), "redim": n + sort_cost(n, c)}[op] / k


def is_valid(plan: LogicalPlan, ctx: Context) -> bool:
    buckets = plan.left == "hash"
    if buckets != (plan.right == "hash"):
        return False  # one kind of unit for both sides
    if plan.left == "scan" and not ctx.left_ready or plan.right == "scan" and not ctx.right_ready:
        return False
    merge = plan.algo == "merge"
    if merge and not ({plan.left, plan.right} <= ORDERED and ctx.all_dims):
        return False
    if plan.out == "scan":
        return not ctx.target_dims or merge and ctx.target_is_join
    if plan.out == "sort":
        return ctx.target_dims and ctx.target_chunks and not merge and not buckets
    return ctx.target_dims


def enumerate_plans(stats: Stats | None = None) -> list[LogicalPlan]:
    """All 144 combinations, with costs if there are statistics."""
    out = []
    for left, right, algo, last in product(ALIGN, ALIGN, COMPARE, OUTPUT):
        costs = (0.0, 0.0, 0.0)
        if stats:
            align = align_cost(left, stats.n_left, stats.c_left, stats.k) + align_cost(right, stats.n_right, stats.c_right, stats.k)
            costs = align, compare_cost(algo, stats.n_left, stats.n_right, stats.k), out_cost(last, stats.n_out, stats.c_out, stats.k)
        out.append(LogicalPlan(left, right, algo, last, *costs))
    return out


def valid_plans(ctx: Context, stats: Stats | None = None) -> list[LogicalPlan]:
    return [p for p in enumerate_plans(stats) if is_valid(p, ctx)]


def _order(plan: LogicalPlan) -> tuple:
    return round(plan.total, 6), ALIGN.index(plan.left), ALIGN.index(plan.right), COMPARE.index(plan.algo), OUTPUT.index(plan.out)


def choose(ctx: Context, stats: Stats, algo: str | None = None, buckets: bool | None = None) -> LogicalPlan:
    """The cheapest valid plan (of one comparison, and over buckets or not, if named); ties by the order in which the operators are listed."""
    plans = [p for p in valid_plans(ctx, stats) if algo in (None, p.algo) and buckets in (None, p.left == "hash")]
    if not plans:
        raise ValueError(f"no valid plan with {algo}")
    return min(plans, key=_order)


def default_plan(stats: Stats) -> LogicalPlan:
    """Exhaustive comparison, what a system does that knows nothing better."""
    return LogicalPlan("scan", "scan", "nested", "scan", 0.0, compare_cost("nested", stats.n_left, stats.n_right, stats.k), 0.0)


def plan_table(spark: SparkSession, ctx: Context, stats: Stats) -> DataFrame:
    """(plan_id, left_op, right_op, algo, out_op, valid, align_cost, compare_cost, out_cost, total) of all combinations."""
    rows = [(i, p.left, p.right, p.algo, p.out, is_valid(p, ctx), p.align_cost, p.compare_cost, p.out_cost, p.total) for i, p in enumerate(enumerate_plans(stats))]
    return spark.createDataFrame(rows, "plan_id int, left_op string, right_op string, algo string, out_op string, valid boolean, align_cost double, compare_cost double, out_cost double, total double")


def units_for(bytes_: int, target: int = 64 << 20) -> int:
    """How many units of a moderate size hold so many bytes."""
    return max(1, -(-bytes_ // target))


def estimate_output(n_left: int, n_right: int, distinct: list[tuple[int, int]]) -> float:
    """Expected matches if each pair's values are spread evenly: n_left * n_right over the larger distinct count of each pair."""
    out = float(n_left) * n_right
    for left, right in distinct:
        out /= max(left, right, 1)
    return out


def estimate_overlap(n_left: int, n_right: int, d_left: int, d_right: int, d_all: int) -> float:
    """Expected matches if each key has as many cells as any other: the keys that both sides have, times both sides' cells of a key."""
    shared = max(d_left + d_right - d_all, 0)
    return float(n_left) / max(d_left, 1) * n_right / max(d_right, 1) * shared


def exact_output(left: DataFrame, right: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """(n_out): the sum over key values of the product of their counts. Nulls match nothing."""
    names = [f"k{i}" for i in range(len(pairs))]
    a = left.groupBy(*(F.col(p[0]).alias(n) for n, p in zip(names, pairs, strict=True))).agg(F.count("*").alias("x"))
    b = right.groupBy(*(F.col(p[1]).alias(n) for n, p in zip(names, pairs, strict=True))).agg(F.count("*").alias("y"))
    return a.join(b, names).agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("n_out"))


def order_joins(sizes: dict[str, int], distinct: dict[tuple[str, str], int]) -> list[str]:
    """A left-deep order of several arrays: from the smallest, always the one next whose join is estimated smallest. distinct: of the join field of two arrays."""
    left = sorted(sizes, key=lambda n: (sizes[n], n))
    order, n_out = [left.pop(0)], float(sizes[min(sizes, key=lambda n: (sizes[n], n))])
    while left:
        def after(name: str) -> float:
            links = [distinct[p] for o in order for p in ((o, name), (name, o)) if p in distinct]
            return n_out * sizes[name] / max([1, *links]) if links else n_out * sizes[name] * 1e6

        best = min(left, key=lambda n: (after(n), n))
        n_out = after(best)
        left.remove(best)
        order.append(best)
    return order
