"""Assigning join units to sites: two plans blind to skew, least movement, tabu search, an exact program and its coarse form."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .costmodel import CostParams, Loads, SliceTable, loads, plan_cost, slice_delta


@dataclass
class PlanResult:
    """home: the site of each unit, None without a plan; status: 'heuristic', 'optimal', 'feasible' or 'none'; gap: to a lower bound."""

    home: np.ndarray | None
    cost: float
    status: str
    seconds: float
    bound: float = 0.0
    trace: list[float] = field(default_factory=list)

    @property
    def gap(self) -> float:
        return self.cost / self.bound - 1 if self.home is not None and self.bound > 0 else float("inf")


def toward_larger(table: SliceTable) -> np.ndarray:
    """The smaller array travels: each unit goes where the larger array has most of it; a unit that the larger one lacks, where the other has."""
    larger, other = (table.left, table.right) if table.left.sum() >= table.right.sum() else (table.right, table.left)
    return np.where(larger.sum(axis=1) > 0, larger.argmax(axis=1), other.argmax(axis=1))


def even_blocks(units: int, k: int) -> np.ndarray:
    """Runs of as many units to each site."""
    return np.arange(units) // -(-units // k)


def least_movement(table: SliceTable) -> np.ndarray:
    """Each unit where most of it lies. Ties go round by the unit's number, or uniform data would all meet on one site."""
    both, k = table.both, table.k
    turn = (np.arange(k)[None, :] - np.arange(len(both))[:, None]) % k
    return np.argmax(both * k + (k - 1 - turn), axis=1)


def _without_two(values: np.ndarray) -> np.ndarray:
    """[s, j]: the largest of values but those of s and j; zero if there are no others."""
    k = len(values)
    out = np.tile(values, (k, k, 1))
    own = np.arange(k)
    out[own, :, own] = 0.0
    out[:, own, own] = 0.0
    return out.max(axis=2)


def _move_costs(state: Loads, both: np.ndarray, total: np.ndarray, cost: np.ndarray, source: int, rest: tuple[np.ndarray, ...]) -> np.ndarray:
    """The plan's cost after each of some units (rows) of one site has moved to each site; staying is no move. rest: _without_two() of the three loads."""
    send, recv, compare = rest
    here = both[:, source][:, None]
    sent = np.maximum(np.maximum(send[source], state.send - both), state.send[source] + here)
    got = np.maximum(np.maximum(recv[source], state.recv + total[:, None] - both), state.recv[source] - total[:, None] + here)
    done = np.maximum(np.maximum(compare[source], state.compare + cost[:, None]), state.compare[source] - cost[:, None])
    out = np.maximum(sent, got) * state.t + done
    out[:, source] = np.inf
    return out


def tabu(table: SliceTable, params: CostParams, algo: str, accept_ties: bool = False, max_rounds: int = 1000, deadline: float | None = None, start: np.ndarray | None = None, min_gain: float = 0.0) -> PlanResult:
    """Local search from least_movement(): units of the sites whose cost is not below the mean try every other site.

    A move stays if the whole plan's cost falls (with accept_ties, if it does not rise); a unit never gets the same site twice, so there are
    no more than units * k moves. A unit that moved goes on probing from its new home. Ends with a round without a move. All moves of a
    site's units are priced at once, again after each one that stays.
    """
    began, k = time.perf_counter(), table.k
    home = (least_movement(table) if start is None else start).copy()
    cost, state, both = table.unit_cost(params, algo), loads(table, home, params, algo), table.both
    state.recv = state.recv.astype(float)
    total = both.sum(axis=1)
    used = np.zeros((len(home), k), bool)
    used[np.arange(len(home)), home] = True
    best, trace = state.cost, [state.cost]

    def first(units: np.ndarray, source: int, beyond: int) -> tuple[int, int, float] | None:
        """Of moves in the order of units and sites, the first that is worth it; of sites, those beyond one."""
        rest = tuple(_without_two(x) for x in (state.send, state.recv, state.compare))
        after = _move_costs(state, both[units], total[units], cost[units], source, rest)
        good = (after < best - max(1e-12, min_gain * best)) | (accept_ties & (after <= best))
        good &= ~used[units]
        good[:, : beyond + 1] = False
        if not good.any():
            return None
        at, to = divmod(int(good.argmax()), k)
        return at, to, float(after[at, to])

    for _ in range(max_rounds):
        moved, frozen = False, state.per_site()
        for site in np.flatnonzero(frozen >= frozen.mean()):
            units = np.flatnonzero(home == site)
            while len(units):
                if deadline is not None and time.perf_counter() - began > deadline:
                    return PlanResult(home, best, "heuristic", time.perf_counter() - began, trace=trace)
                found, source = first(units, site, -1), site
                if found is None:
                    break
                unit, units = units[found[0]], units[found[0] + 1 :]
                while found is not None:
                    _, to, value = found
                    state = slice_delta(state, table, cost, unit, source, to)
                    best, moved, source = value, True, to
                    home[unit], used[unit, to] = to, True
                    trace.append(best)
                    found = first(np.array([unit]), source, to)
        if not moved:
            break
    return PlanResult(home, best, "heuristic", time.perf_counter() - began, trace=trace)


def multiplier_bound(table: SliceTable, params: CostParams, algo: str, steps: int = 300) -> float:
    """A lower bound: for weights that sum to one over the 2k movement loads, and over the k comparisons, the weighted sum parts by units."""
    both, cost, k = table.both.astype(float), table.unit_cost(params, algo), table.k
    total, held = both.sum(axis=1), both.sum(axis=0)
    move, work, best, scale = np.full(2 * k, 1 / (2 * k)), np.full(k, 1 / k), 0.0, None
    for step in range(steps):
        send, recv = move[:k], move[k:]
        # A unit on site j: j sends nothing of it, receives the rest, compares it.
        price = params.t * (recv[None, :] * (total[:, None] - both) - send[None, :] * both) + work[None, :] * cost[:, None]
        home = price.argmin(axis=1)
        value = price[np.arange(len(home)), home].sum() + params.t * (send * held).sum()
        best = max(best, float(value))
        found = loads(table, home, params, algo)
        movement = params.t * np.r_[found.send, found.recv]
        scale = scale or max(movement.max(), found.compare.max(), 1e-9)
        rate = 2.0 / np.sqrt(step + 1)
        move = move * np.exp(rate * (movement - movement.max()) / scale)
        work = work * np.exp(rate * (found.compare - found.compare.max()) / scale)
        move, work = move / move.sum(), work / work.sum()
    return best


def exact(table: SliceTable, params: CostParams, algo: str, budget_s: float = 5.0, warm_start: bool = True) -> PlanResult:
    """Branch and bound over units, largest first, children by the cost so far. The best plan known is returned at the deadline.

    Without a warm start a short budget can end with no plan at all.
    """
    began, k, units = time.perf_counter(), table.k, len(table.left)
    both, cost = table.both.astype(float), table.unit_cost(params, algo)
    best_home, best = None, float("inf")
    if warm_start:
        for home in (least_movement(table), toward_larger(table), tabu(table, params, algo, deadline=budget_s / 4).home):
            if (c := plan_cost(table, home, params, algo)) < best:
                best_home, best = home.copy(), c
    bound = multiplier_bound(table, params, algo, 300 if units > 12 else 60)
    tolerance = 1e-9 * max(1.0, best if best < float("inf") else 1.0)
    order = np.argsort(-both.sum(axis=1), kind="stable")
    rest_work = np.r_[np.cumsum(cost[order][::-1])[::-1], 0.0]
    rest_unit = np.r_[np.maximum.accumulate(cost[order][::-1])[::-1], 0.0]
    spare = both.sum(axis=1) - both.max(axis=1)
    rest_move = np.r_[np.cumsum(spare[order][::-1])[::-1], 0.0]
    home, nodes, out_of_time = np.zeros(units, np.int64), 0, False
    send, recv, work = np.zeros(k), np.zeros(k), np.zeros(k)

    def visit(depth: int) -> None:
        nonlocal best, best_home, nodes, out_of_time
        nodes += 1
        if nodes % 256 == 0 and time.perf_counter() - began > budget_s:
            out_of_time = True
        if out_of_time:
            return
        if depth == units:
            value = max(send.max(), recv.max()) * params.t + work.max()
            if value < best - tolerance:
                best, best_home = value, home.copy()
            return
        unit = order[depth]
        row, total = both[unit], both[unit].sum()
        options = []
        for site in range(k):
            sent = send + row
            sent[site] -= row[site]
            got, done = recv.copy(), work.copy()
            got[site] += total - row[site]
            done[site] += cost[unit]
            moving = max(sent.max(), got.max(), (got.sum() + rest_move[depth + 1]) / k)
            comparing = max(done.max(), (done.sum() + rest_work[depth + 1]) / k, rest_unit[depth + 1])
            options.append((moving * params.t + comparing, max(sent.max(), got.max()) * params.t + done.max(), site))
        for low, _, site in sorted(options):
            if low >= best - tolerance or best <= bound + tolerance:
                break
            home[unit] = site
            send[:] += row
            send[site] -= row[site]
            recv[site] += total - row[site]
            work[site] += cost[unit]
            visit(depth + 1)
            send[:] -= row
            send[site] += row[site]
            recv[site] -= total - row[site]
            work[site] -= cost[unit]
            if out_of_time:
                return

    import sys

    limit = sys.getrecursionlimit()
    sys.setrecursionlimit(max(limit, units * 2 + 1000))
    try:
        visit(0)
    finally:
        sys.setrecursionlimit(limit)
    seconds = time.perf_counter() - began
    if best_home is None:
        return PlanResult(None, float("inf"), "none", seconds, bound)
    return PlanResult(best_home, float(best), "feasible" if out_of_time else "optimal", seconds, bound if out_of_time else float(best))


def pack_bins(table: SliceTable, bins: int) -> np.ndarray:
    """The bin of each unit: units that lie mostly on one site share bins, as many as its share of the cells, filled longest first."""
    centre, size = least_movement(table), table.both.sum(axis=1)
    if bins >= len(centre):
        return np.arange(len(centre))
    held = np.bincount(centre, size, table.k)
    present = np.flatnonzero(np.bincount(centre, minlength=table.k))
    share = {int(s): max(1, int(bins * held[s] / max(held.sum(), 1))) for s in present}
    out, first = np.zeros(len(centre), np.int64), 0
    for site in present.tolist():
        own = np.flatnonzero(centre == site)
        own = own[np.argsort(-size[own], kind="stable")]
        fill = np.zeros(min(share[site], len(own)))
        for unit in own:
            b = int(fill.argmin())
            out[unit] = first + b
            fill[b] += size[unit]
        first += len(fill)
    return out


def coarse(table: SliceTable, params: CostParams, algo: str, bins: int = 75, budget_s: float = 5.0) -> PlanResult:
    """The exact program over bins of units, spread to the units again. With a bin for each unit it is the exact program."""
    began = time.perf_counter()
    bin_of = pack_bins(table, bins)
    n = int(bin_of.max()) + 1
    merged = [np.zeros((n, table.k), np.int64) for _ in range(2)]
    np.add.at(merged[0], bin_of, table.left)
    np.add.at(merged[1], bin_of, table.right)
    binned = _Binned(*merged, cost_of=np.bincount(bin_of, table.unit_cost(params, algo), n))
    found = exact(binned, params, algo, budget_s)
    home = found.home[bin_of]
    status = found.status if n == len(bin_of) else "feasible"
    return PlanResult(home, plan_cost(table, home, params, algo), status, time.perf_counter() - began, found.bound if n == len(bin_of) else multiplier_bound(table, params, algo))


@dataclass
class _Binned(SliceTable):
    """Slices of bins: a bin's comparison cost is the sum of its units', not that of its sums."""

    cost_of: np.ndarray | None = None

    def unit_cost(self, params: CostParams, algo: str) -> np.ndarray:
        return self.cost_of


def assign(table: SliceTable, planner: str, params: CostParams = CostParams(), algo: str = "merge", budget_s: float = 5.0, bins: int = 75, unit_kind: str = "chunk") -> PlanResult:
    """planner: 'baseline' (toward_larger for chunks, even_blocks for buckets), 'greedy', 'tabu', 'exact', 'coarse', 'auto'.

    auto: greedy for chunk units, tabu for buckets. Nested-loop comparison is never planned for: it does not pay.
    """
    if planner == "auto":
        planner = "greedy" if unit_kind == "chunk" else "tabu"
    began = time.perf_counter()
    if planner == "tabu":
        return tabu(table, params, algo)
    if planner == "exact":
        return exact(table, params, algo, budget_s)
    if planner == "coarse":
        return coarse(table, params, algo, bins, budget_s)
    if planner == "baseline":
        home = toward_larger(table) if unit_kind == "chunk" else even_blocks(len(table.left), table.k)
    elif planner == "greedy":
        home = least_movement(table)
    else:
        raise ValueError(f"unknown planner {planner}")
    return PlanResult(home, plan_cost(table, home, params, algo), "heuristic", time.perf_counter() - began)


# Planners as DataFrames over (unit, site, n_left, n_right), for tables of units that no driver holds.


def greedy_frame(stats: DataFrame, k: int) -> DataFrame:
    """(unit, home) of least_movement(), in one aggregation."""
    n = F.col("n_left") + F.col("n_right")
    turn = F.pmod(F.col("site") - F.col("unit"), F.lit(k))
    return stats.groupBy("unit").agg(F.max_by("site", F.struct(n.alias("n"), (-turn).alias("turn"))).cast("int").alias("home"))


def toward_larger_frame(stats: DataFrame) -> DataFrame:
    """(unit, home) of toward_larger()."""
    totals = F.broadcast(stats.agg((F.coalesce(F.sum("n_left"), F.lit(0)) >= F.coalesce(F.sum("n_right"), F.lit(0))).alias("left_larger")))
    larger = F.when(F.col("left_larger"), F.col("n_left")).otherwise(F.col("n_right"))
    other = F.when(F.col("left_larger"), F.col("n_right")).otherwise(F.col("n_left"))
    return stats.crossJoin(totals).groupBy("unit").agg(F.max_by("site", F.struct(larger.alias("a"), F.when(larger == 0, other).otherwise(0).alias("b"), (-F.col("site")).alias("s"))).cast("int").alias("home"))


def even_blocks_frame(units: DataFrame, n: int, k: int) -> DataFrame:
    size = -(-n // k)
    return units.select("unit", ((F.col("unit") - F.pmod("unit", F.lit(size))) / size).cast("int").alias("home"))
