import itertools

import numpy as np
import pytest

from tilejoin.plans import assigners, costmodel, logical, transfer
from tilejoin.plans.costmodel import CostParams, SliceTable
from tilejoin.plans.predicate import JoinPredicate, SchemaRequired, check_join_dims, default_output, infer_join_schema
from tilejoin.schema import ArraySchema, parse_schema
from tilejoin.workloads import GOLDEN

PARAMS = CostParams(m=0.5, b=2.0, p=0.5, t=1.0)


def golden():
    return SliceTable(*(np.array(x, np.int64) for x in GOLDEN))


def test_schema_text_round_trip(spark):
    s = parse_schema("grid(v1 bigint, v2 double) over (i 1..6 step 3, j -4..6 step 5)")
    assert parse_schema(str(s)) == s
    assert ArraySchema.of_struct("grid", s.struct()) == s
    assert s.n_chunks == 2 * 3 and s.by_name["j"].extent == 11
    assert parse_schema("bag(v bigint)").dims == ()


@pytest.mark.parametrize("text", ["no parentheses", "a(v bigint) over (i 1-3 step 1)"])
def test_bad_schema_text(text):
    with pytest.raises(ValueError):
        parse_schema(text)


def test_numbers_of_valid_plans():
    cases = [((False, False, True, True, True), 20), ((True, True, True, True, True), 46), ((False, False, False, False, False), 11)]
    assert len(logical.enumerate_plans()) == 144
    for args, n in cases:
        assert len(logical.valid_plans(logical.Context(*args))) == n


@pytest.mark.parametrize(("sigma", "merge", "hashed", "nested", "best"), [(0.01, 326180, 61269, 225031269, 60969), (0.1, 326180, 82652, 225052652, 79652), (1, 326180, 386180, 225356180, 326180), (10, 326180, 4318381, 229288381, 326180), (100, 326180, 52609593, 277579593, 326180)])
def test_logical_costs(sigma, merge, hashed, nested, best):
    stats = logical.Stats(15000, 15000, 30000 * sigma, 32, 32, 32)
    cost = {(p.left, p.right, p.algo, p.out): p.total for p in logical.enumerate_plans(stats)}
    assert round(cost["redim", "redim", "merge", "scan"]) == merge
    assert round(cost["hash", "hash", "hash", "redim"]) == hashed
    assert round(cost["hash", "hash", "nested", "redim"]) == nested
    chosen = logical.choose(logical.Context(False, False, True, True, True), stats)
    assert round(chosen.total) == best
    assert chosen.algo == ("hash" if sigma < 1 else "merge")


def test_golden_assignments():
    table = golden()
    cases = [(assigners.least_movement(table), [0, 0, 1, 2], 24.5, 39.5, 19), (assigners.toward_larger(table), [0, 1, 0, 2], 22.0, 31.5, 24), (assigners.even_blocks(4, 3), [0, 0, 1, 1], 30.5, 45.5, 28)]
    for home, want, merge, hashed, moved in cases:
        assert home.tolist() == want
        assert costmodel.plan_cost(table, home, PARAMS, "merge") == merge
        assert costmodel.plan_cost(table, home, PARAMS, "hash") == hashed
        assert costmodel.cells_moved(table, home) == moved
    found = assigners.tabu(table, PARAMS, "hash")
    assert found.trace == [39.5, 34.5, 32.5] and found.home.tolist() == [2, 0, 1, 2]
    assert assigners.tabu(table, PARAMS, "merge").trace == [24.5, 23.0]
    exact = assigners.exact(table, PARAMS, "merge")
    assert (exact.cost, exact.status) == (22.0, "optimal")


def test_planners_against_every_plan():
    rng = np.random.default_rng(5)
    for _ in range(40):
        units, k = int(rng.integers(1, 7)), int(rng.integers(1, 4))
        table = SliceTable(rng.integers(0, 9, (units, k)), rng.integers(0, 9, (units, k)))
        plans = [np.array(h) for h in itertools.product(range(k), repeat=units)]
        assert costmodel.cells_moved(table, assigners.least_movement(table)) == min(costmodel.cells_moved(table, h) for h in plans)
        for algo in ("merge", "hash"):
            best = min(costmodel.plan_cost(table, h, PARAMS, algo) for h in plans)
            for warm in (True, False):
                found = assigners.exact(table, PARAMS, algo, warm_start=warm)
                assert found.cost == pytest.approx(best) and found.status == "optimal"
            searched = assigners.tabu(table, PARAMS, algo)
            assert best - 1e-9 <= searched.cost <= searched.trace[0] + 1e-9
            assert searched.trace == sorted(searched.trace, reverse=True) and len(searched.trace) - 1 <= units * k
            assert assigners.multiplier_bound(table, PARAMS, algo) <= best + 1e-9
            assert assigners.coarse(table, PARAMS, algo, bins=units).cost == pytest.approx(best)


def test_deltas_are_recomputed_loads():
    rng = np.random.default_rng(1)
    table = SliceTable(rng.integers(0, 99, (30, 5)), rng.integers(0, 99, (30, 5)))
    home, cost = rng.integers(0, 5, 30), table.unit_cost(PARAMS, "hash")
    state = costmodel.loads(table, home, PARAMS, "hash")
    for _ in range(50):
        unit, to = int(rng.integers(30)), int(rng.integers(5))
        if to == home[unit]:
            continue
        state = costmodel.slice_delta(state, table, cost, unit, home[unit], to)
        home[unit] = to
        fresh = costmodel.loads(table, home, PARAMS, "hash")
        assert state.cost == pytest.approx(fresh.cost) and np.allclose(state.send, fresh.send) and np.allclose(state.recv, fresh.recv)


def zipf_table(alpha, k=4, units=256, seed=0, chunk=False):
    rng = np.random.default_rng(seed)
    sizes = np.arange(1, units + 1) ** -alpha
    sizes = (sizes / sizes.sum() * 1e6).astype(int)
    if chunk:  # each array's chunks go round the sites
        sides = []
        for shift in range(2):
            side = np.zeros((units, k), np.int64)
            side[np.arange(units), (np.arange(units) + shift) % k] = rng.permutation(sizes)
            sides.append(side)
        return SliceTable(*sides)
    return SliceTable(*(np.array([rng.multinomial(n, rng.dirichlet([1.0] * k)) for n in rng.permutation(sizes)]) for _ in range(2)))


def test_skew_behaves_as_reported():
    params = CostParams()
    even = zipf_table(0.0, chunk=True)
    costs = [assigners.assign(even, p, params, "merge").cost for p in ("baseline", "greedy", "tabu")]
    assert max(costs) <= 1.1 * min(costs)
    for alpha in (1.0, 1.5, 2.0):
        chunks = zipf_table(alpha, chunk=True)
        assert costmodel.cells_moved(chunks, assigners.least_movement(chunks)) < costmodel.cells_moved(chunks, assigners.toward_larger(chunks))
        table = zipf_table(alpha)
        greedy, tabu = (assigners.assign(table, p, params, "hash", unit_kind="bucket").cost for p in ("greedy", "tabu"))
        assert tabu < greedy


def test_budget_can_leave_nothing():
    table = zipf_table(0.5, units=1024)
    cold = assigners.exact(table, CostParams(), "hash", budget_s=0.0, warm_start=False)
    assert cold.status in ("none", "feasible")
    warm = assigners.exact(table, CostParams(), "hash", budget_s=0.1)
    assert warm.home is not None and warm.gap >= 0
    assert assigners.coarse(table, CostParams(), "hash", bins=20, budget_s=0.2).cost >= warm.bound


def test_one_site_moves_nothing_and_more_sites_than_units():
    table = SliceTable(np.array([[3], [4]]), np.array([[1], [0]]))
    for planner in ("baseline", "greedy", "tabu", "exact", "coarse"):
        home = assigners.assign(table, planner, PARAMS, "merge").home
        assert costmodel.cells_moved(table, home) == 0
    wide = SliceTable(np.eye(2, 5, dtype=np.int64) * 7, np.zeros((2, 5), np.int64))
    assert assigners.assign(wide, "auto", PARAMS, "merge").home.tolist() == [0, 1]
    assert assigners.even_blocks(4, 3).tolist() == [0, 0, 1, 1]
    with pytest.raises(ValueError):
        assigners.assign(wide, "other")


@pytest.mark.parametrize("policy", ["locks", "free"])
def test_schedules_are_no_shorter_than_the_bound(policy):
    rng = np.random.default_rng(2)
    for _ in range(30):
        k = int(rng.integers(1, 7))
        moves = rng.integers(0, 50, (k, k)) * (1 - np.eye(k, dtype=int))
        made = transfer.simulate(moves, policy=policy)
        assert made.makespan >= transfer.lower_bound(moves) - 1e-6
        if policy == "locks":
            assert sum(n for *_, n in made.trace) == moves.sum()
            for a, b in itertools.combinations(made.trace, 2):
                if a[3] == b[3] or a[2] == b[2]:
                    assert a[1] <= b[0] + 1e-9 or b[1] <= a[0] + 1e-9


def test_result_schemas():
    a, b = parse_schema("a(v bigint) over (i 1..6 step 3)"), parse_schema("b(v bigint) over (j 1..6 step 3)")
    assert default_output(a, b, JoinPredicate((("i", "j"),))).fields == ["i", "v", "v2"]
    assert default_output(a, b, JoinPredicate((("v", "v"),))).fields == ["i", "j", "v"]
    with pytest.raises(SchemaRequired):
        default_output(a, b, JoinPredicate((("i", "v"),)))
    assert JoinPredicate((("i", "v"), ("v", "j"))).classes(a, b) == ["DA", "AD"]
    with pytest.raises(ValueError):
        JoinPredicate((("x", "j"),)).classes(a, b)


def test_join_schema_takes_the_larger_arrays_interval():
    a, b = parse_schema("a(v bigint) over (i 1..6 step 3, q 0..9 step 5)"), parse_schema("b(w bigint) over (j 0..8 step 2)")
    join = infer_join_schema(a, b, JoinPredicate((("i", "j"),)), sizes=(10, 20))
    assert [(d.lo, d.hi, d.step) for d in join.dims] == [(0, 8, 2)]
    assert "q" in join.left_attrs
    with pytest.raises(ValueError):
        infer_join_schema(a, b, JoinPredicate((("v", "w"),)))
    with pytest.raises(ValueError):
        check_join_dims(["q"], JoinPredicate((("i", "j"),)))


def test_calibration_finds_prices():
    runs = [{"moved_max": n, "align_s": 3 * n, "build_n": n, "probe_n": n * n, "compare_s": 2 * n + 0.25 * n * n} for n in (1, 2, 5)] + [{"moved_max": 4, "align_s": 12, "merge_n": 4, "compare_s": 2}]
    found = costmodel.calibrate(runs)
    assert (found.t, found.m) == (pytest.approx(3), pytest.approx(0.5))
    assert (found.b, found.p) == (pytest.approx(2), pytest.approx(0.25))


def test_join_order_starts_small():
    order = logical.order_joins({"a": 1000, "b": 10, "c": 100}, {("a", "b"): 1000, ("a", "c"): 10})
    assert order[0] == "b" and sorted(order) == ["a", "b", "c"]


def test_measures_on_given_runs(spark):
    from tilejoin.plans import measure

    runs = [("baseline", 1.0, 40.0, 20.0), ("greedy", 1.5, 2.0, 10.0)]
    made = {r.planner: r for r in measure.speedup(spark.createDataFrame(runs, "planner string, plan_s double, align_s double, compare_s double")).collect()}
    assert made["baseline"].total_x == 1 and made["greedy"].align_x == 20 and made["greedy"].total_x == pytest.approx(61 / 13.5)
    picks = [(0.1, "merge", 3.0, 3.1), (0.1, "hash", 1.0, 1.0), (9.0, "merge", 1.0, 2.0), (9.0, "hash", 2.0, 1.0)]
    assert {r.selectivity: r.agrees for r in measure.pick_agrees(spark.createDataFrame(picks, "selectivity double, algo string, cost double, seconds double")).collect()} == {0.1: True, 9.0: False}


def test_tabu_is_quick_and_never_above_its_start():
    rng = np.random.default_rng(1)
    share = rng.permutation((np.arange(1024) + 1.0) ** -1)
    table = SliceTable(*(rng.poisson(300_000 * rng.permutation(share)[:, None] / share.sum() * rng.dirichlet(np.ones(12), 1024)) for _ in range(2)))
    for algo in ("merge", "hash"):
        found = assigners.tabu(table, PARAMS, algo)
        assert found.seconds < 2 and found.cost < found.trace[0] and all(a > b for a, b in itertools.pairwise(found.trace))
        assert found.cost == pytest.approx(costmodel.plan_cost(table, found.home, PARAMS, algo))
