import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.conftest import SF
from tilejoin import relational, workloads
from tilejoin.array import ArrayFrame, CollisionError, RangeError
from tilejoin.frontend import array_sql
from tilejoin.operators import compare
from tilejoin.operators.align import align, assignment_frame
from tilejoin.operators.execute import band_join, cross_arrays, merge_arrays, outer_join, shuffle_join
from tilejoin.operators.units import bucket_units, check_units, equi_depth_splits, map_slices, range_units
from tilejoin.plans import assigners
from tilejoin.plans.costmodel import check_assignment
from tilejoin.plans.predicate import SchemaRequired
from tilejoin.schema import parse_schema
from tilejoin.sources import io
from tilejoin.sources import tables as T


def plan_text(df):
    return df._jdf.queryExecution().executedPlan().toString()


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_worked_vector_and_filter(spark):
    worked = workloads.fixture(spark, "worked")
    first = worked.chunk_vector("v1", 0).first()
    assert first["vector"] == [3, 1, 1, 7, 4, 0, 0]
    assert worked.chunk_sizes().count() == 2
    assert rows(worked.where("v1 > 5").keep("v1").df) == [(2, 1, 7), (5, 5, 9)]


def test_small_joins(spark):
    a, b = workloads.fixture(spark, "left"), workloads.fixture(spark, "right")
    assert rows(shuffle_join(a, b, [("i", "j")], k=2).df.select("i", "v", "w")) == [(2, 5, 3), (4, 7, 9), (6, 3, 2)]
    assert rows(shuffle_join(a, b, [("v", "w")], algo="hash", buckets=4, k=3).df.select("i", "j")) == [(1, 2), (4, 3), (6, 2)]
    with pytest.raises(SchemaRequired):
        shuffle_join(a, b, [("i", "w")])
    assert rows(cross_arrays(a, b, [("v", "w")]).select("i", "j")) == [(1, 2), (4, 3), (6, 2)]
    assert outer_join(a, b, [("i", "j")], "full").count() == 5
    assert rows(band_join(a, b, "v", "w", 1).select("i", "j")) == [(1, 2), (1, 6), (4, 3), (6, 2), (6, 6)]


def test_merge_wants_one_shape(spark):
    a = workloads.fixture(spark, "left")
    with pytest.raises(ValueError):
        merge_arrays(a, workloads.fixture(spark, "worked"))
    assert merge_arrays(a, workloads.fixture(spark, "right"), k=2).df.count() == 3


@pytest.mark.parametrize("algo", ["merge", "hash", "nested"])
@pytest.mark.parametrize("planner", ["baseline", "greedy", "tabu", "coarse", "exact", "frame"])
def test_no_plan_changes_the_answer(spark, algo, planner):
    run = workloads.w2(spark, SF, planner, algo, budget_s=0.2)
    assert run.df.count() == 1207


def test_alignment_is_the_only_exchange(spark):
    run = workloads.w2(spark, SF, "greedy", "merge")
    left = T.grid(spark, SF, "O").df.withColumn("_unit", F.pmod("i", F.lit(8)))
    homes = assignment_frame(spark, np.arange(8) % 3)
    aligned = align(left, homes, 3, 8)
    assert aligned.rdd.getNumPartitions() == 3
    sites = aligned.select(F.spark_partition_id().alias("p"), "site").distinct().collect()
    assert sorted((r.p, r.site) for r in sites) == [(0, 0), (1, 1), (2, 2)]
    text = plan_text(run.df)
    join = text[text.index("SortMergeJoin") :]
    assert text.count("shufflepartitionidpassthrough") == 2
    assert join.count("shufflepartitionidpassthrough") == 2 and "Cartesian" not in text


@pytest.mark.parametrize("algo", ["merge", "hash"])
def test_joins_against_plain_python(spark, algo):
    a, b = T.lines(spark, SF, "O"), T.lines(spark, SF, "F")
    left = a.df.select(F.col("i").alias("li"), F.pmod("v1", F.lit(50)).alias("x")).limit(300)
    right = b.df.select(F.col("i").alias("ri"), F.pmod("v1", F.lit(50)).alias("y")).limit(300)
    left, right = (spark.createDataFrame(x.collect(), x.schema) for x in (left, right))  # limit() alone may choose other rows each time
    spec = bucket_units([("x", "y")], 8)
    l, r = map_slices(left, right, spec, [("x", "y")])
    double = compare.cogroup_double(l, r, [("x", "y")], "li long, x long, _unit long, ri long, y long", algo)
    homes = assignment_frame(spark, np.arange(8) % 2)
    l, r = align(l, homes, 2, 8), align(r, homes, 2, 8)
    made = compare.compare_merge(l, r, [("x", "y")]) if algo == "merge" else compare.compare_hash(l, r, [("x", "y")])
    assert rows(made.select("li", "x", "ri", "y")) == rows(double.select("li", "x", "ri", "y"))


def test_hot_units_are_dealt_over_their_site(spark):
    run = workloads.w2(spark, SF, "greedy", "merge", alpha=2.0, per_site=4)
    want = workloads.w2(spark, SF, "greedy", "merge", alpha=2.0, per_site=1)
    fields = ["i", "j", "v1", "v12"]
    assert rows(run.df.select(*fields)) == rows(want.df.select(*fields)) != []
    assert run.assignment.agg(F.max("parts")).first()[0] == 4
    left = run.sides[0]
    heavy = left.groupBy("_unit").agg(F.countDistinct("site").alias("n"), F.count("*").alias("m")).orderBy(F.desc("m")).first()
    assert heavy["n"] > 1
    framed = workloads.w2(spark, SF, "frame", "hash", alpha=2.0, per_site=4)
    assert rows(framed.df.select(*fields)) == rows(want.df.select(*fields))


def test_ordered_output_costs_no_exchange(spark):
    sort, redim = (workloads.w1(spark, SF, 0.1, algo) for algo in ("hash", "merge"))
    assert (sort.logical.out, redim.logical.out) == ("sort", "scan")
    assert plan_text(sort.df).count("Exchange shufflepartitionidpassthrough") == 2
    hashed = shuffle_join(T.dial(spark, SF, 1, 0.1), T.dial(spark, SF, 2, 0.1), [("v", "w")], parse_schema("o(i bigint, j bigint, w bigint) over (v 0..7499 step 235)"), algo="hash", buckets=16, k=2)
    assert hashed.logical.out == "redim" and plan_text(hashed.df).count("Exchange shufflepartitionidpassthrough") == 3


def test_the_choice_follows_the_expected_result(spark):
    for sigma, algo in ((0.01, "hash"), (10.0, "merge"), (100.0, "merge")):
        run = workloads.w1(spark, SF, sigma)
        assert run.logical.algo == algo
        n = T.rows(spark, SF, "orders")
        assert 0.3 < run.n_out / (2 * n * sigma) < 3


def test_timings_of_both_steps(spark):
    run = workloads.w2(spark, SF)
    took = run.measure()
    assert set(took) == {"plan", "align", "compare"} and min(took.values()) > 0


def test_outer_joins_keep_every_cell(spark):
    a = ArrayFrame(parse_schema("a(v bigint) over (i 0..9 step 5)"), spark.createDataFrame([(1, None), (2, 5), (3, 6)], "i long, v long"), bag=True)
    b = ArrayFrame(parse_schema("b(w bigint) over (j 0..9 step 5)"), spark.createDataFrame([(1, None), (3, 5), (4, 9)], "j long, w long"), bag=True)
    for how, n in (("left", 3), ("right", 3), ("full", 5), ("left_semi", 1), ("left_anti", 2)):
        assert outer_join(a, b, [("v", "w")], how).count() == n
        assert outer_join(a, b, [("i", "j")], how, buckets=None, algo="merge", k=3).count() == {"left": 3, "right": 3, "full": 4, "left_semi": 2, "left_anti": 1}[how]


def test_extents_from_the_catalog(spark):
    catalog = io.ArrayCatalog()
    catalog.register(T.dial(spark, SF, 1, 1.0))
    dim = catalog.dim("ord1", "v", 32)
    n = T.rows(spark, SF, "orders")
    assert dim.lo == 0 and n // 2 - 20 < dim.hi < n // 2 and 16 <= dim.chunks <= 64


def test_units_never_part_matches(spark):
    a, b = T.lines(spark, SF, "O").df, T.lines(spark, SF, "F").df
    spec = bucket_units([("v1", "v1"), ("v2", "v2")], 16)
    assert check_units(*map_slices(a, b, spec, []), [("v1", "v1"), ("v2", "v2")]).isEmpty()
    splits = equi_depth_splits(a, "v1", 5)
    ranged = range_units(("v1", "v1"), splits)
    left, right = map_slices(a, b, ranged, [])
    assert check_units(left, right, [("v1", "v1")]).isEmpty()
    assert left.select("_unit").distinct().count() == 5


def test_null_keys_and_empty_sides(spark):
    schema = parse_schema("a(v bigint) over (i 0..9 step 5)")
    a = ArrayFrame(schema, spark.createDataFrame([(1, None), (2, 5)], "i long, v long"), bag=True)
    b = ArrayFrame(parse_schema("b(w bigint) over (j 0..9 step 5)"), spark.createDataFrame([(1, None), (3, 5)], "j long, w long"), bag=True)
    assert rows(shuffle_join(a, b, [("v", "w")], algo="hash", buckets=4, k=2).df.select("i", "j")) == [(2, 3)]
    empty = ArrayFrame(b.schema, b.df.limit(0))
    assert shuffle_join(a, empty, [("i", "j")], k=2).df.count() == 0
    assert shuffle_join(a, b, [("i", "j")], k=1).df.count() == 1
    assert shuffle_join(a, b, [("i", "j")], k=7).df.count() == 1


def test_building_arrays(spark):
    schema = parse_schema("a(v bigint) over (i 0..9 step 5)")
    twice = spark.createDataFrame([(1, 2), (1, 3), (4, None), (20, 1)], "i long, v long")
    with pytest.raises(RangeError):
        ArrayFrame.from_table(twice, schema)
    with pytest.raises(CollisionError):
        ArrayFrame.from_table(twice, schema, out_of_range="drop")
    assert rows(ArrayFrame.from_table(twice, schema, "sum", "drop").df) == [(1, 5)]
    assert rows(ArrayFrame.from_table(twice, schema, "keep_bag", "drop").df) == [(1, 2), (1, 3)]
    negative = ArrayFrame.from_table(spark.createDataFrame([(-7, 1), (-1, 2)], "i long, v long"), parse_schema("n(v bigint) over (i -7..2 step 4)"))
    assert rows(negative.chunked().select("i", "chunk_id")) == [(-7, 0), (-1, 1)]


def test_assignment_check(spark):
    units = spark.createDataFrame([(0,), (1,)], "unit long")
    check_assignment(spark.createDataFrame([(0, 1), (1, 0)], "unit long, home int"), units)
    for bad in ([(0, 1)], [(0, 1), (0, 2), (1, 1)]):
        with pytest.raises(ValueError):
            check_assignment(spark.createDataFrame(bad, "unit long, home int"), units)


def test_frames_agree_with_matrices(spark):
    stats, units = workloads.w3_stats(spark, SF, 1.0)
    table = workloads.SliceTable.of(stats, units, 4)
    held = table.both.sum(axis=1) > 0
    greedy = {r.unit: r.home for r in assigners.greedy_frame(stats, 4).collect()}
    assert all(greedy[u] == h for u, h in enumerate(assigners.least_movement(table)) if held[u])
    larger = {r.unit: r.home for r in assigners.toward_larger_frame(stats).collect()}
    assert all(larger[u] == h for u, h in enumerate(assigners.toward_larger(table)) if held[u])


def test_arrays_on_disk(spark, tmp_path):
    grid = T.grid(spark, SF, "O")
    io.write_array(grid, str(tmp_path / "a"), 4)
    back = io.read_array(spark, str(tmp_path / "a"))
    assert back.schema == grid.schema and rows(back.df) == rows(grid.df)
    for format_ in ("parquet", "orc", "json", "csv"):
        io.write_table(grid.df, str(tmp_path / format_), format_)
        assert rows(io.read_table(spark, str(tmp_path / format_), format_, "i long, j long, v1 long, v2 long, n long")) == rows(grid.df)


def test_bucketed_arrays_join_without_exchange(spark):
    text = plan_text(relational.QUERIES["q_bucket_join"](spark, SF))
    assert "Exchange" not in text


def test_catalog(spark):
    catalog = io.ArrayCatalog()
    catalog.register(workloads.fixture(spark, "worked"))
    found = catalog.analyze("worked")
    assert (found["n_chunks"], found["n_occupied"], found["n_cells"]) == (4, 2, 8)
    with pytest.raises(KeyError):
        catalog.lookup("other")


def test_sql_front_end(spark):
    catalog = io.ArrayCatalog()
    for name in ("left", "right"):
        array = workloads.fixture(spark, name)
        catalog.register(ArrayFrame(array.schema.renamed(f"{name}_array"), array.df))
    run = array_sql(catalog, "SELECT v, j, w INTO ARRAY out(v bigint, j bigint, w bigint) over (i 1..6 step 3) FROM left_array JOIN right_array ON left_array.i = right_array.w WHERE v > 0", k=2)
    assert rows(run.df.select("v", "j", "w")) == [(5, 6, 2)]
    assert "hash_join" in run.logical.describe() or "merge_join" in run.logical.describe()


def test_skew_shrinks_movement(spark):
    moved = {r.planner: r for r in workloads.w4_moved(spark, "/root/testdata/sf0.01").collect()}
    assert moved["greedy"].moved < moved["baseline"].moved
    assert moved["tabu"].cost <= moved["greedy"].cost
    w5 = {r.planner: r.cost for r in workloads.w5_costs(spark, "/root/testdata/sf0.01").collect()}
    assert max(w5.values()) <= 1.25 * min(w5.values())


def test_pruning_reaches_the_scan(spark):
    text = plan_text(relational.QUERIES["q_scan_prune"](spark, SF))
    assert "PushedFilters: [IsNotNull(l_shipdate), LessThan(l_shipdate" in text
    assert "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_shipdate" in text


@pytest.mark.parametrize("how", ["inner", "full", "left_anti"])
def test_nested_loops_stay_in_blocks_of_full_units(spark, how):
    """A unit that holds all cells is looped over in blocks: 40,000 x 40,000 cells are not all paired."""
    a = spark.range(40_000).select(F.lit(0).alias("site"), F.lit(0).cast("bigint").alias("_unit"), F.when(F.col("id") % 50 > 0, F.col("id") * 7 % 20_011).cast("int").alias("x"))
    b = spark.range(40_000).select(F.lit(0).alias("site"), F.lit(0).cast("bigint").alias("_unit"), (F.col("id") * 11 % 20_011).cast("double").alias("y"))
    sizes = spark.createDataFrame([(0, 40_000)], "_unit long, n long")
    found = compare.compare_nested(a, b, [("x", "y")], sizes, 1, how)
    expected = a.join(b.select("y"), F.col("x") == F.col("y"), how)
    digest = lambda df: df.agg(F.count("*"), F.sum("x"), *([] if how == "left_anti" else [F.sum("y")])).first()
    assert digest(found) == digest(expected)
    join = next(line for line in plan_text(found).splitlines() if "SortMergeJoin" in line)
    assert "_block" in join


def test_nested_plan_has_blocks(spark):
    for planner in ("greedy", "frame"):
        run = workloads.w2(spark, SF, planner, "nested")
        assert any("SortMergeJoin" in line and "_block" in line for line in plan_text(run.df).splitlines()), planner


def test_mixed_nested_has_blocks_and_all_rows(spark):
    found, other = workloads.QUERIES["w8_mixed_nested"](spark, SF), workloads.QUERIES["w8_mixed"](spark, SF)
    assert any("SortMergeJoin" in line and "_block" in line for line in plan_text(found).splitlines())
    assert rows(found) == rows(other)


def test_blocks_of_a_nested_loop_are_small(spark, monkeypatch):
    """A unit of 4,096 cells a side takes about 64 pairs a cell."""
    a = spark.range(4096).selectExpr("0 as site", "0L as _unit", "id as x", "id as u")
    b = spark.range(4096).selectExpr("0 as site", "0L as _unit", "id as y", "id as w")
    sizes, sides, join = spark.createDataFrame([(0, 4096)], "_unit long, n long"), [], type(a).join
    monkeypatch.setattr(type(a), "join", lambda self, other, *more: sides.append((self, other)) or join(self, other, *more))
    found = compare.compare_nested(a, b, [("x", "y")], sizes, 1)
    monkeypatch.undo()
    left, right = (dict(map(tuple, side.groupBy(name).count().collect())) for side, name in zip(sides[-1], ("_block", "_block_r"), strict=True))
    assert found.count() == 4096 and sum(n * right.get(k, 0) for k, n in left.items()) <= 100 * 4096


def test_cells_of_one_dimension_are_sorted_by_it_alone(spark):
    """The result lies in order of chunks and places as before; one key can be sorted by radix."""
    run = workloads.w1(spark, SF, 10.0, "hash")
    assert run.logical.out == "sort"
    plan = run.df._jdf.queryExecution().optimizedPlan().toString()
    assert "Sort [v#" in plan and "Sort [_chunk" not in plan
    for part in run.df.select("v").rdd.glom().collect():
        assert part == sorted(part)


@pytest.mark.parametrize("algo", ["merge", "hash", "nested"])
def test_a_hot_unit_of_many_keys_sends_no_cell_twice(spark, algo):
    """All values are in one unit. Both sides are dealt by the values, so more partitions don't mean more cells."""
    run, n = workloads.w1(spark, SF, 0.00001, algo), T.rows(spark, SF, "orders")
    assert run.assignment.where("parts > 1").count() == 1
    assert [side.count() for side in run.sides] == [n, n]
    assert all(side.select("site").distinct().count() > 1 for side in run.sides)
    a, b = T.dial(spark, SF, 1, 0.00001), T.dial(spark, SF, 2, 0.00001)
    assert rows(run.df.select("i", "v", "j", "w")) == rows(a.df.join(b.df, F.col("v") == F.col("w")).select("i", "v", "j", "w"))


def test_a_hot_unit_of_one_key_is_dealt_by_its_cells(spark):
    a, b = (ArrayFrame(parse_schema(f"{n}({x} bigint) over ({d} 0..99 step 50)"), spark.range(m).selectExpr(f"id as {d}", f"5L as {x}")) for n, x, d, m in (("a", "v", "i", 100), ("b", "w", "j", 60)))
    into = parse_schema("o(i bigint, j bigint, w bigint) over (v 0..9 step 10)")
    for algo in ("merge", "hash", "nested"):
        run = shuffle_join(a, b, [("v", "w")], into, algo=algo, k=1, per_site=4)
        assert [side.count() for side in run.sides] == [100, 240]
        assert run.sides[0].select("site").distinct().count() == 4
        assert rows(run.df.select("i", "j")) == sorted((i, j) for i in range(100) for j in range(60))


def test_units_and_their_parts_take_a_sites_partitions_in_turn(spark):
    """Site 0 has the units 0, 2, 4 and 6, which are all even; unit 2 has three parts."""
    made = assignment_frame(spark, np.arange(8) % 2, np.array([1, 1, 3, 1, 1, 1, 1, 1]))
    assert [r["first"] for r in made.orderBy("unit").collect()] == [0, 0, 1, 1, 4, 2, 5, 3]
    cells = spark.range(8).selectExpr("id as x", "id as _unit")
    aligned = align(cells, assignment_frame(spark, np.arange(8) % 2), 2, 8, per_site=4)
    assert sorted(r.site for r in aligned.collect()) == list(range(8))


def test_large_results_are_made_in_more_partitions(spark, monkeypatch):
    """As many as hold CELLS cells each, up to one a unit, of which there are eight; equal values are sorted once."""
    from tilejoin.operators import execute

    run = workloads.w1(spark, SF, 100.0, "hash")
    assert run.df.rdd.getNumPartitions() == 4
    monkeypatch.setattr(execute, "CELLS", 20_000)
    more = workloads.w1(spark, SF, 100.0, "hash")
    assert more.df.rdd.getNumPartitions() == 8 and more.df.columns == run.df.columns
    text = more.df._jdf.queryExecution().optimizedPlan().toString()
    assert "w#" not in text[text.index("Sort [v#") :].split("Join")[0]
    assert rows(more.df) == rows(run.df) and more.df.where("v <> w").count() == 0
    for part in more.df.select("v").rdd.glom().collect():
        assert part == sorted(part)


def test_w1_runs_price_and_time_every_join(spark):
    found = workloads.QUERIES["w1_own_runs"](spark, SF).collect()
    assert [(r.selectivity, r.algo) for r in found] == [(s, a) for s in workloads.SIGMAS.values() for a in ("merge", "hash", "nested")]
    assert all(r.cost > 0 and r.seconds > 0 for r in found)
