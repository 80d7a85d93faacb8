"""A join from request to result: slices, logical plan, assignment, alignment, comparison, output."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace
from functools import reduce
from math import ceil, prod
from operator import and_

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from ..array import ArrayFrame
from ..functions.address import chunk_id
from ..plans import assigners, logical
from ..plans.costmodel import CostParams, SliceTable
from ..plans.predicate import JoinPredicate, JoinSchema, default_output, even_dim, infer_join_schema
from ..schema import ArraySchema, Dim
from . import compare
from .align import align, assemble, assignment_frame, even_by_key, hot_frame, hot_parts, lanes, unit_sizes
from .placement import Placement
from .units import UnitSpec, bucket_units, chunk_units, drop_one_sided, map_slices, slice_stats

#: Cells of a result that a partition makes, about.
CELLS = 4_000_000


@dataclass
class JoinRun:
    """What a join gives: its cells, the array if the result has a schema, and how it was planned.

    timings: seconds of 'plan'; measure() adds 'align' and 'compare'.
    """

    df: DataFrame
    schema: ArraySchema
    logical: logical.LogicalPlan
    spec: UnitSpec
    stats: DataFrame
    assignment: DataFrame
    plan: assigners.PlanResult | None
    timings: dict[str, float] = field(default_factory=dict)
    sides: tuple[DataFrame, DataFrame] | None = None
    finish: Callable[[DataFrame, DataFrame], DataFrame] | None = None
    n_out: float = 0.0

    @property
    def array(self) -> ArrayFrame:
        return ArrayFrame(self.schema, self.df, bag=True)

    def measure(self) -> dict[str, float]:
        """Runs the join in its two steps, one after the other: the cells are moved and kept, then compared and written to nowhere."""
        began = time.perf_counter()
        kept = [s.persist(StorageLevel.MEMORY_AND_DISK) for s in self.sides]
        try:
            with ThreadPoolExecutor(len(kept)) as pool:  # the sides at once: one alone leaves cores idle
                list(pool.map(lambda side: side.write.format("noop").mode("overwrite").save(), kept))
            moved = time.perf_counter()
            self.finish(*kept).write.format("noop").mode("overwrite").save()
            self.timings |= {"align": moved - began, "compare": time.perf_counter() - moved}
        finally:
            for side in kept:
                side.unpersist()
        return self.timings


def _sides(a: ArrayFrame, b: ArrayFrame, pairs: list[tuple[str, str]]) -> tuple[ArrayFrame, ArrayFrame, list[tuple[str, str]]]:
    """The right array's fields renamed where they clash with the left's."""
    taken, names = set(a.schema.fields), {}
    for f in b.schema.fields:
        new = f
        while new in taken:
            new += "2"
        taken.add(new)
        if new != f:
            names[f] = new
    return a, b.renamed(**names) if names else b, [(x, names.get(y, y)) for x, y in pairs]


def shuffle_join(
    a: ArrayFrame,
    b: ArrayFrame,
    on: list[tuple[str, str]],
    into: ArraySchema | None = None,
    planner: str = "greedy",
    algo: str | None = None,
    k: int = 4,
    buckets: int | None = None,
    params: CostParams = CostParams(),
    selectivity: float | None = None,
    placements: tuple[Placement, Placement] = (Placement("round_robin"), Placement("shifted", shift=1)),
    extents: dict[str, Dim] | None = None,
    split_build: bool = False,
    one_sided: bool = False,
    quantum: int = 1,
    per_site: int | None = None,
    budget_s: float = 5.0,
    bins: int = 75,
    how: str = "inner",
    chunks: int = 32,
) -> JoinRun:
    """Joins two arrays over k sites. Fields of the right array that clash get a 2; the result has all fields of both.

    algo names the comparison, else the cheapest logical plan decides. buckets: hash units of the keys instead of chunks. planner: see
    assign(), or 'frame' for the least-movement plan as a DataFrame, which no number of units is too large for. A site is per_site
    partitions (by default its share of the cores); a unit that holds over twice a partition's share is dealt over several of them.
    Attributes joined in chunk units without a given extent get one from their values, cut into about `chunks` by their histogram.
    how: 'inner', 'left', 'right', 'full', 'left_semi' or 'left_anti'; unmatched cells stay in a unit of their own side.
    """
    began = time.perf_counter()
    requested = JoinPredicate(tuple(on))
    if into is None:
        default_output(a.schema, b.schema, requested)  # raises where the result's schema must be named
    a, b, pairs = _sides(a, b, on)
    spark, pred = a.df.sparkSession, JoinPredicate(tuple(pairs))
    classes = pred.classes(a.schema, b.schema)
    join: JoinSchema | None = None
    if buckets is None:
        targets = set(into.dim_names) if into else set()
        if extents is None and set(classes) == {"AA"} and not any(x in targets or y in targets for x, y in pairs):
            extents = {pairs[0][0]: _value_dim(a, b, pairs[0], chunks)}
        join = infer_join_schema(a.schema, b.schema, pred, into, extents=extents)
    spec = chunk_units(join, a.schema, b.schema) if join else bucket_units(pairs, buckets or 1024)

    left, right = (x.df.withColumn("_site", p.site(x, k)) for x, p in zip((a, b), placements, strict=True))
    # Coordinates are never null: a check would be pushed below the expressions that make them, and compute them twice.
    checked = [(x, y) for x, y in pairs if x not in a.schema.dim_names or y not in b.schema.dim_names]
    left, right = map_slices(left, right, spec, checked, how != "inner")
    stats = slice_stats(left, right, quantum)
    table = None if planner == "frame" else SliceTable.of(stats, spec.count, k)
    if per_site is None:
        per_site = lanes(spark, k)
        if join and table is not None:
            # Where the units' cells are expected to give more than that many partitions sort in memory, there are more of them, up to one a unit.
            cells = float((table.left.sum(axis=1, dtype=float) * table.right.sum(axis=1)).sum()) / prod(d.step for d in join.dims)
            per_site = max(per_site, -(-min(spec.count, ceil(cells / CELLS)) // k))
    plan, split, sizes_of, hashes = None, how == "inner" and per_site > 1, None, None
    if table is None:
        sums = stats.agg(F.sum("n_left"), F.sum("n_right")).first()
        n_left, n_right = sums[0] or 0, sums[1] or 0
    else:
        n_left, n_right = int(table.left.sum()), int(table.right.sum())
    n_out = _expected(a, b, pairs, n_left, n_right, selectivity, algo)
    chosen = _logical(a, b, pred, join, into, spec, algo, k, n_left, n_right, n_out)
    if table is None:
        assignment = assigners.greedy_frame(stats, k)
        if split:
            assignment = hot_frame(stats, assignment, k, per_site)
    else:
        priced = chosen.algo if chosen.algo != "nested" else "hash"
        plan = assigners.assign(table, planner, params, priced, budget_s, bins, spec.kind)
        if plan.home is None:
            plan = replace(assigners.assign(table, "greedy", params, priced, unit_kind=spec.kind), status="none")
        sizes_of = table.left.sum(axis=1), table.right.sum(axis=1)
        parts = hot_parts(*sizes_of, k, per_site)
        split = split and bool((parts > 1).any())
        hashes = compare.key_hashes(left, right, pairs) if split else None
        by_key = even_by_key(left, right, hashes, parts) if hashes else None
        assignment = assignment_frame(spark, plan.home, parts, sizes_of[0] >= sizes_of[1], by_key)
    planned = time.perf_counter()
    if one_sided and how == "inner":
        left, right = drop_one_sided(left, right, stats)
    site_of = {"k": k, "units": spec.count if table is not None else 1 << 62, "per_site": per_site, "split": split}
    sides = tuple(align(df.drop("_site"), assignment, **site_of, left=own, key=key) for df, own, key in zip((left, right), (True, False), hashes or (None, None), strict=True))
    fields = list(a.schema.fields) if how in ("left_semi", "left_anti") else [*a.schema.fields, *b.schema.fields]

    def finish(left: DataFrame, right: DataFrame) -> DataFrame:
        if chosen.algo == "merge":
            # Sides that the plan has in order (scan of chunks in order, redimension) are read by two cursors.
            left, right = assemble(left, [p[0] for p in pairs]), assemble(right, [p[1] for p in pairs])
            matched = compare.compare_merge(left, right, pairs, how)
        elif chosen.algo == "hash":
            # A redimensioned side is in order though hashing asks for none.
            left = assemble(left, ["_unit", *(p[0] for p in pairs)]) if chosen.left == "redim" else left
            small = None
            if split_build and how == "inner":
                small = stats.groupBy(F.col("unit").alias("_unit")).agg(F.sum("n_left").alias("l"), F.sum("n_right").alias("r")).where("l < r")
            matched = compare.compare_hash(left, right, pairs, small, site_of["units"], how)
        else:
            larger = F.greatest(F.sum("n_left"), F.sum("n_right"))
            sizes = unit_sizes(spark, *sizes_of) if sizes_of is not None else stats.groupBy(F.col("unit").alias("_unit")).agg(larger.alias("n"))
            matched = compare.compare_nested(left, right, pairs, sizes, site_of["units"], how)
        cells = matched.select(*fields)
        if not (into and into.dims and chosen.out in ("sort", "redim")):
            return cells
        twins = _twins(matched, pairs, into) if how == "inner" else {}  # of two equal fields one is sorted, and the other named after it
        cells = cells.select(*(f for f in fields if f not in twins)).withColumn("_chunk", chunk_id(into))
        if chosen.out == "redim":
            n = max(1, min(into.n_chunks, k * per_site))
            cells = cells.withColumn("_part", F.coalesce(F.pmod("_chunk", F.lit(n)), F.lit(0)).cast("int")).repartitionById(n, "_part")
        # After "sort" the cells lie in the result's chunks: no exchange.
        return cells.sortWithinPartitions(*_order(into)).select(*(F.col(twins.get(f, f)).alias(f) for f in fields))

    schema = into or ArraySchema("joined", (), (*a.schema.attrs, *b.schema.attrs))
    return JoinRun(finish(*sides), schema, chosen, spec, stats, assignment, plan, {"plan": planned - began}, sides, finish, n_out)


def _order(into: ArraySchema) -> list[str]:
    """What sorts cells by chunk and place. In one dimension the place alone does: Spark sorts a single whole number by radix, without comparing rows."""
    return [*into.dim_names] if len(into.dims) == 1 else ["_chunk", *into.dim_names]


def _twins(matched: DataFrame, pairs: list[tuple[str, str]], into: ArraySchema) -> dict[str, str]:
    """Fields that equal another one in every matched cell, with the other's name: compared whole numbers of one type. Dimensions of the result stay."""
    kinds, twins = {f.name: f.dataType for f in matched.schema.fields}, {}
    for a, b in pairs:
        own, other = (a, b) if b in into.dim_names else (b, a)
        if own not in {*into.dim_names, *twins, *twins.values()} and other not in twins and kinds[a] == kinds[b] and isinstance(kinds[a], IntegralType):
            twins[own] = other
    return twins


def _value_dim(a: ArrayFrame, b: ArrayFrame, pair: tuple[str, str], chunks: int) -> Dim:
    """A dimension for two attributes that are joined: the union of their values, in even chunks by their histograms."""
    own, other = even_dim(a.df, pair[0], chunks), even_dim(b.df, pair[1], chunks)
    return Dim(pair[0], min(own.lo, other.lo), max(own.hi, other.hi), max(own.step, other.step))


def _expected(a: ArrayFrame, b: ArrayFrame, pairs: list[tuple[str, str]], n_left: int, n_right: int, selectivity: float | None, algo: str | None) -> float:
    """Cells expected in the result: by a given selectivity, else by the keys' distinct values on both sides and in all, which one pass estimates.

    Where the comparison is named already, the keys of the larger side are taken to be distinct and nothing is read.
    """
    if selectivity is not None:
        return selectivity * (n_left + n_right)
    if algo is not None:
        return float(min(n_left, n_right))
    keys = [df.select(F.lit(i).alias("side"), F.when(reduce(and_, (F.col(p[i]).isNotNull() for p in pairs)), F.xxhash64(*(F.col(p[i]) for p in pairs))).alias("key")) for i, df in enumerate((a.df, b.df))]
    both = keys[0].unionAll(keys[1])
    counts = both.agg(*(F.approx_count_distinct(F.when(F.col("side") == i, F.col("key")), 0.01) for i in (0, 1)), F.approx_count_distinct("key", 0.01)).first()
    return logical.estimate_overlap(n_left, n_right, *counts)


def _logical(a: ArrayFrame, b: ArrayFrame, pred: JoinPredicate, join: JoinSchema | None, into: ArraySchema | None, spec: UnitSpec, algo: str | None, k: int, n_left: int, n_right: int, n_out: float) -> logical.LogicalPlan:
    """The cheapest plan of the unit kind."""
    same = lambda x, d: (x.lo, x.hi, x.step) == (d.lo, d.hi, d.step)
    ready, dims = [False, False], {d.name: d for d in into.dims} if into else {}
    target = False
    if join:
        for i, s in enumerate((a.schema, b.schema)):
            ready[i] = {p[i] for p in join.pairs} == set(s.dim_names) and all(same(s.by_name[p[i]], d) for p, d in zip(join.pairs, join.dims, strict=True))
        names = {n: d for p, d in zip(join.pairs, join.dims, strict=True) for n in p if n in dims}
        target = len(dims) == len(join.dims) == len(names) and all(same(dims[n], d) for n, d in names.items())
    ctx = logical.Context(*ready, bool(dims), target, target, all_dims=bool(join) and len(join.pairs) == len(pred.pairs))
    stats = logical.Stats(n_left, n_right, n_out, spec.count, spec.count, into.n_chunks if into and into.dims else spec.count, k)
    return logical.choose(ctx, stats, algo, buckets=spec.kind != "chunk")


def band_join(a: ArrayFrame, b: ArrayFrame, field: str, other: str, width: int) -> DataFrame:
    """Pairs of cells whose fields differ by no more than width: cells meet in units of that width, the right ones in three."""
    a, b, _ = _sides(a, b, [])
    other = other if other in b.schema.fields else other + "2"
    step = max(width, 1)
    unit = lambda c: ((F.col(c) - F.pmod(F.col(c), F.lit(step))) / step).cast("bigint")
    left = a.df.withColumn("_unit", unit(field))
    right = b.df.withColumn("_unit", F.explode(F.sequence(unit(other) - 1, unit(other) + 1)))
    return left.join(right, "_unit").where(F.abs(F.col(field) - F.col(other)) <= width).drop("_unit")


def outer_join(a: ArrayFrame, b: ArrayFrame, on: list[tuple[str, str]], how: str, **options) -> DataFrame:
    """'left', 'right', 'full', 'left_semi' or 'left_anti' over the same units and sites as an inner join: unmatched cells stay in their unit."""
    names = {"outer": "full", "left_outer": "left", "right_outer": "right", "semi": "left_semi", "anti": "left_anti"}
    options = {"algo": "hash", "buckets": 1024} | options
    return shuffle_join(a, b, on, ArraySchema("outer", (), ()), how=names.get(how, how), **options).df


def cross_arrays(a: ArrayFrame, b: ArrayFrame, on: list[tuple[str, str]] | None = None) -> DataFrame:
    """Every pair of cells, then the predicate: the plan that nothing was planned for. Only for small arrays."""
    a, b, pairs = _sides(a, b, on or [])
    out = a.df.crossJoin(b.df)
    for x, y in pairs:
        out = out.where((F.col(x) <= F.col(y)) & (F.col(x) >= F.col(y)))
    return out


def merge_arrays(a: ArrayFrame, b: ArrayFrame, **options) -> JoinRun:
    """Arrays of one shape, cell by cell."""
    if not a.schema.same_shape(b.schema):
        raise ValueError("merge needs arrays of one shape: redimension one of them")
    return shuffle_join(a, b, [(x, y) for x, y in zip(a.schema.dim_names, b.schema.dim_names, strict=True)], algo="merge", **options)


def covariance(array: ArrayFrame, attrs: list[str]) -> DataFrame:
    """(x, y, cov): sample covariances of pairs of attributes, in one pass."""
    pairs = [(x, y) for i, x in enumerate(attrs) for y in attrs[i:]]
    row = array.df.agg(*(F.covar_samp(F.col(x).cast("double"), F.col(y).cast("double")).alias(f"{x}|{y}") for x, y in pairs))
    return row.select(F.explode(F.array(*(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y"), F.col(f"`{x}|{y}`").alias("cov")) for x, y in pairs))).alias("c")).select("c.*")
