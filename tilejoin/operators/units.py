"""Join units and slices: every cell of both sides gets the unit in which its matches are, where it lies."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.address import _div, portable_hash, range_unit
from ..plans.predicate import JoinSchema
from ..schema import ArraySchema, Dim


@dataclass(frozen=True)
class UnitSpec:
    """kind: 'chunk' (the grid of join dimensions), 'bucket' (hash of the keys), 'range' (split points of one key).

    left_in, right_in: which cells have a unit at all; an attribute's value outside the grid matches no dimension.
    """

    kind: str
    left: Column
    right: Column
    count: int
    left_in: Column | None = None
    right_in: Column | None = None


def _grid(dims: tuple[Dim, ...], fields: list[str]) -> Column:
    out = F.lit(0).cast("bigint")
    for d, f in zip(dims, fields, strict=True):
        out = out * F.lit(d.chunks) + _div(F.col(f).cast("bigint") - F.lit(d.lo), d.step)
    return out


def chunk_units(join: JoinSchema, a: ArraySchema | None = None, b: ArraySchema | None = None) -> UnitSpec:
    """Units of the join's grid. Cells are checked against it but for dimensions of the sides (if given) that lie in it by their schema."""
    count = 1
    for d in join.dims:
        count *= d.chunks
    fields = [[p[side] for p in join.pairs] for side in (0, 1)]

    def inside(own: list[str], schema: ArraySchema | None) -> Column | None:
        held = schema.by_name if schema else {}
        checks = [F.col(f).between(d.lo, d.hi) for d, f in zip(join.dims, own, strict=True) if f not in held or held[f].lo < d.lo or held[f].hi > d.hi]
        return reduce(and_, checks) if checks else None

    return UnitSpec("chunk", *(_grid(join.dims, own) for own in fields), count, *(inside(own, s) for own, s in zip(fields, (a, b), strict=True)))


def bucket_units(pairs: list[tuple[str, str]], n: int, fn: str = "portable") -> UnitSpec:
    def bucket(fields: list[str]) -> Column:
        columns = [F.col(f) for f in fields]
        return F.pmod(portable_hash(*columns) if fn == "portable" else F.xxhash64(*columns), F.lit(n)).cast("bigint")

    return UnitSpec("bucket", bucket([p[0] for p in pairs]), bucket([p[1] for p in pairs]), n)


def range_units(pair: tuple[str, str], splits: list) -> UnitSpec:
    return UnitSpec("range", range_unit(F.col(pair[0]), splits), range_unit(F.col(pair[1]), splits), len(splits) + 1)


def equi_depth_splits(df: DataFrame, column: str, n: int) -> list:
    """n - 1 ascending split points that part a column's values about evenly."""
    shares = [i / n for i in range(1, n)]
    return sorted(set(df.agg(F.percentile_approx(column, shares).alias("s")).first()["s"] or []))


def map_slices(left: DataFrame, right: DataFrame, spec: UnitSpec, keys: list[tuple[str, str]], unmatched: bool = False) -> tuple[DataFrame, DataFrame]:
    """Both sides with _unit. Narrow. Cells with a null key, and values outside the grid, match nothing and are left out.

    With unmatched they stay (an outer join hands them on): each in some unit, dealt by its fields.
    """
    if unmatched:
        sides = []
        for df, unit, inside in ((left, spec.left, spec.left_in), (right, spec.right, spec.right_in)):
            spare = F.pmod(F.xxhash64(*map(F.col, df.columns)), F.lit(spec.count))
            sides.append(df.withColumn("_unit", F.coalesce(unit if inside is None else F.when(inside, unit), spare).cast("bigint")))
        return sides[0], sides[1]
    for a, b in keys:
        left, right = left.where(F.col(a).isNotNull()), right.where(F.col(b).isNotNull())
    if spec.left_in is not None:
        left = left.where(spec.left_in)
    if spec.right_in is not None:
        right = right.where(spec.right_in)
    return left.withColumn("_unit", spec.left), right.withColumn("_unit", spec.right)


def slice_stats(left: DataFrame, right: DataFrame, quantum: int = 1) -> DataFrame:
    """(unit, site, n_left, n_right) of tagged sides with _unit and _site; empty slices are absent.

    One aggregation, partial where the cells lie. With a quantum, sizes are rounded to its multiples (a slice never to nothing).
    """
    a = left.select(F.col("_unit").alias("unit"), F.col("_site").alias("site"), F.lit(1).alias("l"), F.lit(0).alias("r"))
    b = right.select(F.col("_unit").alias("unit"), F.col("_site").alias("site"), F.lit(0).alias("l"), F.lit(1).alias("r"))
    out = a.unionAll(b).groupBy("unit", "site").agg(F.sum("l").alias("n_left"), F.sum("r").alias("n_right"))
    if quantum > 1:
        rounded = lambda c: F.when(F.col(c) == 0, 0).otherwise(F.greatest(F.lit(1), F.floor((F.col(c) + quantum // 2) / quantum)) * quantum).cast("bigint").alias(c)
        out = out.select("unit", "site", rounded("n_left"), rounded("n_right"))
    return out


def drop_one_sided(left: DataFrame, right: DataFrame, stats: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Without the cells of units that one side lacks: an inner join needs none of them."""
    both = stats.groupBy("unit").agg(F.sum("n_left").alias("l"), F.sum("n_right").alias("r")).where("l > 0 and r > 0").select(F.col("unit").alias("_unit"))
    return left.join(both, "_unit", "left_semi"), right.join(both, "_unit", "left_semi")


def check_units(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]]) -> DataFrame:
    """Pairs of a key value and several units: none if units part the cells without parting matches."""
    names = [f"k{i}" for i in range(len(keys))]
    a = left.select(*(F.col(p[0]).alias(n) for n, p in zip(names, keys, strict=True)), "_unit")
    b = right.select(*(F.col(p[1]).alias(n) for n, p in zip(names, keys, strict=True)), "_unit")
    return a.union(b).groupBy(*names).agg(F.count_distinct("_unit").alias("units")).where("units > 1")
