"""Cell comparison of aligned sides: merge, hash and nested loop, without another exchange.

`site` is a key of every join, which is what lets Spark use the partitions that alignment made.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import AtomicType, DataType, DoubleType, FractionalType, IntegralType, LongType, StringType

from .align import MOST_BROADCAST

#: Cells of one side that a block of a nested loop holds, about.
BLOCK = 64


def _named(right: DataFrame) -> DataFrame:
    """The right side under names of its own. Fields of the two sides differ already."""
    return right.withColumnsRenamed({"site": "_site_r", "_unit": "_unit_r"})


def _on(keys: list[tuple[str, str]], unit: bool = True) -> Column:
    """The keys come first: a sort looks at its first column most, and a partition has one site."""
    on = [F.col(a) == F.col(b) for a, b in keys]
    if unit:
        on.append(F.col("_unit") == F.col("_unit_r"))
    return reduce(and_, [*on, F.col("site") == F.col("_site_r")])


def compare_merge(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], how: str = "inner") -> DataFrame:
    """Two cursors over sides in the order of the keys; a side that assemble() has sorted is not sorted again."""
    return left.hint("merge").join(_named(right), _on(keys, unit=False), how)


def compare_hash(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], left_small: DataFrame | None = None, units: int = 1 << 62, how: str = "inner") -> DataFrame:
    """Builds on the right side; with left_small (units whose left part is the smaller), on each unit's smaller side, in two joins.

    units: how many there are; the list of the chosen ones is broadcast only if they are few.
    """
    if left_small is None:
        return left.join(_named(right).hint("shuffle_hash"), _on(keys), how)
    chosen = left_small.select("_unit")
    if units <= MOST_BROADCAST:
        chosen = F.broadcast(chosen)
    by_left = left.join(chosen, "_unit", "left_semi").hint("shuffle_hash").join(_named(right.join(chosen, "_unit", "left_semi")), _on(keys))
    by_right = left.join(chosen, "_unit", "left_anti").join(_named(right.join(chosen, "_unit", "left_anti")).hint("shuffle_hash"), _on(keys))
    return by_left.unionByName(by_right)


def _common(a: DataType, b: DataType) -> DataType | None:
    """The type in which two keys are compared, if equal values of it have equal hashes."""
    if isinstance(a, IntegralType) and isinstance(b, IntegralType):
        return LongType()
    if all(isinstance(t, (IntegralType, FractionalType)) for t in (a, b)) and DoubleType() in (a, b):
        return DoubleType()
    return a if a == b and isinstance(a, AtomicType) and not isinstance(a, FractionalType) and (not isinstance(a, StringType) or a == StringType()) else None


def key_hashes(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]]) -> tuple[Column, Column] | None:
    """A hash of either side's keys that is equal for equal keys. Keys of types that do not hash alike are left out; none if all are."""
    types = [(a, b, _common(left.schema[a].dataType, right.schema[b].dataType)) for a, b in keys]
    types = [t for t in types if t[2] is not None]
    if not types:
        return None
    # Adding 0.0 makes the two zeros one.
    cast = [[F.col(t[at]).cast(t[2]) + F.lit(0.0) if t[2] == DoubleType() else F.col(t[at]).cast(t[2]) for t in types] for at in (0, 1)]
    return F.xxhash64(*cast[0]), F.xxhash64(*cast[1])


def compare_nested(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], sizes: DataFrame | None = None, units: int = 1 << 62, how: str = "inner") -> DataFrame:
    """All pairs of a unit. The equalities are written as two inequalities, which the planner does not take for join keys.

    With sizes (_unit, n: the cells of its larger side), a unit is looped over in blocks of about BLOCK cells a side: cells with equal keys
    are in one block, so the loop takes n * BLOCK pairs instead of n * n. Keys of types that do not hash alike make no blocks.
    """
    on = (F.col("site") == F.col("_site_r")) & (F.col("_unit") == F.col("_unit_r"))
    for a, b in keys:
        on &= (F.col(a) <= F.col(b)) & (F.col(a) >= F.col(b))
    hashes = key_hashes(left, right, keys)
    right = _named(right)
    if sizes is None or hashes is None:
        return left.hint("merge").join(right, on, how)
    sizes = sizes.select("_unit", F.ceil(F.col("n") / BLOCK).alias("_blocks"))
    if units <= MOST_BROADCAST:
        sizes = F.broadcast(sizes)

    def blocked(side: DataFrame, hashed: Column, unit: str, block: str) -> DataFrame:
        joined = side.join(sizes.withColumnsRenamed({"_unit": "_sized"}), F.col(unit) == F.col("_sized"), "left")
        return joined.withColumn(block, F.pmod(hashed, F.greatest(F.coalesce("_blocks", F.lit(1)), F.lit(1)))).drop("_sized", "_blocks")

    matched = blocked(left, hashes[0], "_unit", "_block").hint("merge").join(blocked(right, hashes[1], "_unit_r", "_block_r"), (F.col("_block") == F.col("_block_r")) & on, how)
    return matched.drop("_block", "_block_r")


def cogroup_double(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], schema: str, algo: str = "merge") -> DataFrame:
    """The comparisons as plain Python over the cells of a unit: what the tests hold the joins against."""
    import pandas as pd

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        lk, rk = [p[0] for p in keys], [p[1] for p in keys]
        out = []
        if algo == "merge":
            a, b, i, j = a.sort_values(lk), b.sort_values(rk), 0, 0
            ak, bk = list(zip(*(a[c] for c in lk), strict=True)), list(zip(*(b[c] for c in rk), strict=True))
            while i < len(ak) and j < len(bk):
                if ak[i] < bk[j]:
                    i += 1
                elif ak[i] > bk[j]:
                    j += 1
                else:
                    stop = j
                    while stop < len(bk) and bk[stop] == ak[i]:
                        out.append((i, stop))
                        stop += 1
                    i += 1
        else:
            table: dict[tuple, list[int]] = {}
            for j, key in enumerate(zip(*(b[c] for c in rk), strict=True)):
                table.setdefault(key, []).append(j)
            out = [(i, j) for i, key in enumerate(zip(*(a[c] for c in lk), strict=True)) for j in table.get(key, [])]
        rows = pd.concat([a.iloc[[i for i, _ in out]].reset_index(drop=True), b.iloc[[j for _, j in out]].reset_index(drop=True)], axis=1)
        return rows.loc[:, ~rows.columns.duplicated()]

    return left.groupBy("_unit").cogroup(right.groupBy("_unit")).applyInPandas(run, schema)
